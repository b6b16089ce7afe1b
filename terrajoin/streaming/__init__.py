"""Streaming of the territory-join engine."""
