"""Experiments of the territory-join engine."""
