"""Operators of the territory-join engine."""
