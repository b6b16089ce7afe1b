"""Functions of the territory-join engine."""
