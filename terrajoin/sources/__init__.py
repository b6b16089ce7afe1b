"""Sources of the territory-join engine."""
