"""Plans of the territory-join engine."""
