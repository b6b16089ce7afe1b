"""Territory-overlap joins of planar point sets on Spark."""
