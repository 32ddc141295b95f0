"""Obstacle-aware cheapest routes on road maps, as Spark DataFrames."""
