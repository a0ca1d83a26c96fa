"""Hash-driven adaptive sampling, near-neighbour search and sparse training on Spark."""
