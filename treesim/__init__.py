"""treesim: similarity search over labelled ordered trees on Spark."""
