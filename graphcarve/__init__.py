"""Graph partitioning on Spark."""
