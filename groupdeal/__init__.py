"""Load-balanced partitioning and search of similarity-filtered reference data on Spark."""
