"""basketflow: frequent patterns in streams and very large tables, on Spark."""
