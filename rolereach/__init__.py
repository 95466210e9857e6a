"""Incremental role reachability on Spark."""
