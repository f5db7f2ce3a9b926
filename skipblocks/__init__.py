"""Workload-driven block layout and block skipping on PySpark."""
