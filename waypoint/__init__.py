"""Shortest routes under hop-range or stop-count constraints over very large point tables, on Spark."""
