"""Exact skyline queries over very large tables, as Spark DataFrame plans."""
