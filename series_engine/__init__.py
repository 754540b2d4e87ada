"""Exact similarity search over collections of data series, as Spark plans."""
