"""Approximate similarity search on Spark: ball location, signature and grid indexes, trees, baselines and measures."""
