"""Diverse, high-value top-k selection over weighted points, for Spark: offline, in query ranges and on streams."""
