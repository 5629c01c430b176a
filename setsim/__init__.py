"""Exact set-similarity joins on Spark: predicates, signature schemes, joins, measures and tuning."""
