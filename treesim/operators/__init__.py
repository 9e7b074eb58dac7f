"""Index, bounds, searches, joins, baselines, measures."""
