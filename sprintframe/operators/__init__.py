"""The operator catalogue: scans, joins, aggregates, windows, sorts and set operations."""
