"""The surrounding operators: sources, joins, aggregates, windows and values, each with its SQL."""
