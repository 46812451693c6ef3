"""Relational operators around the methods: scans, joins, aggregates, windows, sets, scalar functions, SQL surface."""
