"""Indexes, joins and searches over points, strings and road networks."""
