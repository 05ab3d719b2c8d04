"""Partitioning, blocking, secure evaluation, measures, joins."""
