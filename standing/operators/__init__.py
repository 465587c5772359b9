"""Matching with constants, signed changes, joins, strategies and upper operators."""
