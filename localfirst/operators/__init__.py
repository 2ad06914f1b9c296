"""Layouts, joins, side lookups, aggregation, top-N and the surrounding relational operators."""
