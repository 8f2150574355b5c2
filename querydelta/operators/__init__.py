"""Operators of the query-delta engine."""
