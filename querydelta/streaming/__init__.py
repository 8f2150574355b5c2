"""Streaming of the query-delta engine."""
