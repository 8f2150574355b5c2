"""Functions of the query-delta engine."""
