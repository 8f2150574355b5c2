"""Sources of the query-delta engine."""
