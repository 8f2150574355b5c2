"""Plans of the query-delta engine."""
