"""Watches over changing tables: incremental query deltas on Spark."""
