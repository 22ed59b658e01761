"""Motif-chain graph analytics on Spark: patterns, distances, fragments, tasks and measures."""
