"""Deduplication of long ordered streams by similarity of sampled segments, on Spark."""
