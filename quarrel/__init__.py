"""Finds duplicates, mismatched identities and value conflicts in one pass over many relations, on Spark."""
