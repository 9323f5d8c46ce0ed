"""Searches over sets that fit one task, with counts of what they cost."""
