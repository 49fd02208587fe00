"""Matching, candidate generation, record linkage and measures."""
