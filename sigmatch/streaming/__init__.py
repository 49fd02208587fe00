"""Matching of streams against kept signatures."""
