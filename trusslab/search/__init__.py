"""Searches over k, decompositions and connected groups."""
