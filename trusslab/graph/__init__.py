"""Simple undirected graphs as edge tables."""
