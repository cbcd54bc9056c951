"""Graphs of event streams."""
