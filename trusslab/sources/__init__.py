"""Readers and writers of tables and edge lists."""
