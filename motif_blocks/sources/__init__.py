"""Graphs over the given tables, and stored forms of graphs."""
