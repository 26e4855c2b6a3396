"""Subgraph enumeration over very large graphs, written for Spark's DataFrame API."""
