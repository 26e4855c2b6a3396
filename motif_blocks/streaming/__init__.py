"""Structured Streaming over events and growing graphs."""
