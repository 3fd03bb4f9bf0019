"""Structured Streaming on the shared quadtree."""
