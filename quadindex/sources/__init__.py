"""Polygons from the given tables and from text formats; sinks."""
