"""Graphs: construction, views of the given tables, generators, files."""
