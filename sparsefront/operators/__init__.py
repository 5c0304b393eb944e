"""Vectors, gathers, merges, products and layouts."""
