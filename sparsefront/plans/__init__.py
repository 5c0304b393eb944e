"""Traversals, shortest paths and other algorithms as driver loops over declarative levels; their measures and experiments."""
