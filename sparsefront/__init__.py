"""Sparse-frontier graph algebra for Spark: matrix-vector products over semirings, and traversals built on them."""
