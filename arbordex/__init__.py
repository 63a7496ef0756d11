"""Structural search over very large collections of tree-shaped documents, on Spark."""
