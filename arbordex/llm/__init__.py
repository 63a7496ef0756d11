"""Operators for preparing very large training corpora, and their registered queries."""
