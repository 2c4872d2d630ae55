"""Furthest-owner methods, hulls, page index and relational operators."""
