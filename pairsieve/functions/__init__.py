"""Scalar building blocks: pair keys, filter arithmetic, similarity expressions, SQL functions."""
