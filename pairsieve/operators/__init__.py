"""Blocking, block cleaning, pair enumeration, sieves and matching, DataFrame in and DataFrame out."""
