"""Scalar building blocks: precision rules, bitmaps, SQL functions."""
