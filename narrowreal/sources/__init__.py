"""Derived views and the segment data source."""
