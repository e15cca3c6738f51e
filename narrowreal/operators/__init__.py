"""Operators on encoded columns, segments and codecs."""
