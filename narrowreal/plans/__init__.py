"""Column specifications, plane layouts and predicate rewriting."""
