"""Operators of indexing, search, expansion, ranking and the comparison methods."""
