"""Compositions: indexing, search, evaluation, experiments."""
