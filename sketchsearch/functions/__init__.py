"""Distances and the metamodel, as column expressions."""
