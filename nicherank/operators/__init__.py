"""Lattice, aggregation, search, index and screening operators."""
