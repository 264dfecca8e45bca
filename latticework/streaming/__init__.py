"""Contexts and lattices over streams."""
