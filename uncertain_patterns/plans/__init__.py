"""Choices of physical plan behind checks of size."""
