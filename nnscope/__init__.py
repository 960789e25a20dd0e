"""Nearest-neighbour diagrams over uncertain objects, planned for Spark."""
