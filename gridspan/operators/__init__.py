"""Partitioners, layouts, products, measures and solvers."""
