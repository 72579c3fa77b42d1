"""Arriving edges: placement and load measures over streams."""
