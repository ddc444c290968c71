"""Arcs as streams."""
