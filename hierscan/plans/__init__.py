"""Lineage cuts and the choice of a nearest-window strategy."""
