"""Cuts of lineage, rebuilds and reports."""
