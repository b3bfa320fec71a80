"""Subpackage of spgraph."""
