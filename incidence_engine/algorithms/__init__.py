"""Analyses of hypergraphs."""
