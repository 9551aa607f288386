"""Hypergraphs that grow."""
