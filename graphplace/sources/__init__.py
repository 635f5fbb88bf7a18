"""Graphs and requests: generated topologies, and graphs drawn from the given tables."""
