"""Releases of event streams in disjoint windows."""
