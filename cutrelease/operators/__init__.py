"""Relational operators: cells, labels, privacy, suppression, costs, bounds, publishing, defences."""
