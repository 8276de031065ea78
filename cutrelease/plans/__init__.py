"""Workloads, experiments, and the registered queries."""
