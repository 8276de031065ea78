"""Exact cut search over cells: on the driver, as subtree tasks, or as waves of aggregations."""
