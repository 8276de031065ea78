"""Spark-native release of person-level tables under per-value diversity thresholds."""
