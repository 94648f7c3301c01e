"""Spark-native full-state circuit simulation over compressed amplitudes."""
