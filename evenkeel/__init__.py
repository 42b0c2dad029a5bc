"""Skew-aware parallel joins, their measures and their supporting operators for Spark."""
