"""Grouped aggregation that combines equal-key rows as early as possible, written for Spark."""
