"""Algebra over runs, its rewrite rules, and the cost model."""
