"""Skew-aware key grouping on Spark."""
