"""Scalar building blocks: keys, hash families, costs, measures and closed forms."""
