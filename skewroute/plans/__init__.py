"""Evaluation plans: balance of real keys, Monte-Carlo grids, instrumentation."""
