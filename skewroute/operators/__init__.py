"""Operators of the router: heavy keys, buckets, schedule, routing, placement, baselines."""
