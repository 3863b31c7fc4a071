"""Registered queries: name -> (function of (spark, sf_dir), DuckDB SQL or None)."""

from __future__ import annotations

from skewroute.queries import figures, keys, models, relational, routed, streams

ALL = {**figures.QUERIES, **keys.QUERIES, **models.QUERIES, **routed.QUERIES, **relational.QUERIES, **streams.QUERIES}
