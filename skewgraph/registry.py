"""Queries and SQL oracles of the graph library."""

from __future__ import annotations

from .plans import catalogue, surface
from .sources import graphs


def flagship(spark, sf_dir):
    """Hybrid cut of the commerce graph and ten rounds of PageRank on the adaptive engine."""
    return catalogue.FOUND["pagerank_10"][0](spark, sf_dir)


def _all():
    plain = {f"graph_{n}": (f, graphs.SQL[n]) for n, f in graphs.GRAPHS.items()}
    return plain | catalogue.FOUND | surface.FOUND


def queries():
    return {n: f for n, (f, _) in _all().items()}


def oracle_sql():
    return {n: s for n, (_, s) in _all().items() if s}
