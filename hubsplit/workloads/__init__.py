"""Workloads: the queries that run each method, baseline, measure and operator on the given tables."""

from ..queries import REGISTRY
from . import extended, further, graphs, relational, streams

__all__ = ["REGISTRY", "extended", "further", "graphs", "relational", "streams"]
