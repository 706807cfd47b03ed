"""Queries over the given tables, one for each method, baseline, measure and surrounding operator."""

from chunkgrid.workloads import arrays, matrices, relational
from chunkgrid.workloads.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "arrays", "matrices", "relational"]
