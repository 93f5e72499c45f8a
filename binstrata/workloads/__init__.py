"""Named queries over the given tables, each with its DuckDB counterpart where SQL has one."""

from binstrata.workloads import accuracy, around, experiments, indexing, sampling
from binstrata.workloads.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "accuracy", "around", "experiments", "indexing", "sampling"]
