"""The experiments' queries on the given tables, the operators around them, and DuckDB twins."""

from . import experiments, measures, operators, samples
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "experiments", "measures", "operators", "samples"]
