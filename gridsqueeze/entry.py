"""All queries of the engine, without the training-data operators."""

from gridsqueeze import queries as _methods  # noqa: F401  registers
from gridsqueeze import queries_ops as _operators  # noqa: F401  registers
from gridsqueeze.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
