"""All queries of the library on the given tables."""

from ..queries import ORACLES, QUERIES
from . import bitemporal, collect, impute, outlier, patterns, relational, trust  # noqa: F401

__all__ = ["ORACLES", "QUERIES"]
