"""Every registered query of the engine, and the DuckDB statement it is held against."""

from . import compare, method, relational, stream  # noqa: F401
from .method import flagship
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "flagship"]
