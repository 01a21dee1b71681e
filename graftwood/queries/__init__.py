"""Every registered query of the engine and its SQL for comparison."""

from . import forests, functions, relational, streams  # noqa: F401
from .registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
