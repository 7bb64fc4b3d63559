"""Registered queries of the reference operators, and the SQL that each is held against."""

from .base import ORACLES, QUERIES
from . import detection, relational, splits, structures, transforms, views  # noqa: F401  they register themselves
from .detection import flagship

__all__ = ["ORACLES", "QUERIES", "flagship"]
