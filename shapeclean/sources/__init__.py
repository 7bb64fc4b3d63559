"""Readers, writers, and the fixtures derived from the given tables."""

from .fixtures import FIXTURES, fixture
from .tables import read_lines, read_source, table, union_of, write_clean_and_rejected

__all__ = ["FIXTURES", "fixture", "read_lines", "read_source", "table", "union_of", "write_clean_and_rejected"]
