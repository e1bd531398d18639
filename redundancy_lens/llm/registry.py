"""Queries and oracles that the subpackage adds to the library's own."""

from redundancy_lens.llm.oracles import ORACLES
from redundancy_lens.llm.queries import QUERIES

__all__ = ["ORACLES", "QUERIES"]
