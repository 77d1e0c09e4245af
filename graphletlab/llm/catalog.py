"""Queries and SQL of this subpackage and of the corpus pipeline, for __spark_entry__.py."""

from graphletlab.llm.oracles import ORACLES
from graphletlab.llm.queries import QUERIES

__all__ = ["ORACLES", "QUERIES"]
