"""Registered queries with their SQL twins."""

from . import core, relational, streams, workloads
from .registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL", "core", "relational", "streams", "workloads"]
