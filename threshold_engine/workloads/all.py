"""Importing this module registers every workload."""

from . import graphlike, laws, ops, paths, streams, tables, tpch  # noqa: F401
from .registry import ORACLES, QUERIES  # noqa: F401
