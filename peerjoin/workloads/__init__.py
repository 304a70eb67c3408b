"""Experiment workloads: queries and the DuckDB SQL that each must equal."""

from . import cases, grids, streams, studies, surround  # noqa: F401  they register their queries
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
