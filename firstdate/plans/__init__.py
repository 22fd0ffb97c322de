"""Experiment workloads as queries, each with its DuckDB equivalent."""

from . import dating, relational, streams, texts  # noqa: F401  they register their queries
from .registry import QUERIES, SQL  # noqa: F401
