"""Strategies, queries and workloads."""


def load_all():
    """(queries, SQL) of everything outside the training-data subpackage."""
    from . import catalogue, core_queries, streaming_queries, workloads  # noqa: F401
    from .registry import ORACLES, QUERIES

    return dict(QUERIES), dict(ORACLES)
