"""Joins of a large table of cells with a per-axis table, with the strategy of choice."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: rows of (bigint, int) that are safe to send to every executor (about 64 MB)
BROADCAST_ROWS = 4_000_000


def join_cells(cells: DataFrame, small: DataFrame, on: str, how: str = "inner", strategy: str = "auto", rows: int | None = None) -> DataFrame:
    """Join ``cells`` with ``small`` on one axis.

    ``auto`` broadcasts only when ``rows``, a checked count of ``small``, is known and
    within bounds; otherwise Catalyst and adaptive execution decide from sizes at run
    time. ``broadcast``, ``hash`` and ``merge`` force a strategy; ``bucket`` leaves both
    sides as they are laid out, for tables bucketed alike on ``on``.
    """
    if strategy == "broadcast" or strategy == "auto" and rows is not None and rows <= BROADCAST_ROWS:
        small = F.broadcast(small)
    elif strategy in ("hash", "merge"):
        small = small.hint({"hash": "shuffle_hash", "merge": "merge"}[strategy])
    elif strategy not in ("auto", "bucket"):
        raise ValueError(f"unknown strategy {strategy}")
    return cells.join(small, on, how)
