"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize


def _signature(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
    return tuple(row)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node long, root long) of every node that has a smaller node in its component.

    The root is the smallest node. Every round turns each neighbourhood, first of
    larger and then of smaller nodes, into a star around its minimum; the rounds end
    when the edges are stars. Minima are pre-aggregated before each shuffle and the
    wide joins are plain equi-joins that adaptive execution can split, so a node with
    very many neighbours is not gathered in one task. Loops and repeated edges are
    ignored, nulls drop out, an empty table gives an empty one.
    """
    e = edges.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).where(f"{a} is not null and {b} is not null and hi <> lo").distinct()
    e = materialize(e, "edges")
    before = _signature(e)
    while before[0]:
        both = e.unionByName(e.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))
        least = both.groupBy(F.col("hi").alias("centre")).agg(F.min("lo").alias("m"))
        large = (
            both.where("lo > hi").join(least, F.col("hi") == F.col("centre"))
            .select(F.col("lo").alias("hi"), F.least("m", "hi").alias("lo")).distinct()
        )
        large = materialize(large, "stars")
        least = large.groupBy(F.col("hi").alias("centre")).agg(F.min("lo").alias("m"))
        small = large.join(least, F.col("hi") == F.col("centre"))
        e = materialize(
            small.select("hi", F.col("m").alias("lo")).unionByName(small.where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))).distinct(),
            "edges",
        )
        now = _signature(e)
        if now == before:
            break
        before = now
    return e.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
