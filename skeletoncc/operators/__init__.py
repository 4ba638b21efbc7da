"""Composed operators around the methods: as-of, range and interval joins, salted sums, display order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(events: DataFrame, states: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each event with the last known value at or before its time (nulls where none is known).

    One union and one window per key; equal times count the state first.
    """
    cols = [c for c in events.columns if c not in (key, at)]
    left = events.select(key, at, F.lit(1).alias("_k"), F.struct(*cols).alias("_e"), F.lit(None).cast(dict(states.dtypes)[value]).alias(value))
    right = states.select(key, at, F.lit(0).alias("_k"), F.lit(None).cast(dict(left.dtypes)["_e"]).alias("_e"), value)
    seen = Window.partitionBy(key).orderBy(at, "_k").rowsBetween(Window.unboundedPreceding, 0)
    return left.unionByName(right).withColumn(value, F.last(value, ignorenulls=True).over(seen)).where("_k = 1").select(key, at, "_e.*", value)


def range_join(points: DataFrame, spans: DataFrame, point: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points inside [lo, hi): both sides meet on buckets of ``width``, then the bounds decide."""
    p = points.withColumn("_b", F.floor(F.col(point) / width))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(s, "_b").where((F.col(point) >= F.col(lo)) & (F.col(point) < F.col(hi))).drop("_b")


def interval_pairs(events: DataFrame, key: str, at: str, item: str, seconds: int) -> DataFrame:
    """(a, b) items of one key with 0 < b - a <= seconds, by a bucketed equi-join; repeated rows pair as often as they occur.

    Times are rounded to seconds, halves to the even one.
    """
    t = F.rint(F.unix_micros(F.col(at).cast("timestamp")) / 1e6).cast("bigint")
    base = events.select(key, F.col(item).alias("a"), t.alias("ta"))
    left = base.withColumn("_b", F.explode(F.array(F.floor(F.col("ta") / seconds), F.floor(F.col("ta") / seconds) + 1)))
    right = base.select(key, F.col("a").alias("b"), F.col("ta").alias("tb")).withColumn("_b", F.floor(F.col("tb") / seconds))
    # the second side is in one bucket, so that a pair meets once
    return left.join(right, [key, "_b"]).where((F.col("tb") > F.col("ta")) & (F.col("tb") - F.col("ta") <= seconds)).select("a", "b")


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Two-stage sum: a hot key is first summed in ``salts`` parts."""
    salted = df.withColumn("_s", F.pmod(F.xxhash64(*df.columns), F.lit(salts)))
    return salted.groupBy(key, "_s").agg(F.sum(value).alias("_v")).groupBy(key).agg(F.sum("_v").alias(value))


def reorder(cells: DataFrame, row_labels: DataFrame, col_labels: DataFrame) -> DataFrame:
    """Cells with the clusters of both axes, in display order of the blocks."""
    r = row_labels.select(F.col("id").alias("row_id"), F.col("cluster").alias("row_cluster"))
    c = col_labels.select(F.col("id").alias("col_id"), F.col("cluster").alias("col_cluster"))
    return cells.join(r, "row_id").join(c, "col_id").orderBy("row_cluster", "row_id", "col_cluster", "col_id")


def top_terms(cells: DataFrame, row_labels: DataFrame, k: int) -> DataFrame:
    """(cluster, col_id, total, place): the k heaviest columns of each row cluster."""
    sums = cells.join(row_labels.select(F.col("id").alias("row_id"), "cluster"), "row_id").groupBy("cluster", "col_id").agg(F.sum("value").alias("total"))
    place = F.row_number().over(Window.partitionBy("cluster").orderBy(F.desc("total"), "col_id"))
    return sums.withColumn("place", place).where(F.col("place") <= k)
