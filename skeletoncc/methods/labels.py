"""From sample labels to labels of all items: spreading, representatives, label spread."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skeletoncc.functions import vec_std


def label_vector(w: Column, sample_labels: np.ndarray, k: int, empty: str = "null") -> Column:
    """s[j]: largest magnitude among the weights whose slot is in cluster j; null (or 0) if there are none."""
    out = []
    for j in range(k):
        slots = np.flatnonzero(np.asarray(sample_labels) == j)
        if len(slots):
            mags = [F.abs(w[int(z)]) for z in slots]
            out.append(F.greatest(*mags) if len(mags) > 1 else mags[0])
        else:
            out.append(F.lit(None).cast("double") if empty == "null" else F.lit(0.0))
    return F.array(*out)


def spread_labels(weights: DataFrame, sample_labels: np.ndarray, k: int, empty: str = "null") -> DataFrame:
    """(id, cluster, placed): the cluster of the largest entry of s, the smallest id of several.

    A row whose weights are all zero is not placed and gets the smallest cluster id.
    """
    s = label_vector(F.col("w"), sample_labels, k, empty)
    best = F.array_max(s)
    top = (F.array_position(s, best) - 1).cast("int")
    return weights.select("id", F.coalesce(top, F.lit(0)).alias("cluster"), (F.coalesce(best, F.lit(0.0)) > 0).alias("placed"))


def representatives(weights: DataFrame) -> DataFrame:
    """(id, slot, slots, placed): the sampled item of largest weight, and all that tie with it."""
    mags = F.transform("w", lambda x: F.abs(x))
    top = F.array_max(mags)
    ties = F.filter(F.transform(mags, lambda x, i: F.when(x == top, i)), lambda i: i.isNotNull())
    return weights.select("id", ties[0].alias("slot"), ties.alias("slots"), (top > 0).alias("placed"))


def check_anchor(weights: DataFrame, ids: np.ndarray) -> DataFrame:
    """Sampled items that aren't their own representative: empty when the property holds."""
    slots = weights.sparkSession.createDataFrame([(int(x), i) for i, x in enumerate(ids)], "id bigint, own int")
    return representatives(weights).join(F.broadcast(slots), "id").where("slot <> own")


def label_spread(weights: DataFrame, sample_labels: np.ndarray, k: int, ddof: int = 0, empty: str = "null") -> DataFrame:
    """(id, s, d): label vector and its standard deviation over the clusters."""
    s = label_vector(F.col("w"), sample_labels, k, empty)
    return weights.select("id", s.alias("s")).withColumn("d", vec_std(F.col("s"), ddof))


def spread_of(weights: DataFrame, sample_labels: np.ndarray, k: int) -> DataFrame:
    """(id, d): the standard deviation alone, in one vectorised pass that no label recompiles."""
    groups = [np.flatnonzero(np.asarray(sample_labels) == j) for j in range(k)]
    groups = [g for g in groups if len(g)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            w = batch.column(1)
            if not len(w):
                continue
            mags = np.abs(w.flatten().to_numpy()).reshape(len(w), -1)
            s = np.stack([mags[:, g].max(axis=1) for g in groups], axis=1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s.std(axis=1))], ["id", "d"])

    return weights.select("id", "w").mapInArrow(run, "id bigint, d double")


def far_shares(spreads: dict[str, DataFrame], q: float = 2.0, tail: str = "both") -> dict[str, tuple[float, float]]:
    """Of each named (id, d) table: the share of items far from the mean, and the value at or under which they are low.

    All tables are judged in two jobs, one for the moments and one for the shares.
    """
    both = reduce(DataFrame.unionByName, [df.select(F.lit(name).alias("axis"), "d") for name, df in spreads.items()]).where("d is not null")
    moments = {r["axis"]: (r["mu"], r["sd"] or 0.0) for r in both.groupBy("axis").agg(F.avg("d").alias("mu"), F.stddev_pop("d").alias("sd")).collect()}
    live = {a: (mu, sd) for a, (mu, sd) in moments.items() if sd > 1e-12 * max(abs(mu), 1e-300)}
    out = {a: (0.0, float("-inf")) for a in spreads}
    if not live:
        return out
    table = both.sparkSession.createDataFrame([(a, mu - q * sd, mu + q * sd if tail == "both" else float("inf")) for a, (mu, sd) in live.items()], "axis string, lo double, hi double")
    far = (F.col("d") <= F.col("lo")) | (F.col("d") >= F.col("hi"))
    for r in both.join(F.broadcast(table), "axis").groupBy("axis").agg(F.avg(far.cast("double")).alias("share"), F.first("lo").alias("lo")).collect():
        out[r["axis"]] = (r["share"], r["lo"])
    return out


def undersampled(spread: DataFrame, q: float = 2.0, tau: float = 0.125, tail: str = "both", ddof: int = 0, detector: str = "chebyshev", gap: float = 0.5, min_share: float = 0.02) -> tuple[bool, float, DataFrame]:
    """Whether too many items are far from the mean spread; the share; and (id) of the low ones.

    ``chebyshev`` flags items at least q deviations away (both sides, or the low one);
    ``gap`` splits the spread in two by its best one-dimensional two-group split over 64
    bins and fires when the low group's mean is under ``gap`` times the high one's.
    """
    dev = F.stddev_pop("d") if ddof == 0 else F.stddev_samp("d")
    row = spread.where("d is not null").agg(F.avg("d").alias("mu"), dev.alias("sd"), F.count("*").alias("n"), F.max("d").alias("top")).first()
    mu, sd, n, top = row["mu"], row["sd"] or 0.0, row["n"], row["top"]
    none = spread.where(F.lit(False)).select("id")
    if not n or sd <= 1e-12 * max(abs(mu), 1e-300):
        return False, 0.0, none
    if detector == "gap":
        bins = np.zeros(64)
        for r in spread.where("d is not null").groupBy(F.least(F.floor(F.col("d") / top * 64), F.lit(63)).alias("b")).count().collect():
            bins[int(r["b"])] = r["count"]
        mid = (np.arange(64) + 0.5) / 64 * top
        low_n, low_s = np.cumsum(bins)[:-1], np.cumsum(bins * mid)[:-1]
        high_n, high_s = n - low_n, (bins * mid).sum() - low_s
        ok = (low_n > 0) & (high_n > 0)
        gain = np.where(ok, low_s**2 / np.maximum(low_n, 1) + high_s**2 / np.maximum(high_n, 1), -1)
        cut = int(gain.argmax())
        share = float(low_n[cut] / n)
        fires = bool(ok[cut]) and low_s[cut] / low_n[cut] < gap * high_s[cut] / high_n[cut] and share > min_share
        return fires, share, spread.where(F.floor(F.col("d") / top * 64) <= cut).select("id")
    low = F.col("d") <= mu - q * sd
    far = low if tail == "low" else low | (F.col("d") >= mu + q * sd)
    share = float(spread.where("d is not null").agg(F.avg(far.cast("double"))).first()[0])
    return share > tau, share, spread.where(low).select("id")
