"""Norms, selection probabilities and repeatable draws."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.functions import uniform
from skeletoncc.matrix import AXES, CellMatrix


def axis_norms(mat: CellMatrix, axis: str = "row", power: float = 2) -> DataFrame:
    """(id, n_cells, norm): sum of |value| ** power of every item that has cells."""
    if power == 2 and mat.norms is not None:
        return mat.norms.where(F.col("axis") == axis).select("id", "n_cells", "norm")
    v = F.col("value")
    mass = v * v if power == 2 else F.pow(F.abs(v), power)
    return mat.cells.groupBy(F.col(AXES[axis]).alias("id")).agg(F.count("*").alias("n_cells"), F.sum(mass).alias("norm"))


def both_norms(mat: CellMatrix) -> DataFrame:
    """(axis, id, norm) of both axes from one scan, by grouping sets."""
    return mat.with_norms().norms.select("axis", "id", "norm")


def axis_probs(norms: DataFrame, how: str = "norm") -> DataFrame:
    """(id, prob): in proportion to the norm, or alike for all items (``uniform``)."""
    w = F.col("norm") if how == "norm" else F.lit(1.0)
    total = norms.agg(F.sum(w).alias("total"))
    return norms.crossJoin(F.broadcast(total)).select("id", (w / F.col("total")).alias("prob"))


def race_key(seed: int):
    """Exponential race: the item with the smallest -ln(u) / prob comes first."""
    return -F.log(uniform(F.col("id"), seed)) / F.col("prob")


def draw_race(probs: DataFrame, limit: int, seed: int, after: tuple[float, int] | None = None) -> DataFrame:
    """(id, prob, key): the first ``limit`` items in the order of a draw without replacement.

    ``after`` gives the key and id of the last item of an earlier page.
    """
    keyed = probs.where("prob > 0").withColumn("key", race_key(seed))
    if after is not None:
        keyed = keyed.where((F.col("key") > after[0]) | ((F.col("key") == after[0]) & (F.col("id") > after[1])))
    return keyed.orderBy("key", "id").limit(limit)


def _mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads all bits."""
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def slot_race(norms: DataFrame, counts: dict[str, int], seed: int) -> DataFrame:
    """(axis, slot, id, norm): independent draws in proportion to norm, with replacement.

    Every slot is a race of its own: the least -ln(u) / norm over all items of the axis,
    with u from a hash of seed, slot and id. Partitions keep one leader per slot, so that
    no item is moved and no running sum over an axis is needed. ``norms`` is (axis, id, norm).
    """
    def leaders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = {a: (np.full(k, np.inf), np.zeros(k, np.int64), np.zeros(k)) for a, k in counts.items()}
        for batch in batches:
            axes, all_ids, all_norms = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(), batch.column(2).to_numpy()
            for a, (key, ids, mass) in best.items():
                own = (axes == a) & (all_norms > 0)
                own_ids, own_mass = all_ids[own], all_norms[own]
                if not len(own_ids):
                    continue
                for slot in range(len(key)):
                    salt = _mixed(np.array([(seed * 1_000_003 + slot) & (2**64 - 1)], np.uint64))
                    u = ((_mixed(own_ids.view(np.uint64) ^ salt) >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53
                    keys = -np.log(u) / own_mass
                    at = np.lexsort((own_ids, keys))[0] if len(keys) < 64 else int(keys.argmin())
                    if (keys[at], own_ids[at]) < (key[slot], ids[slot]):
                        key[slot], ids[slot], mass[slot] = keys[at], own_ids[at], own_mass[at]
        for a, (key, ids, mass) in best.items():
            done = np.flatnonzero(np.isfinite(key))
            yield pa.RecordBatch.from_arrays([pa.array([a] * len(done), pa.string()), pa.array(done.astype(np.int32)), pa.array(key[done]), pa.array(ids[done]), pa.array(mass[done])], ["axis", "slot", "key", "id", "norm"])

    led = norms.select("axis", F.col("id").cast("bigint").alias("id"), F.col("norm").cast("double").alias("norm")).mapInArrow(leaders, "axis string, slot int, key double, id bigint, norm double")
    return led.groupBy("axis", "slot").agg(F.min(F.struct("key", "id", "norm")).alias("x")).select("axis", "slot", "x.id", "x.norm")


def draw_with_replacement(probs: DataFrame, count: int, seed: int) -> DataFrame:
    """(slot, id, prob): ``count`` independent draws in proportion to prob."""
    led = slot_race(probs.select(F.lit("row").alias("axis"), "id", F.col("prob").alias("norm")), {"row": count}, seed)
    return led.select("slot", "id", F.col("norm").alias("prob")).orderBy("slot")


def required_sample(rank: int, eps: float, delta: float) -> tuple[int, int]:
    """Sketch columns and sampled rows for which the error bound holds with probability 1 - delta."""
    n = int(np.ceil((1 + np.sqrt(8 * np.log(1 / delta))) ** 2 / eps**4))
    return n, int(np.ceil(rank / (delta**2 * eps**2)))
