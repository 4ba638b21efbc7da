"""Full alternation on the whole matrix: the exact baseline.

A half-step joins the other side's labels to the cells, sums each item's cells per
cluster (one shuffle of z cells, combined before it), and scores the sums by one product
a batch with a small coefficient table. The block table for the next half-step comes from
the same sums, so a half-step is one write and one small aggregate.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skeletoncc.bits import bit_sums
from skeletoncc.matrix import AXES, CellMatrix
from skeletoncc.methods.objectives import Objective, Scores, assign, objective
from skeletoncc.plans import discard, join_cells, materialize
from skeletoncc.plans.joins import BROADCAST_ROWS

HISTORY = "iteration int, objective double, moved_rows bigint, moved_cols bigint, flagged_rows double, flagged_cols double, resampled string"


@dataclass(frozen=True)
class CoClusterModel:
    """Labels of both axes, the block table and the history of a fit."""

    row_labels: DataFrame
    col_labels: DataFrame
    k: int
    l: int  # noqa: E741
    history: list[dict] = field(default_factory=list)
    extra: dict = field(default_factory=dict)

    def blocks(self, mat: CellMatrix) -> DataFrame:
        """(row_cluster, col_cluster, total, n_cells, mean); n_cells counts all places of a block."""
        return block_table(mat, self.row_labels, self.col_labels)

    def history_frame(self, spark) -> DataFrame:
        names = [x.split()[0] for x in HISTORY.split(", ")]
        return spark.createDataFrame([tuple(h.get(n) for n in names) for h in self.history], HISTORY)

    def save(self, path: str) -> None:
        self.row_labels.write.mode("overwrite").parquet(f"{path}/row_labels")
        self.col_labels.write.mode("overwrite").parquet(f"{path}/col_labels")
        spark = self.row_labels.sparkSession
        self.history_frame(spark).write.mode("overwrite").parquet(f"{path}/history")
        spark.createDataFrame([(self.k, self.l)], "k int, l int").write.mode("overwrite").json(f"{path}/meta")

    @staticmethod
    def load(spark, path: str) -> CoClusterModel:
        meta = spark.read.json(f"{path}/meta").first()
        history = [r.asDict() for r in spark.read.parquet(f"{path}/history").orderBy("iteration").collect()]
        return CoClusterModel(spark.read.parquet(f"{path}/row_labels"), spark.read.parquet(f"{path}/col_labels"), meta["k"], meta["l"], history)


def block_table(mat: CellMatrix, row_labels: DataFrame, col_labels: DataFrame) -> DataFrame:
    """Totals, sizes and means of all blocks that have a row and a column."""
    r = row_labels.select(F.col("id").alias("row_id"), F.col("cluster").alias("row_cluster"))
    c = col_labels.select(F.col("id").alias("col_id"), F.col("cluster").alias("col_cluster"))
    sums = mat.cells.join(c, "col_id").groupBy("row_id", "col_cluster").agg(F.sum("value").alias("v")).join(r, "row_id").groupBy("row_cluster", "col_cluster").agg(F.sum("v").alias("total"))
    sizes = r.groupBy("row_cluster").agg(F.count("*").alias("nr")).crossJoin(c.groupBy("col_cluster").agg(F.count("*").alias("nc")))
    return sizes.join(sums, ["row_cluster", "col_cluster"], "left").select(
        "row_cluster", "col_cluster", F.coalesce("total", F.lit(0.0)).alias("total"), (F.col("nr") * F.col("nc")).alias("n_cells"),
        (F.coalesce("total", F.lit(0.0)) / (F.col("nr") * F.col("nc"))).alias("mean"))


def cluster_sums(mat: CellMatrix, axis: str, other_labels: DataFrame, n_other: int, labels: DataFrame, strategy: str = "auto", rows: int | None = None) -> DataFrame:
    """(id, cluster, sums array): each item's label and its sums over the other side's clusters."""
    key, other = AXES[axis], AXES["col" if axis == "row" else "row"]
    if mat.bits is not None and strategy == "auto" and rows is not None and rows <= BROADCAST_ROWS:
        # packed cells are counted against one mask a label instead of joined one by one
        sums = bit_sums(mat.bits[axis], other_labels.select("id", F.col("cluster").alias("g")), n_other).withColumnRenamed("x", "sums")
        return labels.join(sums, "id", "left").select("id", "cluster", F.expr(f"coalesce(sums, array_repeat(0D, {n_other})) AS sums"))
    near = join_cells(mat.cells, other_labels.select(F.col("id").alias(other), F.col("cluster").alias("h")), other, strategy=strategy, rows=rows)
    sums = near.groupBy(F.col(key).alias("id")).agg(F.expr(f"array({', '.join(f'sum(if(h = {h}, value, 0D))' for h in range(n_other))}) AS sums"))
    return labels.join(sums, "id", "left").select("id", "cluster", F.expr(f"coalesce(sums, array_repeat(0D, {n_other})) AS sums"))


def block_stats(sums: DataFrame, k: int, n_other: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Totals[g, h] and item counts[g] of labelled sums, and how many items moved if ``old`` labels are there (one small aggregate)."""
    moved = "count_if(old <> cluster)" if "old" in sums.columns else "0"
    got = sums.groupBy("cluster").agg(F.count("*").alias("n"), F.expr(f"{moved} AS moved"), F.expr(f"array({', '.join(f'sum(sums[{h}])' for h in range(n_other))}) AS totals")).collect()
    totals, items = np.zeros((k, n_other)), np.zeros(k)
    for r in got:
        items[r["cluster"]] = r["n"]
        totals[r["cluster"]] = r["totals"]
    return totals, items, sum(r["moved"] for r in got)


def relabel(sums: DataFrame, scores: Scores) -> DataFrame:
    """(id, old, cluster, sums) after one half-step; items without mass keep their label.

    One product a batch: the coefficients change in every half-step, and as literals of
    an expression each of them would be compiled anew.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                old = batch.column(1).to_numpy()
                x = batch.column(2).flatten().to_numpy().reshape(batch.num_rows, -1)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(assign(x, scores, old)), batch.column(2)], ["id", "old", "cluster", "sums"])

    return sums.select("id", F.col("cluster").cast("int"), "sums").mapInArrow(run, f"id {sums.schema['id'].dataType.simpleString()}, old int, cluster int, sums array<double>")


def cyclic_labels(items: DataFrame, k: int) -> DataFrame:
    """Start labels id mod k."""
    return items.select("id", F.pmod("id", F.lit(k)).cast("int").alias("cluster"))


def random_labels(items: DataFrame, k: int, seed: int) -> DataFrame:
    """Start labels from a hash of id and seed."""
    return items.select("id", F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(k)).cast("int").alias("cluster"))


@dataclass
class AlternatingCoClusterer:
    """Alternate exact half-steps on all rows and all columns until nothing moves."""

    k: int
    l: int  # noqa: E741
    objective: str | Objective = "kmeans"
    max_iter: int = 20
    tol: float = 1e-4
    seed: int | None = 1
    n_init: int = 1
    strategy: str = "auto"

    def fit(self, mat: CellMatrix, row_start: DataFrame | None = None, col_start: DataFrame | None = None) -> CoClusterModel:
        """Best of ``n_init`` starts; ``seed`` None starts from id mod k."""
        if objective(self.objective).nonneg:
            mat.validate(nonneg=True)
        runs = [self._once(mat, None if self.seed is None else self.seed + i, row_start, col_start) for i in range(self.n_init)]
        return min(runs, key=lambda m: m.history[-1]["objective"] if m.history else 0.0)

    def _once(self, mat, seed, row_start, col_start) -> CoClusterModel:
        which = objective(self.objective)
        start = lambda axis, k, salt: cyclic_labels(mat.axis(axis), k) if seed is None else random_labels(mat.axis(axis), k, seed * 2 + salt)
        rows = materialize(row_start if row_start is not None else start("row", self.k, 0), "rows")
        cols = materialize(col_start if col_start is not None else start("col", self.l, 1), "cols")
        n_rows, n_cols = rows.count(), cols.count()
        square = mat.cells.agg(F.sum(F.col("value") * F.col("value"))).first()[0] or 0.0
        history, previous = [], None
        row_sizes = self._sizes(rows, self.k)
        col_sizes = self._sizes(cols, self.l)
        totals = None
        for i in range(1, self.max_iter + 1):
            old = rows, cols
            rows, totals, row_sizes, moved_r = self._half(mat, "row", rows, cols, totals, row_sizes, col_sizes, which, n_cols)
            cols, totals, col_sizes, moved_c = self._half(mat, "col", cols, rows, totals.T, col_sizes, row_sizes, which, n_rows)
            totals = totals.T
            if i > 1:
                discard(*old)
            value = which.value(totals, row_sizes, col_sizes, square)
            history.append({"iteration": i, "objective": value, "moved_rows": moved_r, "moved_cols": moved_c, "flagged_rows": 0.0, "flagged_cols": 0.0, "resampled": ""})
            if moved_r + moved_c == 0 or previous is not None and abs(previous - value) <= self.tol * max(abs(previous), 1e-12):
                break
            previous = value
        return CoClusterModel(rows, cols, self.k, self.l, history)

    def _half(self, mat, axis, labels, others, totals, sizes, other_sizes, which, n_others):
        """New labels, block totals, sizes and the number of moves; ``totals`` of the labels as they are come from the half-step before."""
        k, n_other = len(sizes), len(other_sizes)
        sums = cluster_sums(mat, axis, others, n_other, labels, self.strategy, n_others)
        if totals is None:
            sums = materialize(sums, "sums")
            totals = block_stats(sums, k, n_other)[0]
        new = materialize(relabel(sums, which.scores(totals, sizes, other_sizes)), "labels")
        return new.select("id", "cluster"), *block_stats(new, k, n_other)

    @staticmethod
    def _sizes(labels: DataFrame, k: int) -> np.ndarray:
        out = np.zeros(k)
        for r in labels.groupBy("cluster").count().collect():
            out[r["cluster"]] = r["count"]
        return out


def objective_value(mat: CellMatrix, model: CoClusterModel, which: str | Objective) -> float:
    """Objective of given labels over the whole matrix."""
    totals, rows, cols = np.zeros((model.k, model.l)), np.zeros(model.k), np.zeros(model.l)
    for r in block_table(mat, model.row_labels, model.col_labels).collect():
        totals[r["row_cluster"], r["col_cluster"]] = r["total"]
    rows, cols = AlternatingCoClusterer._sizes(model.row_labels, model.k), AlternatingCoClusterer._sizes(model.col_labels, model.l)
    square = mat.cells.agg(F.sum(F.col("value") * F.col("value"))).first()[0] or 0.0
    return objective(which).value(totals, rows, cols, square)


def array_argmax(a: Column) -> Column:
    """Place of the largest entry, the first of several, as the cluster id."""
    return (F.array_position(a, F.array_max(a)) - 1).cast("int")
