"""Orthogonal non-negative three-factor baseline, by multiplicative updates."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.functions import uniform
from skeletoncc.matrix import AXES, CellMatrix
from skeletoncc.methods.alternating import CoClusterModel, array_argmax
from skeletoncc.methods.fused import list_array
from skeletoncc.methods.sampling import axis_norms, axis_probs, draw_race
from skeletoncc.plans import materialize

FLOOR = 1e-12
#: columns drawn for each row cluster, from which a start takes one each
DRAWN = 8


def start_factor(items: DataFrame, k: int, seed: int) -> DataFrame:
    """(id, f array): positive entries in (0.1, 1.1) from hashes."""
    return items.select("id", F.array(*[uniform(F.col("id"), seed * 1000 + j) + 0.1 for j in range(k)]).alias("f"))


def times(mat: CellMatrix, axis: str, other: DataFrame, width: int) -> DataFrame:
    """(id, x array): the matrix (rows of ``axis``) times the other side's factor."""
    key, far = AXES[axis], AXES["col" if axis == "row" else "row"]
    near = mat.cells.join(other.select(F.col("id").alias(far), "f"), far)
    return near.groupBy(F.col(key).alias("id")).agg(F.expr(f"array({', '.join(f'sum(value * f[{j}])' for j in range(width))}) AS x"))


def block(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy().reshape(len(column), -1)


def small_gram(left: DataFrame, right: DataFrame, a: int, b: int) -> np.ndarray:
    """F'X of two (id, array) tables: a partial product per task, summed place by place."""
    both = left.select("id", F.col("f").alias("p")).join(right.select("id", F.col(right.columns[1]).alias("q")), "id").select("p", "q")

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((a, b))
        for batch in batches:
            if batch.num_rows:
                total += block(batch.column(0)).T @ block(batch.column(1))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(a * b)), pa.array(total.ravel())], ["place", "part"])

    out = np.zeros(a * b)
    for r in both.mapInArrow(partial, "place bigint, part double").groupBy("place").agg(F.sum("part").alias("part")).collect():
        out[r["place"]] = r["part"]
    return out.reshape(a, b)


def unlike_columns(gram: np.ndarray, k: int) -> list[int]:
    """Places of up to k columns, each the one least explained by those before it (pivots of the scaled Gram matrix)."""
    length = np.sqrt(np.diag(gram))
    scaled = gram / np.outer(length, length)
    left, done, chosen = np.ones(len(gram)), np.zeros((len(gram), 0)), []
    for _ in range(min(k, len(gram))):
        at = int(np.argmax(left))
        if left[at] <= 1e-9:
            break
        done = np.column_stack([done, (scaled[:, at] - done @ done[at]) / np.sqrt(left[at])])
        left = left - done[:, -1] ** 2
        left[at] = 0.0
        chosen.append(at)
    return chosen


def drawn_start(mat: CellMatrix, k: int, seed: int) -> DataFrame:
    """(id, f array): the hashed start of the rows, lowered, plus k unlike columns of a draw in proportion to norm.

    Hashes alone hardly tell blocks apart where rows have thousands of cells, and the updates then need
    dozens of rounds to leave that start; columns of the matrix show the blocks at once.
    """
    start = start_factor(mat.axis("row"), k, seed)
    ids = [r["id"] for r in draw_race(axis_probs(axis_norms(mat, "col")), DRAWN * k, seed).collect()]
    if not ids:
        return start
    cells = mat.near("col", ids)
    wide = lambda chosen: cells.groupBy(F.col("row_id").alias("id")).agg(F.array(*[F.sum(F.when(F.col("col_id") == i, F.col("value")).otherwise(0.0)) for i in chosen]).alias("f"))
    drawn = materialize(wide(ids), "drawn")
    gram = small_gram(drawn, drawn, len(ids), len(ids))
    chosen = unlike_columns(gram, k)
    scale = np.sqrt(mat.size("row") / np.diag(gram)[chosen])
    parts = [F.coalesce(F.col("x")[at], F.lit(0.0)) * float(c) for at, c in zip(chosen, scale, strict=True)] + [F.lit(0.0)] * (k - len(chosen))
    both = start.join(drawn.select("id", F.col("f").alias("x")), "id", "left")
    return both.select("id", F.array(*[F.col("f")[j] * 0.1 + part for j, part in enumerate(parts)]).alias("f"))


def updated(factor: DataFrame, product: DataFrame, small: np.ndarray, denominator: np.ndarray) -> DataFrame:
    """f * sqrt((x S) / (f D)) entry by entry, floored above zero; one product a batch."""
    both = factor.join(product, "id", "left").select("id", "f", F.expr(f"coalesce(x, array_repeat(0D, {small.shape[0]})) AS x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                f, x = block(batch.column(1)), block(batch.column(2))
                new = np.maximum(FLOOR, f * np.sqrt((x @ small) / np.maximum(FLOOR, f @ denominator)))
                yield pa.RecordBatch.from_arrays([batch.column(0), list_array(new)], ["id", "f"])

    return both.mapInArrow(run, f"id {factor.schema['id'].dataType.simpleString()}, f array<double>")


@dataclass
class OrthogonalTriFactor:
    """M ~ F S G' with nearly orthogonal F and G; an item's label is its largest entry.

    ``start`` of the rows' factor: ``hashed``, or ``drawn`` columns of the matrix.
    """

    k: int
    l: int  # noqa: E741
    max_iter: int = 10
    seed: int = 1
    orthogonal: bool = True
    tol: float = 1e-5
    start: str = "hashed"

    def fit(self, mat: CellMatrix) -> CoClusterModel:
        mat.validate(nonneg=True)
        first = drawn_start(mat, self.k, self.seed) if self.start == "drawn" else start_factor(mat.axis("row"), self.k, self.seed)
        rows, cols = materialize(first, "f"), materialize(start_factor(mat.axis("col"), self.l, self.seed + 1), "g")
        core = 0.2 + np.eye(self.k, self.l)
        frob = mat.cells.agg(F.sum(F.col("value") * F.col("value"))).first()[0] or 0.0
        history, previous = [], None
        for i in range(1, self.max_iter + 1):
            rows, cols, core, error = self.step(mat, rows, cols, core, frob)
            history.append({"iteration": i, "objective": error, "moved_rows": None, "moved_cols": None, "flagged_rows": 0.0, "flagged_cols": 0.0, "resampled": ""})
            if previous is not None and abs(previous - error) <= self.tol * max(previous, 1e-12):
                break
            previous = error
        label = lambda df: df.select("id", array_argmax(F.col("f")).alias("cluster"))
        return CoClusterModel(materialize(label(rows), "labels"), materialize(label(cols), "labels"), self.k, self.l, history)

    def step(self, mat, rows, cols, core, frob):
        """One round of updates: columns, rows, then the middle factor."""
        mtf = materialize(times(mat, "col", rows, self.k), "mtf")
        bottom = small_gram(cols, mtf, self.l, self.k) @ core if self.orthogonal else core.T @ small_gram(rows, rows, self.k, self.k) @ core
        cols = materialize(updated(cols, mtf, core, bottom), "g")
        mg = materialize(times(mat, "row", cols, self.l), "mg")
        gtg = small_gram(cols, cols, self.l, self.l)
        ft_mg = small_gram(rows, mg, self.k, self.l)
        bottom = ft_mg @ core.T if self.orthogonal else core @ gtg @ core.T
        rows = materialize(updated(rows, mg, core.T, bottom), "f")
        ftf, ft_mg = small_gram(rows, rows, self.k, self.k), small_gram(rows, mg, self.k, self.l)
        core = core * np.sqrt(ft_mg / np.maximum(FLOOR, ftf @ core @ gtg))
        error = frob - 2 * float((core * ft_mg).sum()) + float(np.trace(core.T @ ftf @ core @ gtg))
        return rows, cols, core, error
