"""Row and column decompositions from sampled rows and columns.

The sketch holds some weighted columns of the matrix. From the small Gram matrix of the
sketch come a basis of its column space, row by row, and the weights that express every
row by the admitted sample rows. Nothing of the size of an axis comes to the driver.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.bits import bit_sums
from skeletoncc.matrix import CellMatrix
from skeletoncc.methods.sampling import axis_norms, axis_probs, draw_race, draw_with_replacement, required_sample
from skeletoncc.plans import join_cells, materialize
from skeletoncc.plans.joins import BROADCAST_ROWS

__all__ = ["Basis", "Decomposition", "Sample", "admit_rows", "column_sketch", "core_matrix", "decompose", "required_sample"]


@dataclass(frozen=True)
class Sample:
    """Sampled items in slot order with their selection probabilities and weights."""

    ids: np.ndarray
    prob: np.ndarray
    psi: np.ndarray

    def frame(self, spark) -> DataFrame:
        rows = [(i, int(x), float(p), float(w)) for i, (x, p, w) in enumerate(zip(self.ids, self.prob, self.psi, strict=True))]
        return spark.createDataFrame(rows, "slot int, id bigint, prob double, psi double")

    @staticmethod
    def weighted(ids, prob) -> Sample:
        """Weights 1 / sqrt(count * prob), with the count that was admitted."""
        ids, prob = np.asarray(ids, np.int64), np.asarray(prob, np.float64)
        return Sample(ids, prob, 1 / np.sqrt(max(len(ids), 1) * prob))


@dataclass(frozen=True)
class Basis:
    """Leading right singular vectors (columns) and singular values of the sketch."""

    vectors: np.ndarray
    values: np.ndarray


@dataclass(frozen=True)
class Decomposition:
    """One axis expressed by its sample: the sketch, the basis, the admitted items and all weights."""

    mat: CellMatrix
    columns: Sample
    rows: Sample
    basis: Basis
    left: np.ndarray
    left_basis: DataFrame
    weights: DataFrame
    refused: int = 0
    constrained: bool = True
    tolerance: float = 0.0
    timings: dict[str, float] = field(default_factory=dict)
    near: DataFrame | None = None
    representatives: DataFrame | None = None


def column_sketch(mat: CellMatrix, columns: Sample) -> DataFrame:
    """(id, b array): the sampled columns times their weights; rows without a cell there are absent."""
    spark = mat.cells.sparkSession
    c = len(columns.ids)
    slots = columns.frame(spark).select("slot", F.col("id").alias("col_id"), F.col("psi").alias("weight"))
    near = mat.near("col", columns.ids).join(F.broadcast(slots), "col_id")
    value = F.col("value") * F.col("weight")
    sums = [F.sum(F.when(F.col("slot") == j, value).otherwise(0.0)) for j in range(c)]
    return near.groupBy(F.col("row_id").alias("id")).agg(F.array(*sums).alias("b"))


def _matrix(column: pa.ListArray, width: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def sketch_gram(sketch: DataFrame, width: int) -> np.ndarray:
    """B'B of the sketch: partial products per partition, summed by place."""
    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((width, width))
        for batch in batches:
            b = _matrix(batch.column(0), width)
            total += b.T @ b
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(width * width)), pa.array(total.ravel())], ["place", "part"])

    parts = sketch.select("b").mapInArrow(partial, "place bigint, part double").groupBy("place").agg(F.sum("part").alias("part"))
    gram = np.zeros(width * width)
    for r in parts.collect():
        gram[r["place"]] = r["part"]
    return gram.reshape(width, width)


def basis_of(gram: np.ndarray, rank: int | None = None, rcond: float = 1e-9) -> Basis:
    """Top eigenpairs of the Gram matrix, as singular vectors and values; tiny values are cut."""
    values, vectors = np.linalg.eigh(gram)
    values, vectors = values[::-1], vectors[:, ::-1]
    kept = values > rcond * max(values[0], 1e-300) if len(values) else np.zeros(0, bool)
    take = int(kept.sum()) if rank is None else min(rank, int(kept.sum()))
    return Basis(vectors[:, :take], np.sqrt(values[:take]))


def left_basis(sketch: DataFrame, basis: Basis) -> DataFrame:
    """(id, u array): each row's part of the left singular vectors, row by row."""
    width, take = basis.vectors.shape
    down = basis.vectors / basis.values if take else basis.vectors

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            u = _matrix(batch.column(1), width) @ down
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(u) + 1) * take, pa.int32()), pa.array(u.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], ["id", "u"])

    return sketch.select("id", "b").mapInArrow(run, "id bigint, u array<double>")


def admit_rows(ids, prob, u: np.ndarray, count: int, tolerance: float = 0.0, start: Sample | None = None, start_u: np.ndarray | None = None) -> tuple[list[int], int]:
    """Places of the candidates admitted, in race order, and how many were refused.

    A candidate must be its own best representative: in the weighted products of the
    basis rows, every admitted row's product with itself has to exceed its product with
    any other, both ways. A refused row can't be admitted later, since the admitted set
    only grows, so each candidate is judged once and the pass ends with the candidates.
    """
    chosen: list[int] = []
    kept_u = list(start_u) if start_u is not None else []
    kept_w = list(1 / np.asarray(start.prob)) if start is not None else []
    refused = 0
    for i, (p, row) in enumerate(zip(prob, u, strict=True)):
        if len(kept_u) >= count:
            break
        weight, own = 1 / p, float(row @ row)
        if own <= 0:
            refused += 1
            continue
        if kept_u:
            cross = np.abs(np.asarray(kept_u) @ row)
            w = np.asarray(kept_w)
            selves = np.einsum("ij,ij->i", np.asarray(kept_u), np.asarray(kept_u))
            if not ((w * selves > weight * cross * (1 + tolerance)).all() and (weight * own > w * cross * (1 + tolerance)).all()):
                refused += 1
                continue
        kept_u.append(row)
        kept_w.append(weight)
        chosen.append(i)
    return chosen, refused


def core_matrix(basis: Basis, rows: Sample, left: np.ndarray) -> np.ndarray:
    """The small middle matrix between the sketch and the admitted rows."""
    return (basis.vectors / basis.values) @ left.T * rows.psi


def row_weights(u_frame: DataFrame, rows: Sample, left: np.ndarray) -> DataFrame:
    """(id, w array): every row's weights over the sample slots."""
    toward = left.T * rows.psi**2
    p = toward.shape[1]
    take = toward.shape[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            w = _matrix(batch.column(1), take) @ toward
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(w) + 1) * p, pa.int32()), pa.array(w.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], ["id", "w"])

    return u_frame.mapInArrow(run, "id bigint, w array<double>")


def sampled_cells(mat: CellMatrix, rows: Sample, near: DataFrame | None = None) -> DataFrame:
    """(slot, col_id, value): the original cells of the sampled rows, from ``near`` if it holds them already."""
    slots = rows.frame(mat.cells.sparkSession).select("slot", F.col("id").alias("row_id"))
    source = mat.near("row", rows.ids) if near is None else near
    return source.join(F.broadcast(slots), "row_id").select("slot", "col_id", "value")


def sketch_columns(col_probs: DataFrame, count: int, seed: int, replacement: bool) -> Sample:
    """Sketch columns drawn with replacement, or by the race."""
    drawn = draw_with_replacement(col_probs, count, seed) if replacement else draw_race(col_probs, count, seed)
    got = drawn.orderBy("slot" if replacement else "key").collect()
    return Sample.weighted([r["id"] for r in got], [r["prob"] for r in got])


def choose_rows(row_probs: DataFrame, u_frame: DataFrame, count: int, seed: int, over: int = 8, tolerance: float = 0.0, constrained: bool = True, exclude: list[int] | DataFrame | None = None, most: int = 4000, start: Sample | None = None, start_u: np.ndarray | None = None, first: list[dict] | None = None) -> tuple[Sample, np.ndarray, int]:
    """Admitted rows with their basis vectors: pages of race candidates until enough pass.

    Each page is a bounded number of rows; the search ends after ``most`` candidates, so
    that matrices with few different rows give fewer rows than asked instead of no end.
    ``first`` is the first page (id, prob, key, u) where it is known already.
    """
    if isinstance(exclude, DataFrame):
        row_probs = row_probs.join(exclude.select("id"), "id", "left_anti")
    elif exclude:
        row_probs = row_probs.where(~F.col("id").isin([int(i) for i in exclude]))
    have = 0 if start is None else len(start.ids)
    target = have + count
    ids = [] if start is None else list(start.ids)
    prob = [] if start is None else list(start.prob)
    left = [] if start_u is None else list(start_u)
    refused, seen, after = 0, 0, None
    taken = set(ids)
    while len(ids) < target and seen < most:
        if first is not None and not seen:
            found = first
        else:
            # where the first page isn't enough, the rest of the bound comes at once: few jobs, and still few rows
            page = draw_race(row_probs, most - seen if seen else min(max(over * count, 32), most), seed, after)
            found = page.join(u_frame, "id", "left").orderBy("key", "id").collect()
        if not found:
            break
        seen += len(found)
        after = (found[-1]["key"], found[-1]["id"])
        ok = [r for r in found if r["u"] is not None and r["id"] not in taken]
        if ok:
            u = np.array([r["u"] for r in ok])
            p = np.array([r["prob"] for r in ok])
            if constrained:
                state = Sample.weighted(ids, prob) if ids else None
                pick, bad = admit_rows([r["id"] for r in ok], p, u, target, tolerance, state, np.array(left) if left else None)
                refused += bad
            else:
                pick = list(range(min(target - len(ids), len(ok))))
            for i in pick:
                ids.append(ok[i]["id"])
                prob.append(ok[i]["prob"])
                left.append(u[i])
                taken.add(ok[i]["id"])
    width = len(left[0]) if left else 0
    return Sample.weighted(ids, prob), np.array(left).reshape(len(left), width), refused


def decompose(mat: CellMatrix, p: int, c: int, rank: int | None = 5, seed: int = 1, replacement: bool = True, constrained: bool = True, tolerance: float = 0.0, exclude: list[int] | DataFrame | None = None, exclude_cols: list[int] | None = None, weights: str = "cur", norms: tuple[DataFrame, DataFrame] | None = None, how: str = "norm") -> Decomposition:
    """Express all rows by at most ``p`` of them, chosen with a sketch of ``c`` columns.

    ``rank`` None keeps every singular pair of the sketch. ``constrained`` False leaves
    the self-representation test out. ``weights`` ``svd`` projects each row on the space
    of the sampled rows instead of using the sketch (slower, smallest error).
    """
    row_norms, col_norms = norms or (axis_norms(mat, "row"), axis_norms(mat, "col"))
    row_probs, col_probs = materialize(axis_probs(row_norms, how), "probs"), axis_probs(col_norms, how)
    if exclude_cols:
        col_probs = col_probs.where(~F.col("id").isin([int(i) for i in exclude_cols]))
    columns = sketch_columns(col_probs, c, seed, replacement)
    if not len(columns.ids):
        raise ValueError("the matrix has no cells")
    sketch = materialize(column_sketch(mat, columns), "sketch")
    basis = basis_of(sketch_gram(sketch, len(columns.ids)), rank)
    u = left_basis(sketch, basis)
    rows, left, refused = choose_rows(row_probs, u, p, seed + 1, tolerance=tolerance, constrained=constrained, exclude=exclude)
    if weights == "svd":
        w = project_svd(mat, rows)
    else:
        w = row_weights(u, rows, left)
    return Decomposition(mat, columns, rows, basis, left, u, materialize(w, "weights"), refused, constrained, tolerance)


def extend_rows(dec: Decomposition, probs: DataFrame, count: int, seed: int) -> Decomposition:
    """The same sketch with up to ``count`` more admitted rows drawn from ``probs``; weights are rescaled."""
    rows, left, refused = choose_rows(probs, dec.left_basis, count, seed, constrained=dec.constrained, tolerance=dec.tolerance, start=dec.rows, start_u=dec.left)
    w = materialize(row_weights(dec.left_basis, rows, left), "weights")
    late = sorted(set(map(int, rows.ids)) - set(map(int, dec.rows.ids)))
    near = dec.near.unionByName(materialize(dec.mat.near("row", late), "near")).dropDuplicates(["row_id", "col_id"]) if dec.near is not None and late else dec.near
    return Decomposition(dec.mat, dec.columns, rows, dec.basis, left, dec.left_basis, w, dec.refused + refused, dec.constrained, dec.tolerance, dec.timings, near)


def sample_products(mat: CellMatrix, rows: Sample) -> tuple[DataFrame, np.ndarray]:
    """(id, x array) = each row's products with the sampled rows, and the products among these."""
    p = len(rows.ids)
    near = sampled_cells(mat, rows)
    if mat.bits is not None and mat.size("col") <= BROADCAST_ROWS:
        # the sampled rows are bits as well: a product is the number of bits in common
        found = bit_sums(mat.bits["row"], near.select(F.col("col_id").alias("id"), F.col("slot").alias("g")), p)
        products = materialize(found.where(F.exists("x", lambda v: v > 0)), "products")
    else:
        # one dense list a column, so that a cell stays one row
        values = near.groupBy("col_id").agg(F.array(*[F.sum(F.when(F.col("slot") == j, F.col("value")).otherwise(0.0)) for j in range(p)]).alias("xs"))
        values = materialize(values, "values")
        each = join_cells(mat.cells, values, "col_id", rows=values.count() * (p + 1))
        sums = [F.sum(F.col("value") * F.col("xs")[j]) for j in range(p)]
        products = materialize(each.groupBy(F.col("row_id").alias("id")).agg(F.array(*sums).alias("x")), "products")
    own = {r["id"]: r["x"] for r in products.where(F.col("id").isin([int(i) for i in rows.ids])).collect()}
    return products, np.array([own.get(int(i), [0.0] * p) for i in rows.ids])


def project_svd(mat: CellMatrix, rows: Sample, rcond: float = 1e-10) -> DataFrame:
    """(id, w array): the best weights for the given sample rows, by projection."""
    products, gram = sample_products(mat, rows)
    inverse, p = np.linalg.pinv(gram, rcond, hermitian=True), len(rows.ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            w = _matrix(batch.column(1), p) @ inverse
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(len(w) + 1) * p, pa.int32()), pa.array(w.ravel()))], ["id", "w"])

    return products.mapInArrow(run, "id bigint, w array<double>")


def relative_error(mat: CellMatrix, rows: Sample, weights: DataFrame) -> float:
    """Frobenius norm of the difference over that of the matrix, without forming either product."""
    products, gram = sample_products(mat, rows)
    p = len(rows.ids)
    both = weights.select("id", "w").join(products, "id", "left").select("w", F.coalesce("x", F.array(*[F.lit(0.0)] * p)).alias("x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = 0.0
        for batch in batches:
            w, x = _matrix(batch.column(0), p), _matrix(batch.column(1), p)
            total += float((w @ gram * w).sum() - 2 * (w * x).sum())
        yield pa.RecordBatch.from_arrays([pa.array([total])], ["part"])

    part = both.mapInArrow(run, "part double").agg(F.sum("part")).first()[0] or 0.0
    frob = axis_norms(mat, "row").agg(F.sum("norm")).first()[0] or 0.0
    return float(np.sqrt(max(frob + part, 0.0) / frob)) if frob else 0.0


def check_qualified(dec: Decomposition, eps: float = 1.0) -> dict[str, float | bool]:
    """The three constraints on a decomposition: error, sample rows are original rows, self-representation."""
    error = relative_error(dec.mat, dec.rows, dec.weights)
    known = dec.mat.axis("row").where(F.col("id").isin([int(i) for i in dec.rows.ids])).count()
    own = dec.weights.where(F.col("id").isin([int(i) for i in dec.rows.ids])).collect()
    slot = {int(x): i for i, x in enumerate(dec.rows.ids)}
    margins = []
    for r in own:
        w, s = np.abs(np.array(r["w"])), slot[r["id"]]
        margins.append(w[s] - np.delete(w, s).max(initial=0.0))
    return {"error": error, "small_error": error <= eps, "original_rows": known == len(set(dec.rows.ids.tolist())), "self_representing": bool(min(margins, default=1.0) > 0), "worst_margin": float(min(margins, default=0.0))}
