"""Row and column decompositions made together.

Sketch and candidates of both axes are drawn from the kept norms in one job, and one read
of the matrix gathers the cells of all drawn rows and columns. Every later step works on
these cells, so its cost follows the sample sizes times the axes and not the matrix.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.matrix import CellMatrix
from skeletoncc.methods.decompose import Basis, Decomposition, Sample, basis_of, choose_rows, project_svd
from skeletoncc.methods.sampling import draw_race, slot_race
from skeletoncc.plans import materialize

OTHER = {"row": "col", "col": "row"}
#: items whose -ln(u) / prob is drawn a page at a time, for each item wanted
OVER = 8


def scatter(slots: pa.ListArray, values: pa.ListArray, width: int) -> np.ndarray:
    """Rows of (slot, value) lists as a dense block."""
    size = np.diff(slots.offsets.to_numpy())
    out = np.zeros((len(size), width))
    out[np.repeat(np.arange(len(size)), size), slots.flatten().to_numpy()] = values.flatten().to_numpy()
    return out


def list_array(block: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(block) + 1, dtype=np.int32) * block.shape[1]), pa.array(block.ravel()))


@dataclass(frozen=True)
class Draw:
    """For each axis: the sketch drawn from it, and a page of candidates in race order."""

    sketch: dict[str, Sample]
    page: dict[str, list[dict]]


def draw_both(norms: DataFrame, totals: dict[str, float], sketch: dict[str, int], wanted: dict[str, int], seed: int, replacement: bool) -> Draw:
    """Sketches and candidate pages of both axes, in one job over the norms."""
    probs = {a: norms.where(F.col("axis") == a).select("id", (F.col("norm") / F.lit(totals[a])).alias("prob")) for a in OTHER}
    shape = lambda df, a, kind: df.select(F.lit(kind).alias("kind"), F.lit(a).alias("axis"), "key", "id", "prob")
    parts = [shape(draw_race(probs[a], max(OVER * wanted[a], 32), seed + 1), a, "page") for a in OTHER]
    if replacement:
        share = F.col("norm") / F.when(F.col("axis") == "row", totals["row"]).otherwise(totals["col"])
        parts.append(slot_race(norms, sketch, seed).select(F.lit("sketch").alias("kind"), "axis", F.col("slot").cast("double").alias("key"), "id", share.alias("prob")))
    else:
        parts += [shape(draw_race(probs[a], sketch[a], seed), a, "sketch") for a in OTHER]
    got: dict[tuple, list[dict]] = {(kind, a): [] for kind in ("sketch", "page") for a in OTHER}
    for r in parts[0].unionByName(parts[1]).unionByName(parts[2]).collect() if replacement else [r for p in parts for r in p.collect()]:
        got[r["kind"], r["axis"]].append(r.asDict())
    for rows in got.values():
        rows.sort(key=lambda r: (r["key"], r["id"]))
    return Draw({a: Sample.weighted([r["id"] for r in got["sketch", a]], [r["prob"] for r in got["sketch", a]]) for a in OTHER}, {a: got["page", a] for a in OTHER})


def sketches(near: DataFrame, drawn: dict[str, Sample]) -> DataFrame:
    """(axis, id, s, v): every item's weighted values at the sketch of the other axis, as sparse lists."""
    spark = near.sparkSession
    rows = [(a, int(i), z, float(w)) for a, sample in drawn.items() for z, (i, w) in enumerate(zip(sample.ids, sample.psi, strict=True))]
    slots = spark.createDataFrame(rows, "axis string, id bigint, slot int, weight double")
    cells = near.join(F.broadcast(slots), ["axis", "id"]).select("axis", "other", F.struct("slot", (F.col("value") * F.col("weight")).alias("v")).alias("e"))
    listed = cells.groupBy("axis", "other").agg(F.collect_list("e").alias("e"))
    return listed.select(F.when(F.col("axis") == "row", "col").otherwise("row").alias("axis"), F.col("other").alias("id"), F.col("e.slot").alias("s"), F.col("e.v").alias("v"))


def grams_and_rows(sketch: DataFrame, widths: dict[str, int], wanted: dict[str, list[int]]) -> tuple[dict[str, np.ndarray], dict[str, np.ndarray]]:
    """B'B of both sketches and B's rows of the wanted ids, from one pass with partial sums."""
    place = {a: {i: k for k, i in enumerate(ids)} for a, ids in wanted.items()}

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {a: np.zeros((w + len(wanted[a]), w)) for a, w in widths.items()}
        for batch in batches:
            axes = batch.column(0).to_numpy(zero_copy_only=False)
            for a, w in widths.items():
                own = batch.filter(pa.array(axes == a))
                if own.num_rows:
                    b = scatter(own.column(2), own.column(3), w)
                    total[a][:w] += b.T @ b
                    ids = own.column(1).to_numpy()
                    for k in np.flatnonzero(np.isin(ids, wanted[a])):
                        total[a][w + place[a][int(ids[k])]] = b[k]
        for a, t in total.items():
            at = np.flatnonzero(t.ravel())
            yield pa.RecordBatch.from_arrays([pa.array([a] * len(at), pa.string()), pa.array(at), pa.array(t.ravel()[at])], ["axis", "place", "part"])

    flat = {a: np.zeros((w + len(wanted[a])) * w) for a, w in widths.items()}
    for r in sketch.mapInArrow(partial, "axis string, place bigint, part double").groupBy("axis", "place").agg(F.sum("part").alias("part")).collect():
        flat[r["axis"]][r["place"]] = r["part"]
    whole = {a: x.reshape(-1, widths[a]) for a, x in flat.items()}
    return {a: x[: widths[a]] for a, x in whole.items()}, {a: x[widths[a] :] for a, x in whole.items()}


def weights_and_representatives(sketch: DataFrame, towards: dict[str, np.ndarray]) -> DataFrame:
    """(axis, id, w, slot, slots, placed): weights over the sample, and the slots of largest weight."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            axes = batch.column(0).to_numpy(zero_copy_only=False)
            for a, toward in towards.items():
                own = batch.filter(pa.array(axes == a))
                if not own.num_rows:
                    continue
                w = scatter(own.column(2), own.column(3), toward.shape[0]) @ toward
                mags = np.abs(w)
                top = mags.max(axis=1)
                tie = mags == top[:, None]
                ends = np.concatenate([[0], np.cumsum(tie.sum(axis=1))]).astype(np.int32)
                slots = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.nonzero(tie)[1].astype(np.int32)))
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), list_array(w), pa.array(mags.argmax(axis=1).astype(np.int32)), slots, pa.array(top > 0)], ["axis", "id", "w", "slot", "slots", "placed"])

    return sketch.mapInArrow(run, "axis string, id bigint, w array<double>, slot int, slots array<int>, placed boolean")


def basis_rows(sketch: DataFrame, axis: str, basis: Basis) -> DataFrame:
    """(id, u array) of one axis."""
    width, take = basis.vectors.shape
    down = basis.vectors / basis.values if take else basis.vectors

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), list_array(scatter(batch.column(1), batch.column(2), width) @ down)], ["id", "u"])

    return sketch.where(F.col("axis") == axis).select("id", "s", "v").mapInArrow(run, "id bigint, u array<double>")


def decompose_both(mat: CellMatrix, p: int, c: int, rank: int | None = 5, seed: int = 1, replacement: bool = True, constrained: bool = True, tolerance: float = 0.0, exclude: list[int] | None = None, exclude_cols: list[int] | None = None, weights: str = "cur", how: str = "norm") -> tuple[Decomposition, Decomposition]:
    """Rows by at most ``p`` rows and columns by at most ``c`` columns; options as in ``decompose``.

    Without kept norms one scan computes them; one more read gathers the sampled cells.
    Ids in ``exclude`` and ``exclude_cols`` are drawn neither as candidates nor for a sketch.
    """
    took, began = {}, time.perf_counter()

    def lap(name: str) -> None:
        nonlocal began
        took[name], began = time.perf_counter() - began, time.perf_counter()

    mat = mat.with_norms()
    lap("norms")
    norms = mat.norms.select("axis", "id", (F.col("norm") if how == "norm" else F.lit(1.0)).alias("norm"))
    for axis, ids in (("row", exclude), ("col", exclude_cols)):
        if ids:
            norms = norms.where((F.col("axis") != axis) | ~F.col("id").isin([int(i) for i in ids]))
    totals = {r["axis"]: r["t"] for r in norms.groupBy("axis").agg(F.sum("norm").alias("t")).collect()}
    if len(totals) < 2 or not all(totals.values()):
        raise ValueError("the matrix has no cells")
    wanted, sketch_size = {"row": p, "col": c}, {"row": p, "col": c}
    draw = draw_both(norms, totals, sketch_size, wanted, seed, replacement)
    lap("draw")
    sides = {a: mat.near(a, [*draw.sketch[a].ids, *[r["id"] for r in draw.page[a]]]) for a in OTHER}
    turned = lambda a, df: df.select(F.lit(a).alias("axis"), F.col(f"{a}_id").alias("id"), F.col(f"{OTHER[a]}_id").alias("other"), "value")
    near = materialize(turned("row", sides["row"]).unionByName(turned("col", sides["col"])), "near")
    lap("read")
    sketch = materialize(sketches(near, draw.sketch), "sketch")
    widths = {a: len(draw.sketch[OTHER[a]].ids) for a in OTHER}
    pages = {a: [r["id"] for r in draw.page[a]] for a in OTHER}
    grams, rows_of = grams_and_rows(sketch, widths, pages)
    bases = {a: basis_of(grams[a], rank) for a in OTHER}
    found = {}
    for a in OTHER:
        u = rows_of[a] @ (bases[a].vectors / bases[a].values)
        first = [r | {"u": x} for r, x in zip(draw.page[a], u, strict=True)]
        probs = norms.where(F.col("axis") == a).select("id", (F.col("norm") / F.lit(totals[a])).alias("prob"))
        found[a] = choose_rows(probs, basis_rows(sketch, a, bases[a]), wanted[a], seed + 1, OVER, tolerance, constrained, first=first)
    lap("choose")
    towards = {a: (bases[a].vectors / bases[a].values) @ (left.T * rows.psi**2) for a, (rows, left, _) in found.items()}
    table = materialize(weights_and_representatives(sketch, towards), "weights")
    out = []
    for a in OTHER:
        rows, left, refused = found[a]
        source = mat if a == "row" else mat.transpose()
        near_a = near.where(F.col("axis") == a).select(F.col("id").alias("row_id"), F.col("other").alias("col_id"), "value")
        late = sorted(set(map(int, rows.ids)) - set(pages[a]) - set(map(int, draw.sketch[a].ids)))
        if late:
            near_a = near_a.unionByName(materialize(source.near("row", late), "near"))
        own = table.where(F.col("axis") == a)
        w = own.select("id", "w") if weights == "cur" else materialize(project_svd(source, rows), "weights")
        rep = own.select("id", "slot", "slots", "placed") if weights == "cur" else None
        out.append(Decomposition(source, draw.sketch[OTHER[a]], rows, bases[a], left, basis_rows(sketch, a, bases[a]), w, refused, constrained, tolerance, took, near_a, rep))
    lap("weights")
    return out[0], out[1]
