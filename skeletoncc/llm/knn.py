"""Exact top-k search by inner product as a Voronoi join of grouped queries and grouped data."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize

EXACT = 2.0**53


def quantize(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", scale: int = 1024) -> DataFrame:
    """(vec_id long, v array<bigint>) with v = floor(scale * x), kept within a long; rows with a null vec_id, null or non-finite parts go."""
    x = F.col("x")
    slim = vectors.select(F.col(f"`{vec_id}`").cast("long").alias("vec_id"), F.col(f"`{embedding}`").cast("array<double>").alias("x"))
    return slim.where("vec_id is not null and x is not null").where(
        F.forall(x, lambda e: F.coalesce(F.abs(e) < float("inf"), F.lit(False)) & ~F.isnan(e))
    ).select("vec_id", F.transform(x, lambda e: F.floor(e * scale)).alias("v"))


def _rows(column: pa.ListArray, dim: int) -> np.ndarray:
    """Integer vectors as a matrix; shorter ones are filled with zeros."""
    size = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False)
    if len(size) and (size == dim).all():
        return flat.reshape(-1, dim)
    out = np.zeros((len(size), dim), np.int64)
    out[np.arange(dim) < size[:, None]] = flat
    return out


def _scores(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Integer inner products: over floats or longs where these are exact, else over Python's integers, kept within a long."""
    most = float(np.abs(q.astype(np.float64)).max(initial=0)) * float(np.abs(x.astype(np.float64)).max(initial=0)) * q.shape[1]
    if most < EXACT:
        return (q.astype(np.float64) @ x.astype(np.float64).T).astype(np.int64)
    if most < 2.0**62:
        return q @ x.T
    return np.clip(q.astype(object) @ x.astype(object).T, -(2**63), 2**63 - 1).astype(np.int64)


def _top(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k best by score, ties to the smaller id."""
    if len(scores) > k:
        kth = np.partition(scores, len(scores) - k)[len(scores) - k]
        near = np.flatnonzero(scores >= kth)
    else:
        near = np.arange(len(scores))
    return near[np.lexsort((ids[near], -scores[near]))[:k]]


RESULT = "query_id long, rank int, vec_id long, score long"
LOWEST = np.iinfo(np.int64).min


def nearest_pivot(x: np.ndarray, pivots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The Voronoi cell of each row, and its distance from the pivot."""
    cell = (x @ pivots.T - (pivots**2).sum(axis=1) / 2).argmax(axis=1)
    return cell, np.sqrt(((x - pivots[cell]) ** 2).sum(axis=1))


def group_summaries(data: DataFrame, pivots: np.ndarray, keep: int) -> DataFrame:
    """(cell, n, radius, norm, score, vec_id, v): per partition and data group its size, radius and largest norm, and its ``keep`` rows of largest product with the pivot.

    Rows with a vec_id are such members; the others are summaries.
    """
    dim = pivots.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, radius, norm = np.zeros(len(pivots), np.int64), np.zeros(len(pivots)), np.zeros(len(pivots))
        best: dict[int, tuple] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, 8192):
                part = batch.slice(at, 8192)
                v, ids = _rows(part.column(1), dim), part.column(0).to_numpy()
                x = v.astype(np.float64)
                cell, far = nearest_pivot(x, pivots)
                n += np.bincount(cell, minlength=len(pivots))
                np.maximum.at(radius, cell, far)
                np.maximum.at(norm, cell, np.sqrt((x**2).sum(axis=1)))
                score = (x * pivots[cell]).sum(axis=1)
                for c in np.unique(cell):
                    own = cell == c
                    s, i, w = score[own], ids[own], v[own]
                    if c in best:
                        s, i, w = (np.concatenate([a, b]) for a, b in zip(best[c], (s, i, w), strict=True))
                    top = np.lexsort((i, -s))[:keep]
                    best[c] = s[top], i[top], w[top]
        live = np.flatnonzero(n)
        none = lambda kind: pa.nulls(len(live), kind)
        names = ["cell", "n", "radius", "norm", "score", "vec_id", "v"]
        yield pa.RecordBatch.from_arrays([pa.array(live.astype(np.int32)), pa.array(n[live]), pa.array(radius[live]), pa.array(norm[live]), none(pa.float64()), none(pa.int64()), none(pa.list_(pa.int64()))], names)
        for c, (s, i, w) in best.items():
            zero = np.zeros(len(s))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(s), c, np.int32)), pa.array(zero.astype(np.int64)), pa.array(zero), pa.array(zero), pa.array(s), pa.array(i), pa.array(list(w), pa.list_(pa.int64()))], names)

    return data.select("vec_id", "v").mapInArrow(run, "cell int, n long, radius double, norm double, score double, vec_id long, v array<bigint>")


def blocks_of(cells: np.ndarray, counts: np.ndarray, pivots: np.ndarray, most: int) -> dict[int, list[int]]:
    """Query cell -> its blocks: neighbouring cells share a block up to ``most`` queries; larger ones get several."""
    along = pivots[cells] @ (np.linalg.svd(pivots - pivots.mean(axis=0), full_matrices=False)[2][0])
    out, block, filled = {}, -1, most
    for j in np.argsort(along, kind="stable"):
        c, n = int(cells[j]), int(counts[j])
        if n > most:
            out[c] = list(range(block + 1, block + 1 + -(-n // most)))
            block, filled = out[c][-1], most
        else:
            if filled + n > most:
                block, filled = block + 1, 0
            filled += n
            out[c] = [block]
    return out


def top_k(queries: DataFrame, data: DataFrame, k: int = 10, n_pivots: int = 64, keep: int = 32, rows_per_task: int = 50_000, queries_per_task: int = 4_000) -> DataFrame:
    """(query_id, rank, vec_id, score): the k rows of ``data`` with the largest inner product.

    Both tables are (vec_id long, v array<bigint>). Every row with another vec_id than the
    query's is a candidate, repeated rows each for themselves; ties go to the smaller
    vec_id; a query with fewer candidates gets them all. Repeated query rows count once.
    Vectors of unequal length are compared as if filled with zeros; scores beyond a long
    are kept at its ends. Empty tables give an empty result.

    Queries and data both fall into Voronoi groups around ``n_pivots`` pivots. A data group
    is summarised, over all its rows, by its size, radius, largest norm and the ``keep``
    rows of largest product with the pivot; a query group by its centre, radius and floor.
    The floor is the smallest, over its queries, of the k-th best score against the rows in
    the summaries, which the true k-th best can't be below. A data group whose bound
    misses a query group's floor is left out whole; of the others a row x is sent where
    centre * x + radius * |x| reaches the floor. Query groups share blocks, and a row goes
    to a block once, however many of its groups need it: where bounds can't prune, this is
    one copy for each block of ``queries_per_task`` queries. Hashed slices of the data
    bound a task's rows whatever the groups' sizes, and the same bounds spare it the pairs
    of groups that can't matter.
    """
    spark = queries.sparkSession
    queries = queries.select("vec_id", "v").distinct()
    stats = data.agg(F.max(F.size("v")).alias("dim"), F.count("*").alias("n")).first()
    dim, n_data = stats["dim"] or 0, stats["n"]
    if not dim:
        return spark.createDataFrame([], RESULT)
    dim = max(dim, queries.agg(F.max(F.size("v"))).first()[0] or 0)
    # a hash keeps about eight times the rows wanted, so that few are sorted and sent
    few = data.where(F.pmod(F.xxhash64("vec_id", "v"), F.lit(1 << 40)) <= int(min(1.0, 8 * n_pivots / max(1, n_data)) * (1 << 40)))
    drawn = few.orderBy(F.xxhash64("vec_id", "v"), "vec_id").limit(n_pivots).collect()
    pivots = np.unique(np.array([[*r["v"], *[0] * (dim - len(r["v"]))] for r in drawn], np.int64).reshape(-1, dim), axis=0).astype(np.float64)
    found = materialize(group_summaries(data, pivots, keep), "summaries")
    groups = {r["cell"]: r for r in found.groupBy("cell").agg(F.sum("n").alias("n"), F.max("radius").alias("radius"), F.max("norm").alias("norm")).collect()}
    order = Window.partitionBy("cell").orderBy(F.desc("score"), "vec_id")
    members = found.where("vec_id is not null").withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= keep).select("vec_id", "v").collect()
    known = np.array([[*r["v"], *[0] * (dim - len(r["v"]))] for r in members], np.int64).reshape(-1, dim)
    known_ids = np.array([r["vec_id"] for r in members], np.int64)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            q, ids = _rows(batch.column(1), dim), batch.column(0).to_numpy()
            cell, radius = nearest_pivot(q.astype(np.float64), pivots)
            s = np.where(known_ids[None, :] == ids[:, None], LOWEST, _scores(q, known))
            floor = np.partition(s, s.shape[1] - k, axis=1)[:, s.shape[1] - k] if s.shape[1] >= k else np.full(len(q), LOWEST)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cell.astype(np.int32)), pa.array(radius), pa.array(floor)], ["query_id", "q", "cell", "radius", "floor"])

    placed = materialize(queries.mapInArrow(place, "query_id long, q array<bigint>, cell int, radius double, floor long"), "queries")
    summary = placed.groupBy("cell").agg(F.count("*").alias("n"), F.max("radius").alias("radius"), F.min("floor").alias("floor")).orderBy("cell").collect()
    if not summary:
        return spark.createDataFrame([], RESULT)
    cells, counts = (np.array([r[c] for r in summary], np.int64) for c in ("cell", "n"))
    radii, floors = np.array([r["radius"] for r in summary]), np.array([float(r["floor"]) if r["floor"] > LOWEST else -np.inf for r in summary])
    centres = pivots[cells]
    reaches = lambda bound: bound + 1e-9 * np.abs(bound) + 1 >= floors  # noqa: E731  (a margin for rounding keeps it safe)
    # may[g, c]: whether any row of data group g can matter to a query of group c
    wide = np.array([[groups[g][x] if g in groups else 0.0 for x in ("radius", "norm")] for g in range(len(pivots))])
    centre_norms = np.sqrt((centres**2).sum(axis=1))
    may = reaches(np.minimum(pivots @ centres.T + wide[:, :1] * centre_norms, wide[:, 1:] * centre_norms) + wide[:, 1:] * radii)
    blocks = blocks_of(cells, counts, pivots, queries_per_task)
    n_blocks = 1 + max(b for bs in blocks.values() for b in bs)
    owners = np.zeros((len(cells), n_blocks), bool)
    for j, c in enumerate(cells):
        owners[j, blocks[int(c)]] = True
    slices = max(1, -(-n_data // rows_per_task))

    def replicate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                x = _rows(part.column(1), dim).astype(np.float64)
                group, _ = nearest_pivot(x, pivots)
                needed = may[group] & reaches(x @ centres.T + np.sqrt((x**2).sum(axis=1))[:, None] * radii)
                row, to = np.nonzero(needed.astype(np.float32) @ owners.astype(np.float32) > 0)
                take = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(to.astype(np.int32)), part.column(0).take(take), part.column(1).take(take)], ["block", "vec_id", "v"])

    near = data.select("vec_id", "v").mapInArrow(replicate, "block int, vec_id long, v array<bigint>").select("block", F.pmod(F.xxhash64("vec_id", "v"), F.lit(slices)).cast("int").alias("slice"), "vec_id", "v")
    block_table = F.create_map(*[x for c, bs in blocks.items() for x in (F.lit(c), F.array(*[F.lit(b) for b in bs]))])
    own = F.get(block_table[F.col("cell")], F.pmod(F.xxhash64("query_id", "q"), F.size(block_table[F.col("cell")])).cast("int"))
    asked = placed.select(own.alias("block"), F.explode(F.sequence(F.lit(0), F.lit(slices - 1))).alias("slice"), "query_id", "q", "cell")
    index_of = {int(c): j for j, c in enumerate(cells)}

    def solve(q: pd.DataFrame, x: pd.DataFrame) -> pd.DataFrame:
        found = [np.zeros((3, 0), np.int64)]
        full = lambda vs: np.array([np.pad(np.asarray(v, np.int64), (0, dim - len(v))) for v in vs]).reshape(-1, dim)
        if len(q) and len(x):
            data_v, ids = full(x.v), x.vec_id.to_numpy()
            group, _ = nearest_pivot(data_v.astype(np.float64), pivots)
            for cell, part in q.groupby("cell"):
                live = may[group, index_of[cell]]
                rows, names = data_v[live], ids[live]
                for at in range(0, len(part), 128):
                    asking = part.query_id.to_numpy()[at : at + 128]
                    for query, s in zip(asking, _scores(full(part.q[at : at + 128]), rows), strict=True):
                        other = names != query
                        best = _top(s[other], names[other], k)
                        found.append(np.stack([np.full(len(best), query), names[other][best], s[other][best]]))
        return pd.DataFrame(np.concatenate(found, axis=1).T, columns=["query_id", "vec_id", "score"])

    keys = ["block", "slice"]
    local = asked.groupBy(*keys).cogroup(near.groupBy(*keys)).applyInPandas(solve, "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return local.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


OP3_SQL = """
WITH d AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, x.vec_id, list_dot_product(q.v, x.v)::BIGINT AS score
  FROM (SELECT DISTINCT * FROM d WHERE vec_id % 100 = 0) q JOIN d x ON q.vec_id <> x.vec_id
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 10
"""


def op3_topk(spark, sf_dir):
    """Ten best inner products for every hundredth vector against all others."""
    data = materialize(quantize(spark.read.parquet(f"{sf_dir}/embeddings.parquet")), "vectors")
    return top_k(data.where("vec_id % 100 = 0"), data, 10)
