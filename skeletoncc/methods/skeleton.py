"""Skeleton co-clustering: decompose once, cluster the sample, spread the labels.

Every item follows the label of its representative in the sample, so the sums that the
half-steps need can be gathered once, per pair of sample slots. The iterations then run
on two small tables on the driver; the cluster only works for the checks of the label
spread, and only when sample labels have changed.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.matrix import CellMatrix
from skeletoncc.methods.alternating import CoClusterModel, objective_value
from skeletoncc.methods.decompose import Decomposition, extend_rows, sampled_cells
from skeletoncc.methods.fused import decompose_both
from skeletoncc.methods.labels import far_shares, label_spread, representatives, spread_labels, spread_of, undersampled
from skeletoncc.methods.objectives import Objective, half_step, objective
from skeletoncc.methods.sampling import axis_norms, axis_probs
from skeletoncc.plans import materialize


@dataclass(frozen=True)
class Core:
    """Sums of sampled rows over column representatives, of sampled columns over row ones, and counts."""

    row_sums: np.ndarray
    col_sums: np.ndarray
    row_counts: np.ndarray
    col_counts: np.ndarray


def _slot_table(df: DataFrame, a: str, b: str, shape: tuple[int, int]) -> np.ndarray:
    out = np.zeros(shape)
    for r in df.groupBy(a, b).agg(F.sum("value").alias("v")).collect():
        out[r[a], r[b]] = r["v"]
    return out


def skeleton_core(mat: CellMatrix, rows: Decomposition, cols: Decomposition, row_rep: DataFrame, col_rep: DataFrame) -> Core:
    """Both small tables and the counts, in one job: the cells of the sample, summed by the representatives of the other side."""
    p, c = len(rows.rows.ids), len(cols.rows.ids)
    near_r = sampled_cells(mat, rows.rows, rows.near).join(col_rep.select(F.col("id").alias("col_id"), F.col("slot").alias("b")), "col_id")
    near_c = sampled_cells(mat.transpose(), cols.rows, cols.near).withColumnRenamed("col_id", "row_id").join(row_rep.select(F.col("id").alias("row_id"), F.col("slot").alias("b")), "row_id")
    shape = lambda df, kind, a, b, v: df.select(F.lit(kind).alias("kind"), F.col(a).alias("a"), b.alias("b"), v.alias("v"))
    one, none = F.lit(1.0), F.lit(0)
    parts = [shape(near_r, 0, "slot", F.col("b"), F.col("value")), shape(near_c, 1, "slot", F.col("b"), F.col("value")), shape(row_rep, 2, "slot", none, one), shape(col_rep, 3, "slot", none, one)]
    out = [np.zeros((p, c)), np.zeros((c, p)), np.zeros((p, 1)), np.zeros((c, 1))]
    for r in reduce(DataFrame.unionByName, parts).groupBy("kind", "a", "b").agg(F.sum("v").alias("v")).collect():
        out[r["kind"]][r["a"], r["b"]] = r["v"]
    return Core(out[0], out[1], out[2][:, 0], out[3][:, 0])


def gather(table: np.ndarray, labels: np.ndarray, k: int) -> np.ndarray:
    """Sums of a table's columns by their labels."""
    out = np.zeros((table.shape[0], k))
    np.add.at(out.T, labels, table.T)
    return out


@dataclass
class SkeletonCoClusterer:
    """The framework, with any alternating objective.

    ``rank`` "auto" keeps max(k, l) singular pairs of the sketches; None keeps all.
    ``growth`` "grow" gives newly drawn sample items a label of their own, "merge_back"
    the best existing one. ``engine`` "cells" computes every half-step and every spread
    of labels from the cells; "core" from the two small tables, with equal results.
    """

    k: int
    l: int  # noqa: E741
    objective: str | Objective = "kmeans"
    m_prime: int = 20
    n_prime: int = 20
    rank: int | str | None = "auto"
    q: float = 2.0
    tau: float = 0.125
    tail: str = "both"
    max_iter: int = 20
    tol: float = 1e-4
    seed: int = 1
    n_init: int = 50
    growth: str = "grow"
    max_resamples: int = 3
    check_every: int = 1
    engine: str = "core"
    constrained: bool = True
    decomposition: str = "cur"
    replacement: bool = True
    detector: str = "chebyshev"
    exclude_rows: list[int] = field(default_factory=list)
    report_objective: bool = False
    row_labels: np.ndarray | None = None
    col_labels: np.ndarray | None = None

    def copy(self, **changes) -> SkeletonCoClusterer:
        return type(self)(**{**self.__dict__, **changes})

    def fit(self, mat: CellMatrix, parts: tuple[Decomposition, Decomposition] | None = None) -> CoClusterModel:
        """Labels of all rows and columns; ``parts`` reuses decompositions.

        ``n_init`` random labellings of the sample are followed to their ends on the core
        tables, without Spark; the framework then runs, with all its checks, from the one
        whose end has the least objective.
        """
        if objective(self.objective).nonneg:
            mat.validate(nonneg=True)
        began = time.perf_counter()
        if parts is None:
            rank = max(self.k, self.l) if self.rank == "auto" else self.rank
            parts = decompose_both(mat, self.m_prime, self.n_prime, rank, self.seed, constrained=self.constrained, weights=self.decomposition, replacement=self.replacement, exclude=self.exclude_rows or None)
        took = time.perf_counter() - began
        prepared = self._prepare(mat, *parts)
        best = self._once(mat, *parts, prepared, *self._start(parts, prepared[2]))
        best.extra["decomposition_seconds"] = took
        best.extra["seconds"] = time.perf_counter() - began
        return best

    def transform(self, model: CoClusterModel, cells: DataFrame) -> DataFrame:
        """(id, cluster, placed) of unseen rows, from their cells in the model's sketch columns."""
        return assign_rows(model, cells)

    def _initial(self, count: int, k: int, rng) -> np.ndarray:
        """Random labels in which every cluster occurs if it can."""
        labels = np.concatenate([np.arange(min(k, count)), rng.integers(0, k, max(0, count - k))])
        return rng.permutation(labels).astype(np.int32)

    def _start(self, parts: tuple[Decomposition, Decomposition], core: Core | None) -> tuple[np.ndarray, np.ndarray]:
        """Given labels, or the best of ``n_init`` random starts by the objective they end in."""
        rows, cols = parts
        best = None
        for i in range(self.n_init if core is not None else 1):
            rng = np.random.default_rng(self.seed + 1000 * i)
            beta = np.asarray(self.row_labels, np.int32) if self.row_labels is not None else self._initial(len(rows.rows.ids), self.k, rng)
            theta = np.asarray(self.col_labels, np.int32) if self.col_labels is not None else self._initial(len(cols.rows.ids), self.l, rng)
            if core is None or self.n_init == 1:
                return beta, theta
            value = self._follow(core, beta, theta)
            if best is None or value < best[0]:
                best = value, beta, theta
        return best[1], best[2]

    def _follow(self, core: Core, beta: np.ndarray, theta: np.ndarray) -> float:
        """The objective on the core at which alternation from these labels ends."""
        value = previous = None
        for _ in range(self.max_iter):
            beta, theta = self._round(core, beta, theta, self.k, self.l)
            value = self._value(core.row_sums, core.col_counts, beta, theta, self.k, self.l)
            if previous is not None and abs(previous - value) <= self.tol * max(abs(previous), 1e-12):
                break
            previous = value
        return value

    def _round(self, core: Core, beta, theta, k: int, n_cols: int) -> tuple[np.ndarray, np.ndarray]:
        beta = half_step(gather(core.row_sums, theta, n_cols), beta, k, np.bincount(theta, core.col_counts, n_cols), self.objective)
        return beta, half_step(gather(core.col_sums, beta, k), theta, n_cols, np.bincount(beta, core.row_counts, k), self.objective)

    def _value(self, row_sums, col_counts, beta, theta, k: int, n_cols: int) -> float:
        totals = np.zeros((k, n_cols))
        np.add.at(totals, beta, gather(row_sums, theta, n_cols))
        return objective(self.objective).value(totals, np.bincount(beta, minlength=k).astype(float), np.bincount(theta, col_counts, n_cols), 0.0)

    def _checks(self, axes: dict[str, tuple[Decomposition, np.ndarray, int]], known: dict) -> dict[str, tuple]:
        """Per axis: whether it is under-sampled, the share of far items, and its low items; labels seen before aren't checked again."""
        fresh = {a: x for a, x in axes.items() if known.get(a, (None,))[0] != tuple(x[1])}
        if self.detector == "chebyshev" and fresh:
            spreads = {a: spread_of(dec.weights, labels, k) for a, (dec, labels, k) in fresh.items()}
            for a, (share, low) in far_shares(spreads, self.q, self.tail).items():
                known[a] = (tuple(fresh[a][1]), share > self.tau, share, spreads[a].where(F.col("d") <= low).select("id"))
        else:
            for a, (dec, labels, k) in fresh.items():
                known[a] = (tuple(labels), *undersampled(label_spread(dec.weights, labels, k), self.q, self.tau, self.tail, detector=self.detector))
        return known

    def _once(self, mat: CellMatrix, rows: Decomposition, cols: Decomposition, prepared, beta, theta) -> CoClusterModel:
        k, n_cols = self.k, self.l
        row_rep, col_rep, core = prepared
        history: list[dict] = []
        resamples, previous, iteration, since = 0, None, 0, 0
        checked: dict[str, tuple] = {}
        while since < self.max_iter:
            iteration, since = iteration + 1, since + 1
            entry = {"iteration": iteration, "flagged_rows": 0.0, "flagged_cols": 0.0, "resampled": ""}
            sums, sizes = self._sums(mat, rows, cols, core, "row", theta, n_cols)
            new_beta = half_step(sums, beta, k, sizes, self.objective)
            sums, sizes = self._sums(mat, rows, cols, core, "col", new_beta, k)
            new_theta = half_step(sums, theta, n_cols, sizes, self.objective)
            if self.tau < 1 and iteration % self.check_every == 0:
                axes = {a: x for a, x in {"row": (rows, new_beta, k), "col": (cols, new_theta, n_cols)}.items() if x[2] > 1}
                checked = self._checks(axes, checked)
                grown = None
                # rows are judged first; if they fire, the columns' step is made anew
                for axis, (dec, labels, count) in axes.items():
                    _, fires, share, low = checked[axis]
                    entry[f"flagged_{axis}s"] = share
                    if fires and resamples < self.max_resamples:
                        resamples += 1
                        bigger, fresh = self._resample(dec, low, self.seed + 7 * resamples)
                        if fresh:
                            grown = axis, bigger, np.concatenate([labels, self._fresh_labels(count, fresh)])
                            break
                if grown:
                    entry["resampled"] = grown[0]
                    if grown[0] == "row":
                        rows, beta, k = grown[1], grown[2], k + (self.growth == "grow")
                    else:
                        beta, cols, theta, n_cols = new_beta, grown[1], grown[2], n_cols + (self.growth == "grow")
                    row_rep, col_rep, core = self._prepare(mat, rows, cols)
                    # the iteration starts over, so that drawn items are clustered before the end
                    checked, since, previous = {}, 0, None
                    history.append(entry | {"objective": history[-1]["objective"] if history else float("inf"), "moved_rows": None, "moved_cols": None})
                    continue
            entry["moved_rows"], entry["moved_cols"] = int((new_beta != beta).sum()), int((new_theta != theta).sum())
            beta, theta = new_beta, new_theta
            sums, sizes = self._sums(mat, rows, cols, core, "row", theta, n_cols)
            totals = np.zeros((k, n_cols))
            np.add.at(totals, beta, sums)
            value = objective(self.objective).value(totals, np.bincount(beta, minlength=k).astype(float), sizes, 0.0)
            history.append(entry | {"objective": value})
            if entry["moved_rows"] + entry["moved_cols"] == 0 or previous is not None and abs(previous - value) <= self.tol * max(abs(previous), 1e-12):
                break
            previous = value
        both = [self._all_labels(dec, rep, labels, n, mat.axis(a)).select(F.lit(a).alias("axis"), "id", "cluster") for a, dec, rep, labels, n in (("row", rows, row_rep, beta, k), ("col", cols, col_rep, theta, n_cols))]
        table = materialize(both[0].unionByName(both[1]), "labels")
        row_out, col_out = (table.where(F.col("axis") == a).select("id", "cluster") for a in ("row", "col"))
        model = CoClusterModel(row_out, col_out, k, n_cols, history, {"rows": rows, "cols": cols, "beta": beta, "theta": theta, "resamples": resamples, "core": core})
        if self.report_objective:
            model.extra["objective"] = objective_value(mat, model, self.objective)
        return model

    def _prepare(self, mat, rows, cols):
        row_rep, col_rep = (dec.representatives if dec.representatives is not None else materialize(representatives(dec.weights), "rep") for dec in (rows, cols))
        core = skeleton_core(mat, rows, cols, row_rep, col_rep) if self.engine == "core" else None
        return row_rep, col_rep, core

    def _sums(self, mat, rows, cols, core, axis, other_labels, n_other):
        """Sums of the sampled items over the other side's clusters, and these clusters' sizes."""
        if core is not None:
            table, counts = (core.row_sums, core.col_counts) if axis == "row" else (core.col_sums, core.row_counts)
            return gather(table, other_labels, n_other), np.bincount(other_labels, counts, n_other)
        own, other = (rows, cols) if axis == "row" else (cols, rows)
        source = mat if axis == "row" else mat.transpose()
        spread = spread_labels(other.weights, other_labels, n_other).select("id", "cluster")
        near = sampled_cells(source, own.rows, own.near).join(spread.select(F.col("id").alias("col_id"), "cluster"), "col_id")
        sizes = np.zeros(n_other)
        for r in spread.groupBy("cluster").count().collect():
            sizes[r["cluster"]] = r["count"]
        return _slot_table(near, "slot", "cluster", (len(own.rows.ids), n_other)), sizes

    def _fresh_labels(self, k: int, count: int) -> np.ndarray:
        return np.full(count, k if self.growth == "grow" else k - 1, np.int32)

    def _resample(self, dec: Decomposition, low: DataFrame, seed: int) -> tuple[Decomposition, int]:
        """Draw more sample items among the low ones, in proportion to their share of the axis; norms are read, not recomputed."""
        t, m = low.count(), dec.weights.count()
        if not t:
            return dec, 0
        count = int(np.ceil(t * len(dec.rows.ids) / m))
        probs = axis_probs(axis_norms(dec.mat, "row")).join(low, "id", "left_semi")
        grown = extend_rows(dec, materialize(probs, "probs"), count, seed)
        return grown, len(grown.rows.ids) - len(dec.rows.ids)

    def _all_labels(self, dec, rep, labels, k, items) -> DataFrame:
        """Every item's label; items without weights are not placed and get the smallest id."""
        if self.engine == "core":
            table = F.array(*[F.lit(int(x)) for x in labels])
            named = rep.select("id", F.array_min(F.transform("slots", lambda z: table[z])).alias("cluster"), "placed")
        else:
            named = spread_labels(dec.weights, labels, k)
        return items.select("id").join(named, "id", "left").select("id", F.when(F.col("placed"), F.col("cluster")).otherwise(0).alias("cluster"))


def assign_rows(model: CoClusterModel, cells: DataFrame) -> DataFrame:
    """(id, cluster, placed) of unseen rows, from their cells in the sketch columns."""
    from skeletoncc.methods.decompose import column_sketch, left_basis, row_weights

    dec: Decomposition = model.extra["rows"]
    u = left_basis(column_sketch(CellMatrix(cells), dec.columns), dec.basis)
    found = spread_labels(row_weights(u, dec.rows, dec.left), model.extra["beta"], model.k)
    every = cells.select(F.col("row_id").alias("id")).distinct()
    return every.join(found, "id", "left").select("id", F.coalesce("cluster", F.lit(0)).alias("cluster"), F.coalesce("placed", F.lit(False)).alias("placed"))
