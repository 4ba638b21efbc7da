"""Accuracy and agreement of clusterings, costs of methods, repeated runs."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterable
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def class_counts(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """(cluster, class, n) over items that have a class."""
    return labels.join(truth, "id").where("class is not null").groupBy("cluster", "class").agg(F.count("*").alias("n"))


def purity_by_cluster(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """(cluster, size, majority, purity); ties of the majority go to the smaller class name."""
    per = class_counts(labels, truth).groupBy("cluster").agg(F.sum("n").alias("size"), F.min(F.struct((-F.col("n")).alias("m"), F.col("class"))).alias("x"))
    return per.select("cluster", "size", F.col("x.class").alias("majority"), (-F.col("x.m") / F.col("size")).alias("purity"))


def purity_frame(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """One row (purity, n, n_unlabelled)."""
    best = class_counts(labels, truth).groupBy("cluster").agg(F.max("n").alias("top"), F.sum("n").alias("size"))
    found = best.agg((F.sum("top") / F.sum("size")).alias("purity"), F.coalesce(F.sum("size"), F.lit(0)).alias("n"))
    return found.crossJoin(labels.agg(F.count("*").alias("_all"))).select("purity", "n", (F.col("_all") - F.col("n")).alias("n_unlabelled"))


def purity(labels: DataFrame, truth: DataFrame) -> float:
    """Share of items that belong to the majority class of their cluster."""
    return float(purity_frame(labels, truth).first()["purity"] or 0.0)


def confusion(a: DataFrame, b: DataFrame) -> DataFrame:
    """(a, b, n): how two labelings meet."""
    return a.select("id", F.col("cluster").alias("a")).join(b.select("id", F.col("cluster").alias("b")), "id").groupBy("a", "b").agg(F.count("*").alias("n"))


def nmi_frame(table: DataFrame) -> DataFrame:
    """One row (nmi) from an (a, b, n) table, normalised by the mean of the two entropies."""
    total = table.agg(F.sum("n").alias("t"))
    h = lambda key: table.groupBy(key).agg(F.sum("n").alias("m")).crossJoin(total).agg((-F.sum(F.col("m") / F.col("t") * F.log(F.col("m") / F.col("t")))).alias(f"h_{key}"))
    ma, mb = table.groupBy("a").agg(F.sum("n").alias("ma")), table.groupBy("b").agg(F.sum("n").alias("mb"))
    mutual = table.join(ma, "a").join(mb, "b").crossJoin(total).agg(F.sum(F.col("n") / F.col("t") * F.log(F.col("n") * F.col("t") / (F.col("ma") * F.col("mb")))).alias("i"))
    both = mutual.crossJoin(h("a")).crossJoin(h("b"))
    return both.select(F.when(F.col("h_a") + F.col("h_b") > 0, 2 * F.col("i") / (F.col("h_a") + F.col("h_b"))).otherwise(1.0).alias("nmi"))


def ari(table: DataFrame) -> float:
    """Adjusted Rand index from an (a, b, n) table."""
    pairs = lambda df, c: df.agg(F.sum(F.col(c) * (F.col(c) - 1) / 2)).first()[0] or 0.0
    n = table.agg(F.sum("n")).first()[0] or 0
    both = pairs(table, "n")
    a, b = (pairs(table.groupBy(k).agg(F.sum("n").alias("m")), "m") for k in ("a", "b"))
    expected = a * b / max(n * (n - 1) / 2, 1)
    top = (a + b) / 2 - expected
    return float((both - expected) / top) if top else 1.0


def repeat_runs(fit: Callable[[int], tuple[float, float]], seeds: Iterable[int], spark) -> DataFrame:
    """(seed, seconds, purity) of repeated fits."""
    return spark.createDataFrame([(int(s), *map(float, fit(s))) for s in seeds], "seed int, seconds double, purity double")


def run_distribution(runs: DataFrame) -> DataFrame:
    """Minimum, quartiles and maximum of seconds and purity."""
    out = []
    for c in ("seconds", "purity"):
        out += [F.percentile(c, F.lit(p)).alias(f"{c}_{name}") for name, p in (("min", 0.0), ("q1", 0.25), ("median", 0.5), ("q3", 0.75), ("max", 1.0))]
    return runs.agg(*out)


class PhaseTimer:
    """Wall-clock seconds per named phase."""

    def __init__(self):
        self.rows: list[tuple[str, float]] = []

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.rows.append((name, time.perf_counter() - began))

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows, "phase string, seconds double")


#: (step, formula as SQL over m, n, p, c, k, l) of one iteration, and of what is done once
COSTS = (
    ("skeleton", "cluster sampled rows", "k * p * n"),
    ("skeleton", "spread row labels", "m * p"),
    ("skeleton", "cluster sampled columns", "l * c * m"),
    ("skeleton", "spread column labels", "n * c"),
    ("full", "cluster rows", "k * m * n"),
    ("full", "cluster columns", "l * m * n"),
    ("once", "norms", "m * n"),
    ("once", "decomposition", "(m + n) * p * c"),
    ("svd", "projection weights", "m * n * p"),
)


def cost_model(spark, m: int, n: int, k: int, l: int, p: int, c: int) -> DataFrame:  # noqa: E741
    """(method, step, formula, ops): operation counts of the methods' steps."""
    rows = [(method, step, formula, int(eval(formula, {}, {"m": m, "n": n, "k": k, "l": l, "p": p, "c": c}))) for method, step, formula in COSTS]  # noqa: S307
    return spark.createDataFrame(rows, "method string, step string, formula string, ops bigint")


def speed_up(m: int, n: int, k: int, l: int, p: int, c: int) -> float:  # noqa: E741
    """Operations per iteration of the full alternation over those of the skeleton."""
    return (k + l) * m * n / (k * p * n + l * c * m + m * p + n * c)


def footprint(m: int, n: int, p: int, c: int) -> dict[str, int]:
    """Numbers held by either kind of method."""
    return {"full": m * n, "skeleton": p * n + m * c + m * p + n * c}


def error_bound(rank: int, n_cols: int, n_rows: int, delta: float = 0.1) -> float:
    """Smallest error that the sample sizes guarantee with probability 1 - delta."""
    from_cols = math.sqrt(1 + math.sqrt(8 * math.log(1 / delta))) / n_cols**0.25
    return max(from_cols, math.sqrt(rank / (delta**2 * n_rows)))
