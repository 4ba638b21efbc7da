"""Headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Every algorithm runs with the same clusters, iteration limit and tolerance on the same
stored matrix, after a warm-up on a small one. Norms are kept with the matrix, once for all
runs, and timed by themselves. Seconds are medians over the seeds, purities means.
"""

from __future__ import annotations

import json
import os
import time
from statistics import mean, median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from skeletoncc import sources as S
from skeletoncc.matrix import CellMatrix
from skeletoncc.methods.alternating import AlternatingCoClusterer
from skeletoncc.methods.measures import purity
from skeletoncc.methods.skeleton import SkeletonCoClusterer
from skeletoncc.methods.trifactor import OrthogonalTriFactor

MAX_ITER = 10


def fit(name: str, mat: CellMatrix, k: int, seed: int, sample: int, max_iter: int = MAX_ITER):
    kind = name.removeprefix("skeleton-")
    if name.startswith("skeleton-"):
        return SkeletonCoClusterer(k, k, kind, m_prime=sample, n_prime=sample, max_iter=max_iter, seed=seed).fit(mat)
    if name == "onmf":
        return OrthogonalTriFactor(k, k, max_iter=max_iter, seed=seed).fit(mat)
    return AlternatingCoClusterer(k, k, kind, max_iter=max_iter, seed=seed).fit(mat)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    notes: dict[str, float] = {}

    def timed(f):
        began = time.perf_counter()
        return f(), time.perf_counter() - began

    def runs(label: str, mat: CellMatrix, plan: dict[str, int], k: int, sample: int, row_truth, col_truth=None) -> None:
        for name, n_seeds in plan.items():
            took, rows, cols, shares, iterations = [], [], [], [], []
            for seed in range(1, n_seeds + 1):
                model, t = timed(lambda n=name, s=seed: fit(n, mat, k, s, sample))
                took.append(t)
                rows.append(purity(model.row_labels, row_truth))
                iterations.append(len(model.history))
                if col_truth is not None:
                    cols.append(purity(model.col_labels, col_truth))
                if name.startswith("skeleton-"):
                    shares.append(model.extra["decomposition_seconds"] / t)
            seconds[f"{label}_{name}"] = round(median(took), 3)
            notes[f"{label}_{name}"] = {"seeds": n_seeds, "seconds": [round(min(took), 2), round(max(took), 2)], "row_purity": round(mean(rows), 3), "col_purity": round(mean(cols), 3) if cols else None, "iterations": mean(iterations)} | (
                {"decomposition_share": round(mean(shares), 3)} if shares else {})
        for kind in ("kmeans", "itc"):
            a, b = seconds.get(f"{label}_skeleton-{kind}"), seconds.get(f"{label}_{kind}")
            if a and b:
                notes[f"{label}_{kind}_full_over_skeleton"] = round(b / a, 2)
        if f"{label}_onmf" in seconds:
            notes[f"{label}_onmf_over_skeleton-kmeans"] = round(seconds[f"{label}_onmf"] / seconds[f"{label}_skeleton-kmeans"], 2)

    largest = min(S.load_table(spark, sf_dir, x).count() for x in ("customer", "part"))
    warm = S.planted_tables(spark, sf_dir, min(300, largest), 0.1).stored(norms=True)
    for name in ("skeleton-kmeans", "skeleton-itc", "kmeans", "itc", "onmf"):
        fit(name, warm, 5, 1, 20, 2)
    sizes = (min(5000, largest), min(11000, largest))
    five = {"skeleton-kmeans": 5, "skeleton-itc": 5, "kmeans": 3, "itc": 3, "onmf": 1}
    for m, plan in zip(sizes, (five, five | {"skeleton-kmeans": 3, "skeleton-itc": 3, "kmeans": 2, "itc": 2, "onmf": 0}), strict=True):
        mat, seconds[f"m{m}_store"] = timed(lambda m=m: S.planted_tables(spark, sf_dir, m, 0.1).stored())
        mat, seconds[f"m{m}_norms"] = timed(mat.with_norms)
        runs(f"m{m}", mat, {n: s for n, s in plan.items() if s}, 5, 20, S.planted_truth(mat.axis("row"), m), S.planted_truth(mat.axis("col"), m))
        if m == sizes[1]:
            wide = {"skeleton-kmeans": 2, "kmeans": 1}
            runs(f"m{m}_k20", mat, wide, 20, 60, S.planted_truth(mat.axis("row"), m))
    docs, seconds["docterm_store"] = timed(lambda: CellMatrix(S.docterm(spark, sf_dir)).stored(norms=True))
    lang = S.load_table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.col("lang").alias("class"))
    runs("docterm", docs, {"skeleton-itc": 3, "skeleton-kmeans": 2, "itc": 2, "kmeans": 1}, 4, 30, lang)
    seconds = {k: round(v, 3) for k, v in seconds.items()}
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "notes": notes, "sizes": sizes, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
