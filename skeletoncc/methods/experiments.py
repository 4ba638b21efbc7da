"""The experiment workloads on the given tables, one row per run."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc import sources as S
from skeletoncc.matrix import CellMatrix
from skeletoncc.methods.alternating import AlternatingCoClusterer, objective_value
from skeletoncc.methods.decompose import decompose, relative_error
from skeletoncc.methods.fused import decompose_both
from skeletoncc.methods.labels import label_spread
from skeletoncc.methods.measures import cost_model, purity, run_distribution
from skeletoncc.methods.sampling import axis_norms
from skeletoncc.methods.skeleton import SkeletonCoClusterer
from skeletoncc.methods.trifactor import OrthogonalTriFactor

SCHEMA = (
    "workload string, algorithm string, param string, param_value double, seed int, seconds double, decomposition_seconds double, norm_seconds double, iterations int, "
    "row_purity double, col_purity double, selected_rows int, selected_cols int, resamples int, flagged_rows double, objective double, rel_error double"
)
ALGORITHMS = ("skeleton-itc", "skeleton-kmeans", "itc", "kmeans", "onmf")
DEFAULTS = {"tau": 0.125, "q": 2.0, "m_prime": 20, "n_prime": 20}


def run_one(mat: CellMatrix, algorithm: str, k: int, l: int, seed: int, row_truth: DataFrame | None = None, col_truth: DataFrame | None = None, max_iter: int = 10, with_error: bool = False, time_norms: bool = True, **options) -> dict:  # noqa: E741
    """Fit one algorithm and measure it."""
    norm_seconds = None
    if time_norms:
        began = time.perf_counter()
        axis_norms(CellMatrix(mat.cells), "row").agg(F.sum("norm")).collect()
        norm_seconds = time.perf_counter() - began
    began = time.perf_counter()
    kind = algorithm.removeprefix("skeleton-")
    if algorithm.startswith("skeleton-"):
        model = SkeletonCoClusterer(k, l, kind, seed=seed, max_iter=max_iter, **{**DEFAULTS, **options}).fit(mat)
    elif algorithm == "onmf":
        model = OrthogonalTriFactor(k, l, max_iter=max_iter, seed=seed, start="drawn").fit(mat)
    else:
        model = AlternatingCoClusterer(k, l, kind, max_iter=max_iter, seed=seed).fit(mat)
    seconds = time.perf_counter() - began
    rows, cols = model.extra.get("rows"), model.extra.get("cols")
    return {
        "algorithm": algorithm, "seed": seed, "seconds": seconds, "decomposition_seconds": model.extra.get("decomposition_seconds"), "norm_seconds": norm_seconds,
        "iterations": len(model.history), "row_purity": purity(model.row_labels, row_truth) if row_truth is not None else None, "col_purity": purity(model.col_labels, col_truth) if col_truth is not None else None,
        "selected_rows": len(rows.rows.ids) if rows else None, "selected_cols": len(cols.rows.ids) if cols else None, "resamples": model.extra.get("resamples"),
        "flagged_rows": max((h["flagged_rows"] for h in model.history), default=None), "objective": model.history[-1]["objective"] if model.history else None,
        "rel_error": relative_error(mat, rows.rows, rows.weights) if rows and with_error else None,
    }


def frame(spark, rows: list[dict]) -> DataFrame:
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    cast = lambda n, v: None if v is None else float(v) if n == "param_value" else v
    return spark.createDataFrame([tuple(cast(n, r.get(n)) for n in names) for r in rows], SCHEMA)


def planted_run(spark, sf_dir, m: int, e: float, algorithm: str, seed: int, **options) -> dict:
    mat = S.planted_tables(spark, sf_dir, m, e).stored()
    return run_one(mat, algorithm, 5, 5, seed, S.planted_truth(mat.axis("row"), m), S.planted_truth(mat.axis("col"), m), **options)


def planted_sweep(spark, sf_dir, workload: str, param: str, grid, seeds, algorithms, m: int, e: float = 0.1) -> DataFrame:
    """One planted matrix per grid point and all algorithms and seeds on it."""
    rows = []
    for value in grid:
        size, noise = (int(value) if param == "m" else m), (value if param == "e" else e)
        mat = S.planted_tables(spark, sf_dir, size, noise).stored(norms=True)
        truths = S.planted_truth(mat.axis("row"), size), S.planted_truth(mat.axis("col"), size)
        extra = {"m_prime": int(value), "n_prime": int(value)} if param == "m_prime" else {"tau": value} if param == "tau" else {}
        for algorithm in algorithms:
            for seed in seeds:
                options = extra if algorithm.startswith("skeleton-") else {}
                rows.append(run_one(mat, algorithm, 5, 5, seed, *truths, **options) | {"workload": workload, "param": param, "param_value": value})
    return frame(spark, rows)


def w01_example(spark, sf_dir=None, seeds=(1,)) -> DataFrame:
    """The worked example: weights of the sampled rows and the labels found."""
    mat = CellMatrix(S.example_cells(spark))
    truth = mat.axis("row").select("id", F.floor(F.col("id") / 2).cast("string").alias("class"))
    rows = [run_one(mat, a, 3, 3, s, truth, m_prime=5, n_prime=8, replacement=False, with_error=True) | {"workload": "example", "param": "m_prime", "param_value": 5} for a in ("skeleton-kmeans", "skeleton-itc") for s in seeds]
    return frame(spark, rows)


#: sizes and noise of the published grids; sizes are scaled down where the tables have fewer keys
SIZES, SIZE = (3000, 5000, 7000, 9000, 11000), 5000
NOISE = (0.02, 0.04, 0.06, 0.08, 0.1)
SAMPLES = (10, 20, 30, 40, 50)
BOUNDS = (1.0, 0.25, 0.125, 0.063)
SKELETONS = ALGORITHMS[:2]


def sizes_for(spark, sf_dir, grid=SIZES) -> list[int]:
    """The grid of sizes where the tables have the keys for it, else in the same proportions up to all keys."""
    keys = min(S.load_table(spark, sf_dir, x).count() for x in ("customer", "part"))
    return [g if keys >= max(SIZES) else g * keys // max(SIZES) for g in grid]


def w02_planted(spark, sf_dir, m: int | None = None, seeds=(1,), algorithms=ALGORITHMS) -> DataFrame:
    """All algorithms at the default size, noise and sample."""
    m = m or sizes_for(spark, sf_dir, (SIZE,))[0]
    return planted_sweep(spark, sf_dir, "planted", "m", (m,), seeds, algorithms, m)


def w03_size_sweep(spark, sf_dir, grid=None, seeds=(1,), algorithms=ALGORITHMS[:4]) -> DataFrame:
    return planted_sweep(spark, sf_dir, "size", "m", grid or sizes_for(spark, sf_dir), seeds, algorithms, 0)


def w04_out_of_core(spark, sf_dir, m: int | None = None, seed: int = 1) -> DataFrame:
    """The largest matrix; what reaches the driver is bounded by the sample sizes."""
    m = m or sizes_for(spark, sf_dir)[-1]
    mat = S.planted_tables(spark, sf_dir, m, 0.1).stored(norms=True)
    model = SkeletonCoClusterer(5, 5, seed=seed).fit(mat)
    core = model.extra["core"]
    return spark.createDataFrame([(m, mat.cells.count(), int(core.row_sums.size + core.col_sums.size), int(model.extra["rows"].basis.vectors.size))], "m int, cells bigint, core_numbers int, basis_numbers int")


def w05_noise(spark, sf_dir, grid=NOISE, seeds=(1,), m: int | None = None, algorithms=ALGORITHMS[:4]) -> DataFrame:
    return planted_sweep(spark, sf_dir, "noise", "e", grid, seeds, algorithms, m or sizes_for(spark, sf_dir, (SIZE,))[0])


def w06_sample_size(spark, sf_dir, grid=SAMPLES, seeds=(1,), m: int | None = None, algorithms=SKELETONS) -> DataFrame:
    return planted_sweep(spark, sf_dir, "sample_size", "m_prime", grid, seeds, algorithms, m or sizes_for(spark, sf_dir, (SIZE,))[0])


def w07_tau(spark, sf_dir, grid=BOUNDS, seeds=(1,), m: int | None = None, algorithms=SKELETONS) -> DataFrame:
    return planted_sweep(spark, sf_dir, "tau", "tau", grid, seeds, algorithms, m or sizes_for(spark, sf_dir, (SIZE,))[0])


def w08_tau_by_size(spark, sf_dir, grid=None, taus=(0.25, 0.125), seeds=(1,), algorithms=("skeleton-kmeans",)) -> DataFrame:
    """Both bounds on every size; one matrix per size."""
    rows = []
    for m in grid or sizes_for(spark, sf_dir):
        mat = S.planted_tables(spark, sf_dir, m, 0.1).stored(norms=True)
        truths = S.planted_truth(mat.axis("row"), m), S.planted_truth(mat.axis("col"), m)
        rows += [run_one(mat, a, 5, 5, s, *truths, tau=t) | {"workload": f"tau_{t}", "param": "m", "param_value": m} for t in taus for a in algorithms for s in seeds]
    return frame(spark, rows)


def verdicts(runs: DataFrame, chance: float) -> DataFrame:
    """What must hold of every run whatever the machine: (workload, algorithm, param, param_value, seed, above_chance, sample_kept).

    ``above_chance``: row purity over ``chance``; ``sample_kept``: skeleton runs used a sample of rows, others none.
    """
    skeleton = F.col("algorithm").startswith("skeleton-")
    return runs.select("workload", "algorithm", "param", "param_value", "seed", (F.col("row_purity") > chance).alias("above_chance"), (skeleton == F.coalesce(F.col("selected_rows") > 0, F.lit(False))).alias("sample_kept"))


def w09_missed_cluster(spark, sf_dir, m: int = 1000, e: float = 0.0, share: float = 0.15, seed: int = 1, rank: int | None = 5) -> DataFrame:
    """(class, n, mean_d): spread of the label vectors when block 0 is kept out of the row sample."""
    mat = S.planted_tables(spark, sf_dir, m, e, share=share).kept()
    truth = S.planted_truth(mat.axis("row"), m, share=share)
    dec = decompose(mat, 20, 20, rank, seed, exclude=truth.where("class = '0'").select("id"))
    of_sample = {r["id"]: int(r["class"]) for r in truth.where(F.col("id").isin([int(i) for i in dec.rows.ids])).collect()}
    spread = label_spread(dec.weights, [of_sample[int(i)] for i in dec.rows.ids], 5)
    return spread.join(truth, "id").groupBy("class").agg(F.count("*").alias("n"), F.avg("d").alias("mean_d"))


def _labelled(df: DataFrame, item: str, name: str) -> DataFrame:
    return df.select(F.col(item).alias("id"), F.col(name).cast("string").alias("class"))


def w10_embed_runs(spark, sf_dir, seeds=range(1, 41), algorithms=ALGORITHMS, k: int = 10) -> DataFrame:
    """Vectors in ten weakly separated classes; values are shifted to be non-negative."""
    base = CellMatrix(S.embed(spark, sf_dir))
    mat, moved = base.stored(norms=True), base.transform("shift_nonnegative").stored(norms=True)
    truth = _labelled(S.load_table(spark, sf_dir, "embeddings"), "vec_id", "label")
    rows = [run_one(mat if "kmeans" in a else moved, a, k, k, s, truth) | {"workload": "embed"} for a in algorithms for s in seeds]
    return frame(spark, rows)


def w11_docterm_runs(spark, sf_dir, seeds=range(1, 11), algorithms=ALGORITHMS, truth: str = "lang", k: int = 4) -> DataFrame:
    """Documents by terms against their language, or (``source``) against a column without signal."""
    mat = CellMatrix(S.docterm(spark, sf_dir)).stored(norms=True)
    labels = _labelled(S.load_table(spark, sf_dir, "documents"), "doc_id", truth)
    rows = [run_one(mat, a, k, k, s, labels, **({"m_prime": 30, "n_prime": 30} if a.startswith("skeleton") else {})) | {"workload": f"docterm_{truth}"} for a in algorithms for s in seeds]
    return frame(spark, rows)


def w12_terms(spark, sf_dir, how: str = "mi", n_terms: int = 2000) -> DataFrame:
    """The terms chosen, by mutual information after stop words."""
    docs = S.load_table(spark, sf_dir, "documents")
    return S.select_terms(S.tokens(docs, "doc_id", F.col("text")), n_terms, how, stop_top=20, min_df=2)


def w13_time_share(runs: DataFrame) -> DataFrame:
    """(algorithm, share): the decomposition's part of the run time."""
    return runs.where("decomposition_seconds is not null").groupBy("workload", "algorithm").agg((F.sum("decomposition_seconds") / F.sum("seconds")).alias("share"))


def w14_complexity(spark, m: int = 5000, n: int = 5000, k: int = 5, l: int = 5, p: int = 20, c: int = 20) -> DataFrame:  # noqa: E741
    return cost_model(spark, m, n, k, l, p, c)


def w15_repeat(spark, sf_dir, m: int = 300, seed: int = 3) -> DataFrame:
    """(n_diff): labels that differ between two runs of the same seed under other partitionings."""
    mat = S.planted_tables(spark, sf_dir, m, 0.1)
    a = SkeletonCoClusterer(5, 5, seed=seed).fit(mat.stored()).row_labels
    b = SkeletonCoClusterer(5, 5, seed=seed).fit(CellMatrix(mat.cells.repartition(3), mat.rows, mat.cols).stored()).row_labels
    return a.alias("a").join(b.withColumnRenamed("cluster", "other"), "id").agg(F.count_if(F.col("cluster") != F.col("other")).alias("n_diff"))


def w16_business(spark, sf_dir, names=("brandnation", "custmonth", "useract", "hostterm", "convterm"), seed: int = 1) -> DataFrame:
    """Objective of the skeleton and of the full alternation on business tables (kmeans)."""
    makers = {"partsupp": S.partsupp, "brandnation": S.brandnation, "custmonth": S.custmonth, "useract": S.useract, "hostterm": S.hostterm, "convterm": S.convterm}
    rows = []
    for name in names:
        mat = CellMatrix(makers[name](spark, sf_dir)).stored()
        for algorithm, model in (("skeleton-kmeans", SkeletonCoClusterer(4, 4, seed=seed, m_prime=12, n_prime=12)), ("kmeans", AlternatingCoClusterer(4, 4, seed=seed, max_iter=5))):
            began = time.perf_counter()
            fitted = model.fit(mat)
            rows.append({"workload": name, "algorithm": algorithm, "seed": seed, "seconds": time.perf_counter() - began, "objective": objective_value(mat, fitted, "kmeans"), "iterations": len(fitted.history)})
    return frame(spark, rows)


def distribution(runs: DataFrame) -> DataFrame:
    """Quartiles of a workload's repeated runs."""
    return run_distribution(runs.select("seed", "seconds", F.col("row_purity").alias("purity")))


def ablations(spark, sf_dir, m: int = 600, seed: int = 1) -> DataFrame:
    """Variants side by side: literal rank, no constraint, projection weights, no re-sampling, uniform draws."""
    mat = S.planted_tables(spark, sf_dir, m, 0.1).kept()
    truth = S.planted_truth(mat.axis("row"), m)
    rows = []
    for name, options in (("default", {}), ("rank_all", {"rank": None}), ("unconstrained", {"constrained": False}), ("svd", {"decomposition": "svd"}), ("tau_1", {"tau": 1.0}), ("merge_back", {"growth": "merge_back"})):
        rows.append(run_one(mat, "skeleton-kmeans", 5, 5, seed, truth, with_error=True, time_norms=False, **options) | {"workload": name})
    return frame(spark, rows)


def both_decompositions(spark, sf_dir, m: int = 300, **options):
    """Row and column parts of a planted matrix."""
    mat = S.planted_tables(spark, sf_dir, m, 0.1).kept()
    return mat, *decompose_both(mat, 20, 20, 5, 1, **options)
