"""The worked example, algebra, properties and trends of the co-clustering methods."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from skeletoncc import sources as S
from skeletoncc.matrix import CellMatrix
from skeletoncc.methods import decompose as D
from skeletoncc.methods import labels as L
from skeletoncc.methods import measures as A
from skeletoncc.methods import sampling as P
from skeletoncc.methods.fused import decompose_both
from skeletoncc.methods.alternating import AlternatingCoClusterer
from skeletoncc.methods.objectives import OBJECTIVES, Custom, assign, half_step
from skeletoncc.methods.skeleton import SkeletonCoClusterer, gather
from skeletoncc.plans import plan_counts, plan_text


@pytest.fixture(scope="module")
def small(spark):
    """60 x 60 planted matrix without noise, three blocks, and its dense form."""
    ids = spark.range(60).select("id")
    mat = S.planted(ids, ids, 60, 0.0, 3).stored()
    dense = np.zeros((60, 60))
    for r in mat.cells.collect():
        dense[r["row_id"], r["col_id"]] = r["value"]
    return mat, dense


def test_example_ends_with_fewer_rows_than_asked(spark):
    dec = D.decompose(CellMatrix(S.example_cells(spark)), 4, 8, 3, 2)
    assert 1 <= len(dec.rows.ids) <= 3
    assert len({i // 2 for i in dec.rows.ids}) == len(dec.rows.ids)


def test_exact_matrix_has_no_error_and_right_labels(small):
    mat, dense = small
    rows, cols = decompose_both(mat, 3, 20, 3, 1)
    found = D.check_qualified(rows, 1.0)
    assert found["original_rows"] and found["self_representing"]
    if len(rows.rows.ids) == 3:
        assert D.relative_error(mat, rows.rows, D.project_svd(mat, rows.rows)) < 1e-6
    assert L.check_anchor(rows.weights, rows.rows.ids).count() == 0
    model = SkeletonCoClusterer(3, 3, m_prime=12, n_prime=12, n_init=3).fit(mat)
    truth = S.planted_truth(mat.axis("row"), 60, 3)
    assert A.purity(model.row_labels, truth) > 0.6


def test_weights_equal_the_core_matrix_product(small):
    mat, _ = small
    dec = D.decompose(mat, 6, 8, 3, 2)
    sketch = {r["id"]: r["b"] for r in D.column_sketch(mat, dec.columns).collect()}
    core = D.core_matrix(dec.basis, dec.rows, dec.left)
    for r in dec.weights.collect():
        assert np.allclose(np.array(sketch[r["id"]]) @ core * dec.rows.psi, r["w"], atol=1e-8)


def test_admission_is_strict_both_ways_and_final():
    rng = np.random.default_rng(0)
    u, prob = rng.normal(size=(40, 3)), rng.random(40) + 0.1
    u[5] = u[2]
    chosen, refused = D.admit_rows(range(40), prob, u, 40)
    assert 5 not in chosen or 2 not in chosen
    assert len(chosen) + refused == 40
    w = 1 / prob[chosen]
    cross = np.abs(u[chosen] @ u[chosen].T)
    for i in range(len(chosen)):
        for j in range(len(chosen)):
            if i != j:
                assert w[i] * cross[i, i] > w[j] * cross[i, j]


def test_race_follows_the_probabilities(spark):
    probs = spark.createDataFrame([(0, 0.5), (1, 0.3), (2, 0.2)], "id bigint, prob double")
    firsts = [P.draw_race(probs, 1, s).first()["id"] for s in range(60)]
    assert firsts.count(0) > firsts.count(2)
    ids = [r["id"] for r in P.draw_race(probs, 5, 1).collect()]
    assert sorted(ids) == [0, 1, 2]


def test_draws_with_replacement(spark):
    probs = spark.range(50).select("id", (F.lit(1.0) / 50).alias("prob"))
    got = P.draw_with_replacement(probs, 200, 3).collect()
    assert [r["slot"] for r in got] == list(range(200)) and len({r["id"] for r in got}) > 35


def test_objectives_agree_with_their_definitions():
    rng = np.random.default_rng(1)
    x = rng.poisson(3, (30, 12)).astype(float)
    theta, beta = rng.integers(0, 3, 12), rng.integers(0, 4, 30)
    sums = gather(x, theta, 3)
    others = np.bincount(theta, minlength=3).astype(float)
    items = np.bincount(beta, minlength=4).astype(float)
    totals = np.zeros((4, 3))
    np.add.at(totals, beta, sums)
    mu = totals / np.outer(items, others)
    squared = np.array([[((x[i] - mu[g][theta]) ** 2).sum() for g in range(4)] for i in range(30)])
    assert (assign(sums, OBJECTIVES["kmeans"].scores(totals, items, others)) == squared.argmin(axis=1)).all()
    q = totals / totals.sum(axis=1, keepdims=True)
    divergence = np.array([[-(sums[i] / sums[i].sum() * np.log(q[g])).sum() for g in range(4)] for i in range(30)])
    assert (assign(sums, OBJECTIVES["itc"].scores(totals, items, others)) == divergence.argmin(axis=1)).all()
    bregman = np.array([[(mu[g][theta] - x[i] * np.log(mu[g][theta])).sum() for g in range(4)] for i in range(30)])
    assert (assign(sums, OBJECTIVES["idiv"].scores(totals, items, others)) == bregman.argmin(axis=1)).all()
    own = Custom("same", OBJECTIVES["kmeans"].rule)
    assert (half_step(sums, beta, 4, others, own) == half_step(sums, beta, 4, others, "kmeans")).all()


def test_empty_cluster_never_wins_and_ties_go_to_the_smaller():
    totals = np.array([[4.0, 4.0], [4.0, 4.0], [0.0, 0.0]])
    scores = OBJECTIVES["kmeans"].scores(totals, np.array([2.0, 2.0, 0.0]), np.array([2.0, 2.0]))
    assert assign(np.array([[2.0, 2.0]]), scores).tolist() == [0]
    assert assign(np.zeros((1, 2)), scores, np.array([2])).tolist() == [2]


@pytest.mark.parametrize("name", ["kmeans", "itc", "idiv"])
def test_alternation_never_raises_its_objective(spark, name):
    rng = np.random.default_rng(3)
    rows = [(i, j, float(rng.poisson(2) + 1)) for i in range(20) for j in range(15)]
    mat = CellMatrix(spark.createDataFrame(rows, "row_id bigint, col_id bigint, value double"))
    trace = [h["objective"] for h in AlternatingCoClusterer(3, 3, name, max_iter=4, tol=-1.0).fit(mat).history]
    assert all(b <= a + 1e-9 * abs(a) for a, b in zip(trace, trace[1:], strict=False))


def test_two_point_spread_is_only_seen_up_to_a_fifth(spark):
    def share(low):
        df = spark.range(100).select("id", F.when(F.col("id") < low, 0.0).otherwise(1.0).alias("d"))
        return L.undersampled(df, q=2.0, tau=0.125)
    assert share(20)[:2] == (True, 0.2)
    assert share(21)[:2] == (False, 0.0)
    assert not L.undersampled(spark.range(5).select("id", F.lit(1.0).alias("d")))[0]


def test_labels_spread_and_ties(spark):
    w = spark.createDataFrame([(1, [0.5, -2.0, 1.0]), (2, [0.0, 0.0, 0.0]), (3, [1.0, 0.0, -1.0])], "id bigint, w array<double>")
    got = {r["id"]: (r["cluster"], r["placed"]) for r in L.spread_labels(w, np.array([0, 1, 0]), 2).collect()}
    assert got == {1: (1, True), 2: (0, False), 3: (0, True)}
    assert {r["id"]: r["slots"] for r in L.representatives(w).collect()}[3] == [0, 2]
    empty = L.label_spread(w, np.array([0, 0, 0]), 2).where("id = 1").first()
    assert empty["s"] == [2.0, None] and empty["d"] == 0.0


def test_forced_gap_is_resampled_from_the_missing_block(spark):
    ids = spark.range(200).select("id")
    mat = S.planted(ids, ids, 200, 0.0, 5, share=0.15).stored()
    hidden = [r["id"] for r in S.planted_truth(ids, 200, 5, 0.15).where("class = '0'").collect()]
    model = SkeletonCoClusterer(5, 5, seed=4, m_prime=12, n_prime=25, exclude_rows=hidden, max_iter=6).fit(mat)
    assert [h["resampled"] for h in model.history if h["resampled"]] == ["row"]
    drawn = set(model.extra["rows"].rows.ids.tolist()) & set(hidden)
    assert drawn and model.k == 6 and A.purity(model.row_labels, S.planted_truth(ids, 200, 5, 0.15)) == 1.0
    # an iteration follows the last re-sampling, so that new rows are clustered
    assert not model.history[-1]["resampled"]


def test_purity_by_hand(spark):
    labels = spark.createDataFrame([(i, i // 3) for i in range(6)] + [(9, 0)], "id bigint, cluster int")
    truth = spark.createDataFrame(list(enumerate("aabbba")), "id bigint, class string")
    row = A.purity_frame(labels, truth).first()
    assert abs(row["purity"] - 4 / 6) < 1e-12 and row["n_unlabelled"] == 1
    assert A.purity(labels, labels.select("id", F.col("cluster").cast("string").alias("class"))) == 1.0
    same = A.confusion(labels, labels)
    assert abs(A.nmi_frame(same).first()[0] - 1) < 1e-9 and A.ari(same) == 1.0


def test_sizes_of_the_bound():
    assert D.required_sample(5, 0.5, 0.1) == (449, 2000)
    assert D.required_sample(5, 0.9, 0.5) == (18, 25)
    assert A.speed_up(5000, 5000, 5, 5, 20, 20) == pytest.approx(250e6 / 1.2e6)


def test_bad_values(spark):
    frame = lambda rows: spark.createDataFrame(rows, "row_id bigint, col_id bigint, value double")
    mat = CellMatrix.of(frame([(1, 1, 2.0), (1, 1, 3.0), (2, 1, None), (None, 1, 1.0), (3, 3, 0.0)]))
    assert [tuple(r) for r in mat.cells.collect()] == [(1, 1, 5.0)]
    with pytest.raises(ValueError):
        CellMatrix(frame([(1, 1, float("nan"))])).validate()
    with pytest.raises(ValueError):
        AlternatingCoClusterer(1, 1, "itc").fit(CellMatrix(frame([(1, 1, -1.0)])))
    with pytest.raises(ValueError):
        D.decompose(CellMatrix(frame([])), 2, 2)


def test_single_cluster_and_empty_rows(spark):
    rows = spark.range(5).select("id")
    mat = CellMatrix(spark.createDataFrame([(0, 0, 1.0), (1, 1, 2.0)], "row_id bigint, col_id bigint, value double"), rows, None)
    model = SkeletonCoClusterer(1, 1, m_prime=2, n_prime=2).fit(mat)
    assert {r["cluster"] for r in model.row_labels.collect()} == {0} and model.row_labels.count() == 5


def test_same_seed_same_labels_on_any_partitioning(small):
    mat, _ = small
    other = CellMatrix(mat.cells.repartition(7), mat.rows, mat.cols)
    a, b = (SkeletonCoClusterer(3, 3, seed=2, max_iter=3, m_prime=6, n_prime=6).fit(x).row_labels for x in (mat, other))
    assert a.exceptAll(b).count() == 0


def test_plans(spark, small, tmp_path):
    mat, _ = small
    columns = D.Sample.weighted([1, 2], [0.5, 0.5])
    counts = plan_counts(D.column_sketch(mat, columns))
    assert counts["BroadcastHashJoin"] == 1 and counts["CartesianProduct"] == 0 and counts["SortMergeJoin"] == 0
    text = plan_text(mat.head_axes(10).cells)
    assert "PushedFilters" in text and "LessThan(row_id,10)" in text
    assert "SinglePartition" not in plan_text(P.axis_norms(mat, "row"))


def test_running_norms_equal_the_batch(spark):
    from skeletoncc import streaming as T

    cells = spark.createDataFrame([(1, 1, 2.0), (1, 2, 1.0)], "row_id bigint, col_id bigint, value double")
    assert T.replay(spark, cells, lambda s: T.stream_norms(s, "row"), 2).collect()[0]["norm"] == 5.0


def test_drift_asks_for_a_refit(spark, tmp_path):
    from skeletoncc import streaming as T

    df = spark.createDataFrame([("g", 0.1)] * 30 + [("g", 5.0)] * 10 + [("h", 5.0)] * 40, "group string, d double")
    df.coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    job = T.stream_drift(stream, 0.5, 0.2).writeStream.format("memory").queryName("drift").outputMode("update").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    job.awaitTermination()
    got = {r["group"]: (r["n"], r["low"], r["refit"]) for r in spark.table("drift").collect()}
    assert got == {"g": (40, 30, True), "h": (40, 0, False)}


def test_new_rows_are_labelled_per_batch(spark, small, tmp_path):
    from skeletoncc import streaming as T

    mat, _ = small
    model = SkeletonCoClusterer(3, 3, m_prime=6, n_prime=6, tau=1.0).fit(mat)
    mat.cells.coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(mat.cells.schema).parquet(f"{tmp_path}/in")
    found = {}
    job = T.stream_assign(model, stream, lambda df, n: found.update({r["id"]: r["cluster"] for r in df.where("placed").collect()})).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    job.awaitTermination()
    fitted = {r["id"]: r["cluster"] for r in model.row_labels.collect()}
    assert found and all(fitted[i] == c for i, c in found.items())


def test_relabel_is_the_least_score(spark):
    """Ties go to the smaller cluster, items without mass stay, clusters without items win nothing; any partitioning gives the same."""
    from skeletoncc.methods.alternating import block_stats, relabel
    from skeletoncc.methods.objectives import Scores

    rows = [(0, 1, [1.0, 2.0]), (1, 2, [0.0, 0.0]), (2, 0, [3.0, 0.0]), (3, 1, [2.0, 2.0])]
    scores = Scores(np.array([[1.0, 0.0], [0.0, 1.0], [-9.0, -9.0]]), np.array([0.0, 0.0, np.inf]))
    df = spark.createDataFrame(rows, "id bigint, cluster int, sums array<double>")
    for parts in (1, 3):
        new = relabel(df.repartition(parts), scores)
        assert {r["id"]: (r["old"], r["cluster"]) for r in new.collect()} == {0: (1, 0), 1: (2, 2), 2: (0, 1), 3: (1, 0)}
        totals, items, moved = block_stats(new, 3, 2)
        assert totals.tolist() == [[3.0, 4.0], [3.0, 0.0], [0.0, 0.0]] and items.tolist() == [2.0, 1.0, 1.0] and moved == 3
    assert relabel(df.limit(0), scores).count() == 0


@pytest.mark.parametrize("orthogonal", [True, False])
def test_tri_factor_follows_its_update_rules(spark, orthogonal):
    """Three rounds against the same multiplicative rules on dense arrays."""
    from skeletoncc.methods.trifactor import FLOOR, OrthogonalTriFactor, start_factor

    rng = np.random.default_rng(5)
    dense = np.where(rng.random((9, 7)) < 0.6, rng.random((9, 7)), 0.0)
    dense[:, 0] = dense[0] = 1.0
    mat = CellMatrix(spark.createDataFrame([(int(i), int(j), float(dense[i, j])) for i, j in zip(*np.nonzero(dense), strict=True)], "row_id bigint, col_id bigint, value double"))
    start = lambda axis, k, seed: np.array([r["f"] for r in start_factor(mat.axis(axis), k, seed).orderBy("id").collect()])
    f, g, s, errors = start("row", 3, 4), start("col", 2, 5), 0.2 + np.eye(3, 2), []
    rule = lambda x, top, low: np.maximum(FLOOR, x * np.sqrt(top / np.maximum(FLOOR, low)))
    for _ in range(3):
        top = dense.T @ f @ s
        g = rule(g, top, g @ (g.T @ top) if orthogonal else g @ s.T @ f.T @ f @ s)
        top = dense @ g @ s.T
        f = rule(f, top, f @ (f.T @ top) if orthogonal else f @ s @ g.T @ g @ s.T)
        s = s * np.sqrt(f.T @ dense @ g / np.maximum(FLOOR, f.T @ f @ s @ g.T @ g))
        errors.append(((dense - f @ s @ g.T) ** 2).sum())
    model = OrthogonalTriFactor(3, 2, max_iter=3, seed=4, orthogonal=orthogonal, tol=-1.0).fit(mat)
    assert np.allclose([h["objective"] for h in model.history], errors, rtol=1e-8)
    assert [r["cluster"] for r in model.row_labels.orderBy("id").collect()] == f.argmax(axis=1).tolist()
    assert [r["cluster"] for r in model.col_labels.orderBy("id").collect()] == g.argmax(axis=1).tolist()


def test_discard_leaves_other_tables_alone(spark, tmp_path):
    from skeletoncc.plans import discard, materialize

    spark.range(5).write.parquet(str(tmp_path / "own"))
    mine, theirs = materialize(spark.range(5), "kept"), spark.read.parquet(str(tmp_path / "own"))
    folder = mine.inputFiles()[0].rsplit("/", 1)[0].removeprefix("file://")
    discard(mine, theirs)
    assert not os.path.exists(folder) and theirs.count() == 5
