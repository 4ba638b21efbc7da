"""One test per repaired fault of the co-clustering queries."""

import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F
from pyspark.sql import functions as F

from skeletoncc import operators as O
from skeletoncc.methods.objectives import half_step


def test_squared_error_of_large_sums_is_not_cut():
    """Scores over 1e15 decide like those of the same matrix in other units."""
    rng = np.random.default_rng(3)
    sums, labels, others = 1 + 0.1 * rng.random((25, 4)), np.arange(25) % 4, np.array([7.0, 6.0, 6.0, 6.0])
    for scale in (1.0, 2.0**26, 2.0**40):
        assert half_step(sums * scale, labels, 4, others, "kmeans").tolist() == half_step(sums, labels, 4, others, "kmeans").tolist()


def test_interval_pairs_round_times_and_keep_repeats(spark):
    at = lambda s: datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=s)
    rows = [(1, 7, at(0.6)), (2, 7, at(1.2)), (3, 7, at(10.7)), (3, 7, at(10.7)), (4, 8, at(5))]
    table = spark.createDataFrame(rows, "event_id long, user_id long, ts timestamp")
    got = sorted(tuple(r) for r in O.interval_pairs(table, "user_id", "ts", "event_id", 10).collect())
    # 0.6 and 1.2 are both second 1; 10.7 is second 11, ten after
    assert got == [(1, 3), (1, 3), (2, 3), (2, 3)]


def test_planted_norms_are_those_of_the_cells(spark):
    """Counted tile by tile, also with gaps and repeats in the keys, more than one tile, and a block of its own size."""
    from skeletoncc import sources as S
    from skeletoncc.sources import tiles

    cols = spark.range(150).where("id % 7 <> 3").union(spark.range(5)).select("id")
    for own, other, share, e in ((4096, 65536, None, 0.1), (40, 64, 0.15, 0.45), (64, 50, None, 0.0)):
        tiles.OWN, tiles.OTHER = own, other
        try:
            mat = S.planted(spark.range(150).select("id"), cols, 150, e, share=share)
            for axis in ("row", "col"):
                want = {r["id"]: r["n"] for r in mat.cells.groupBy(F.col(f"{axis}_id").alias("id")).agg(F.count("*").alias("n")).collect()}
                got = {r["id"]: r["n_cells"] for r in mat.norms.where(F.col("axis") == axis).collect()}
                assert got == want
        finally:
            tiles.OWN, tiles.OTHER = 4096, 65536


def test_planted_rows_are_spread_and_filters_reach_the_axes(spark):
    from skeletoncc import sources as S
    from skeletoncc.plans import plan_text

    ids = spark.range(9000).coalesce(1).select("id")
    mat = S.planted(ids, ids, 9000, 0.1)
    assert mat.cells.rdd.getNumPartitions() > 1
    near = plan_text(mat.kept().near("col", [3, 5]))
    assert near.index("BroadcastNestedLoopJoin") < near.index("IN (3,5)")


@pytest.mark.parametrize("name", ["cost_table", "example_matrix", "example_printed_check", "footprint_table", "gap_detector", "required_sample_grid", "udtf_planted"])
def test_query_needs_its_table(spark, name):
    from pyspark.errors import AnalysisException

    from skeletoncc.catalogue import QUERIES

    with pytest.raises(AnalysisException):
        QUERIES[name](spark, "/no/such/folder").collect()


def test_replayed_result_is_stored_not_kept_on_the_driver(spark):
    from skeletoncc import streaming as T

    start = datetime.datetime(2024, 1, 1)
    rows = spark.createDataFrame([(u, start + datetime.timedelta(minutes=20 * i)) for u in range(3) for i in range(4)], "user_id int, ts timestamp")
    out = T.replay(spark, rows, lambda s: T.stream_sessions(T.with_lateness(s, "400 days"), "30 minutes"))
    assert out.inputFiles()
    assert sorted((r["user_id"], r["n"]) for r in out.collect()) == [(0, 4), (1, 4), (2, 4)]


def test_tri_factor_runs_leave_their_start_early(spark):
    """Within few rounds rows are over chance; from hashes alone they are not (row purity 0.25 after two rounds)."""
    from skeletoncc import sources as S
    from skeletoncc.methods.experiments import run_one

    ids = spark.range(200).select("id")
    mat = S.planted(ids, ids, 200, 0.1)
    found = run_one(mat, "onmf", 5, 5, 1, S.planted_truth(ids, 200), max_iter=2, time_norms=False)
    assert found["row_purity"] > 0.6


def test_unlike_columns_stop_where_nothing_is_left():
    from skeletoncc.methods.trifactor import unlike_columns

    x = np.array([[1.0, 2.0, 0.0, 1.0], [0.0, 0.0, 3.0, 3.0]])
    assert unlike_columns(x.T @ x, 4) == [0, 2]


def test_planted_cells_are_listed_by_tiles(spark, tmp_path):
    """The same cells as the product of the axes gives, with gaps and repeats in the keys and more than one tile."""
    from skeletoncc import sources as S
    from skeletoncc.sources import tiles

    spark.range(150).where("id % 11 <> 4").withColumnRenamed("id", "c_custkey").write.parquet(f"{tmp_path}/customer.parquet")
    spark.range(150).where("id % 7 <> 3").union(spark.range(5)).withColumnRenamed("id", "p_partkey").write.parquet(f"{tmp_path}/part.parquet")
    rows = lambda df: sorted(map(tuple, df.select("row_id", "col_id", "value").collect()))
    want = rows(S.planted_tables(spark, str(tmp_path), 150, 0.45).cells)
    for own, other in ((4096, 65536), (40, 64)):
        tiles.OWN, tiles.OTHER = own, other
        try:
            assert rows(S.planted_listed(spark, str(tmp_path), 150, 0.45).cells) == want
        finally:
            tiles.OWN, tiles.OTHER = 4096, 65536


def places(df):
    """(id, place) of all bits, sorted."""
    from skeletoncc.bits import WIDTH

    out = []
    for r in df.table().collect():
        held = np.flatnonzero(np.unpackbits(np.frombuffer(r["bits"], np.uint8), bitorder="little"))
        out += [(r["id"], r["tile"] * WIDTH + int(p)) for p in held]
    return sorted(out)


@pytest.fixture
def narrow_tiles():
    """Tiles of 64 places, so that small matrices have several."""
    from skeletoncc import bits
    from skeletoncc.sources import tiles

    bits.WIDTH = tiles.WIDTH = 64
    yield
    bits.WIDTH = tiles.WIDTH = 65536


def gaps_and_repeats(spark, e=0.45, m=200):
    """A planted matrix over keys with gaps and repeats on both axes."""
    from skeletoncc import sources as S

    rows = spark.range(m).where("id % 11 <> 4").union(spark.range(7)).select("id")
    cols = spark.range(m).where("id % 7 <> 3").union(spark.range(5)).union(spark.range(3)).select("id")
    return S.planted(rows, cols, m, e)


def test_planted_bits_are_the_cells(spark, narrow_tiles):
    for e in (0.0, 0.1, 0.45):
        mat = gaps_and_repeats(spark, e)
        cells = [tuple(r) for r in mat.cells.select("row_id", "col_id").collect()]
        assert places(mat.bits["row"]) == sorted(cells)
        assert places(mat.bits["col"]) == sorted((b, a) for a, b in cells)
        assert places(mat.transpose().bits["row"]) == sorted((b, a) for a, b in cells)


def test_cells_of_any_table_can_be_packed(spark, narrow_tiles):
    from skeletoncc.matrix import CellMatrix

    cells = [(1, 2, 1.0), (1, 2, 1.0), (1, 70, 1.0), (900, 63, 1.0), (900, 64, 1.0), (5, 1000, 1.0)]
    mat = CellMatrix(spark.createDataFrame(cells, "row_id bigint, col_id bigint, value double")).packed()
    assert places(mat.bits["row"]) == sorted((a, b) for a, b, _ in cells)
    assert places(mat.bits["col"]) == sorted((b, a) for a, b, _ in cells)
    assert mat.validate(nonneg=True) == {"cells": 6, "nan": 0, "infinite": 0, "negative": 0}
    with pytest.raises(ValueError):
        CellMatrix(mat.cells.withColumn("value", F.col("value") * 2)).packed()


@pytest.mark.parametrize("axis", ["row", "col"])
def test_half_step_sums_of_packed_cells(spark, axis, narrow_tiles):
    """Counted against masks without a join of cells, with items that have no label and no cells."""
    from skeletoncc.matrix import CellMatrix
    from skeletoncc.methods.alternating import cluster_sums, cyclic_labels

    mat = gaps_and_repeats(spark)
    ids = spark.range(310).select("id")
    labels, others = cyclic_labels(ids, 3), cyclic_labels(ids.where("id % 5 <> 2"), 4)
    rows = lambda df: sorted((r["id"], r["cluster"], list(r["sums"])) for r in df.collect())
    want = rows(cluster_sums(CellMatrix(mat.cells), axis, others, 4, labels, rows=310))
    for packed in (mat, CellMatrix(mat.cells).packed()):
        assert rows(cluster_sums(packed, axis, others, 4, labels, rows=310)) == want


def test_planted_half_steps_make_no_cells(spark):
    from skeletoncc import sources as S
    from skeletoncc.methods.alternating import cluster_sums, cyclic_labels
    from skeletoncc.plans import plan_text

    ids = spark.range(300).select("id")
    plan = plan_text(cluster_sums(S.planted(ids, ids, 300, 0.1), "row", cyclic_labels(ids, 4), 4, cyclic_labels(ids, 4), rows=300))
    assert "col_id" not in plan and "MapInArrow" in plan


def test_items_found_by_one_pass_over_the_bits(spark, narrow_tiles):
    """Those of the cells on both axes, without items that have none."""
    from skeletoncc.matrix import CellMatrix

    cells = spark.createDataFrame([(1, 2, 1.0), (1, 70, 1.0), (900, 63, 1.0), (900, 64, 1.0)], "row_id bigint, col_id bigint, value double")
    for mat in (gaps_and_repeats(spark), CellMatrix(cells, spark.range(1000), spark.range(80)).packed()):
        got = mat.found()
        for axis in ("row", "col"):
            assert sorted(r["id"] for r in got.axis(axis).collect()) == sorted(r[0] for r in mat.cells.select(f"{axis}_id").distinct().collect())


@pytest.mark.parametrize("weights", ["cur", "svd"])
def test_errors_of_packed_cells(spark, weights, narrow_tiles):
    from skeletoncc.matrix import CellMatrix
    from skeletoncc.methods.decompose import decompose, relative_error, sample_products

    mat = gaps_and_repeats(spark, 0.1, 150).kept()
    plain = CellMatrix(mat.cells, mat.rows, mat.cols, mat.norms)
    dec = decompose(plain, 6, 6, 5, 2, replacement=False, weights=weights)
    for turn in (False, True):
        a, b = (sample_products(x.transpose() if turn else x, dec.rows) for x in (plain, mat))
        assert np.array_equal(a[1], b[1])
        assert sorted(map(tuple, a[0].collect())) == sorted(map(tuple, b[0].collect()))
    assert relative_error(mat, dec.rows, dec.weights) == pytest.approx(relative_error(plain, dec.rows, dec.weights), abs=1e-12)
