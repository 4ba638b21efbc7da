"""Queries on sources, matrices, norms and draws."""

from __future__ import annotations

from pyspark.sql import functions as F

from skeletoncc import sources as S
from skeletoncc.catalogue import sqlparts as Q
from skeletoncc.catalogue.registry import query
from skeletoncc.functions import uniform_sql
from skeletoncc.matrix import CellMatrix
from skeletoncc.methods import sampling as P


def rounded(df, *names, places=4):
    return df.select(*[F.round(c, places).alias(c) if c in names else F.col(c) for c in df.columns])


for _name, _maker, _sql, _places in (
    ("partsupp", S.partsupp, Q.PARTSUPP, 2), ("embed", S.embed, Q.EMBED, 6), ("docterm", S.docterm, Q.DOCTERM, 2), ("brandnation", S.brandnation, Q.BRANDNATION, 5),
    ("custmonth", S.custmonth, Q.CUSTMONTH, 2), ("useract", S.useract, Q.USERACT, 2), ("hostterm", S.hostterm, Q.HOSTTERM, 2), ("convterm", S.convterm, Q.CONVTERM, 2),
):
    query(f"cells_{_name}", f"SELECT row_id, col_id, round(value, {_places}) AS value FROM ({_sql})")(lambda spark, d, f=_maker, p=_places: rounded(f(spark, d), "value", places=p))

E = 0.1
PLANTED = Q.planted_sql(Q.KEYS, E)


def keys_of(spark, d) -> int:
    """The largest square planted matrix that the tables' keys allow."""
    return min(S.load_table(spark, d, x).count() for x in ("customer", "part"))


def planted(spark, d) -> CellMatrix:
    """The planted matrix over all customers and as many parts."""
    return S.planted_tables(spark, d, keys_of(spark, d), E)


def fixture(spark, m: int = 150, e: float = E) -> CellMatrix:
    """A small planted matrix, for comparison with its dense form."""
    ids = spark.range(m).select("id")
    return S.planted(ids, ids, m, e)


@query("planted_cells", PLANTED)
def planted_cells(spark, d):
    return S.planted_listed(spark, d, keys_of(spark, d), E).cells


@query("planted_truth", f"SELECT id, ({Q.block_sql('id', Q.KEYS)})::VARCHAR AS class FROM (SELECT c_custkey AS id FROM customer WHERE c_custkey < {Q.KEYS})")
def planted_truth(spark, d):
    return S.planted_truth(planted(spark, d).axis("row"), keys_of(spark, d))


EXAMPLE = "SELECT (r - 1)::BIGINT AS row_id, (c - 1)::BIGINT AS col_id, v::DOUBLE AS value FROM (VALUES (1, 1, 1), (1, 2, 1), (2, 1, 1), (2, 2, 1), (3, 3, 2), (3, 4, 2), (3, 5, 2), (4, 3, 2), (4, 4, 2), (4, 5, 2), (5, 6, 1.5), (5, 7, 1.5), (5, 8, 1.5), (6, 6, 1.5), (6, 7, 1.5), (6, 8, 1.5)) t(r, c, v)"


#: a copy of the example for every six customer keys, along the diagonal
EXAMPLES = f"SELECT c_custkey AS row_id, c_custkey // 6 * 8 + x.col_id AS col_id, x.value FROM customer JOIN ({EXAMPLE}) x ON x.row_id = c_custkey % 6"


@query("example_matrix", EXAMPLES)
def example_matrix(spark, d):
    return S.example_copies(S.load_table(spark, d, "customer").select(F.col("c_custkey").alias("id")))


PART = Q.PARTSUPP


def partsupp(spark, d) -> CellMatrix:
    return CellMatrix(S.partsupp(spark, d))


@query("axis_norms_rows", f"SELECT id, n_cells, round(norm, 2) AS norm FROM ({Q.norms_sql(PART, 'row')})")
def axis_norms_rows(spark, d):
    return rounded(P.axis_norms(partsupp(spark, d), "row"), "norm", places=2)


@query("axis_norms_cols", f"SELECT id, n_cells, round(norm, 2) AS norm FROM ({Q.norms_sql(PART, 'col')})")
def axis_norms_cols(spark, d):
    return rounded(P.axis_norms(partsupp(spark, d), "col"), "norm", places=2)


@query("frobenius", f"SELECT round(sum(norm), 2) AS frob_sq FROM ({Q.norms_sql(PART, 'row')})")
def frobenius(spark, d):
    return P.axis_norms(partsupp(spark, d), "row").agg(F.round(F.sum("norm"), 2).alias("frob_sq"))


@query("norms_grouping_sets", f"SELECT CASE grouping(row_id) WHEN 0 THEN 'row' ELSE 'col' END AS axis, coalesce(row_id, col_id) AS id, round(sum(value * value), 2) AS norm FROM ({PART}) GROUP BY GROUPING SETS ((row_id), (col_id))")
def norms_grouping_sets(spark, d):
    return rounded(P.both_norms(partsupp(spark, d)), "norm", places=2)


@query("selection_probs", f"SELECT id, round(prob, 9) AS prob FROM ({Q.probs_sql(Q.norms_sql(PART, 'row'))})")
def selection_probs(spark, d):
    return rounded(P.axis_probs(P.axis_norms(partsupp(spark, d), "row")), "prob", places=9)


@query("uniform_probs", f"SELECT id, round(1.0 / count(*) OVER (), 9) AS prob FROM ({Q.norms_sql(PART, 'row')})")
def uniform_probs(spark, d):
    return rounded(P.axis_probs(P.axis_norms(partsupp(spark, d), "row"), "uniform"), "prob", places=9)


@query("draw_race_rows", f"SELECT id, round(key, 4) AS key FROM ({Q.race_sql(Q.probs_sql(Q.norms_sql(PLANTED, 'row')), 20, 7)})")
def draw_race_rows(spark, d):
    return rounded(P.draw_race(P.axis_probs(P.axis_norms(planted(spark, d).kept(), "row")), 20, 7).select("id", "key"), "key")


@query("draw_race_pages", f"SELECT id, round(key, 4) AS key FROM ({Q.race_sql(Q.probs_sql(Q.norms_sql(PLANTED, 'row')), 20, 7)}) ORDER BY key DESC LIMIT 10")
def draw_race_pages(spark, d):
    """The second page of ten, found by key instead of an offset."""
    probs = P.axis_probs(P.axis_norms(planted(spark, d).kept(), "row"))
    last = P.draw_race(probs, 10, 7).orderBy("key", "id").collect()[-1]
    return rounded(P.draw_race(probs, 10, 7, (last["key"], last["id"])).select("id", "key"), "key")


@query("draw_replacement_cols", "SELECT unnest(range(12))::INTEGER AS slot, true AS valid")
def draw_replacement_cols(spark, d):
    """Twelve draws with replacement; each must be a column with its own probability."""
    probs = P.axis_probs(P.axis_norms(planted(spark, d).kept(), "col"))
    drawn = P.draw_with_replacement(probs, 12, 5)
    known = probs.withColumnRenamed("prob", "expected")
    return drawn.join(known, "id").select("slot", (F.abs(F.col("prob") - F.col("expected")) < 1e-12).alias("valid"))


@query("uniform_draws", f"SELECT c_custkey AS id, round({uniform_sql('c_custkey', 3)}, 9) AS u FROM customer")
def uniform_draws(spark, d):
    from skeletoncc.functions import uniform

    return S.load_table(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.round(uniform(F.col("c_custkey"), 3), 9).alias("u"))


@query("terms_tf", f"SELECT term, col_id, score FROM ({Q.terms(Q.DOC_WORDS, 2000)})")
def terms_tf(spark, d):
    docs = S.load_table(spark, d, "documents")
    return S.select_terms(S.tokens(docs, "doc_id", F.col("text")), 2000, "tf")


@query("terms_df", f"SELECT term, (row_number() OVER (ORDER BY score DESC, term) - 1)::BIGINT AS col_id, score FROM (SELECT term, count(DISTINCT row_id)::DOUBLE AS score FROM ({Q.DOC_WORDS}) GROUP BY term ORDER BY score DESC, term LIMIT 500)")
def terms_df(spark, d):
    docs = S.load_table(spark, d, "documents")
    return S.select_terms(S.tokens(docs, "doc_id", F.col("text")), 500, "df")


@query("terms_mi", f"""WITH w AS ({Q.DOC_WORDS}), per AS (SELECT term, row_id, count(*) AS n FROM w GROUP BY ALL), d AS (SELECT row_id, count(*) AS d FROM w GROUP BY 1),
t AS (SELECT term, count(*) AS df, sum(n) AS tf FROM per GROUP BY 1), stop AS (SELECT term FROM t ORDER BY df DESC, term LIMIT 20), a AS (SELECT sum(n) AS "all" FROM per),
mi AS (SELECT per.term, round(sum(n / "all" * ln(n * "all" / (d * tf))), 9) AS score, any_value(t.df) AS df FROM per JOIN d USING (row_id) JOIN t USING (term), a GROUP BY 1)
SELECT term, round(score, 6) AS score FROM mi WHERE df >= 2 AND term NOT IN (SELECT term FROM stop) ORDER BY mi.score DESC, term LIMIT 100""")
def terms_mi(spark, d):
    docs = S.load_table(spark, d, "documents")
    return S.select_terms(S.tokens(docs, "doc_id", F.col("text")), 100, "mi", 20, 2).select("term", F.round("score", 6).alias("score"))


@query("axis_encode", "SELECT p_name AS key, (row_number() OVER (ORDER BY p_name) - 1)::BIGINT AS id FROM (SELECT DISTINCT p_name FROM part)")
def axis_encode(spark, d):
    return S.axis_encode(S.load_table(spark, d, "part"), "p_name", 8).select(F.col("p_name").alias("key"), "id")


@query("required_sample_grid", """SELECT rank, eps, delta, ceil((1 + sqrt(8 * ln(1 / delta))) ** 2 / eps ** 4)::BIGINT AS n_cols, ceil(rank / (delta ** 2 * eps ** 2))::BIGINT AS n_rows
FROM (SELECT DISTINCT l_linenumber::INTEGER AS rank, 0.5 + l_discount AS eps, 0.125 + l_tax AS delta FROM lineitem)""")
def required_sample_grid(spark, d):
    """The bound for every combination of a line's number, discount and tax."""
    sizes = F.udf(P.required_sample, "struct<n_cols: bigint, n_rows: bigint>")
    grid = S.load_table(spark, d, "lineitem").select(F.col("l_linenumber").cast("int").alias("rank"), (0.5 + F.col("l_discount")).alias("eps"), (0.125 + F.col("l_tax")).alias("delta")).distinct()
    return grid.select("rank", "eps", "delta", sizes("rank", "eps", "delta").alias("x")).select("rank", "eps", "delta", "x.*")


# -- operators of the matrix --------------------------------------------------------------

@query("op_transpose", f"SELECT col_id AS row_id, row_id AS col_id, value FROM ({PLANTED})")
def op_transpose(spark, d):
    return S.planted_listed(spark, d, keys_of(spark, d), E).transpose().cells


@query("op_restrict", f"SELECT * FROM ({PART}) WHERE row_id IN (1, 2, 3, 5, 8) OR row_id = 13")
def op_restrict(spark, d):
    return partsupp(spark, d).restrict(rows=[1, 2, 3, 5, 8, 13]).cells


@query("op_head_axes", f"SELECT * FROM ({PART}) WHERE row_id < 100 AND col_id < 50")
def op_head_axes(spark, d):
    return partsupp(spark, d).head_axes(100, 50).cells


@query("op_block", f"SELECT * FROM ({PART}) WHERE row_id % 5 = 2 AND col_id % 3 = 1")
def op_block(spark, d):
    mat = partsupp(spark, d)
    label = lambda axis, k: mat.axis(axis).select("id", F.pmod("id", F.lit(k)).cast("int").alias("cluster"))
    return mat.block(label("row", 5), label("col", 3), 2, 1)


@query("op_validate_counts", f"SELECT count(*) AS cells, 0::BIGINT AS nan, 0::BIGINT AS infinite, 0::BIGINT AS negative FROM ({PART})")
def op_validate_counts(spark, d):
    found = partsupp(spark, d).validate(nonneg=True)
    return spark.createDataFrame([tuple(found.values())], "cells bigint, nan bigint, infinite bigint, negative bigint")


@query("op_trim", f"WITH m AS ({Q.DOCTERM}) SELECT * FROM m WHERE row_id IN (SELECT row_id FROM m GROUP BY 1 HAVING count(*) >= 20) AND col_id IN (SELECT col_id FROM m GROUP BY 1 HAVING count(*) >= 10)")
def op_trim(spark, d):
    return CellMatrix(S.docterm(spark, d)).trim(20, 10).cells


@query("op_binarize", f"SELECT row_id, col_id, 1.0::DOUBLE AS value FROM ({PART}) WHERE value > 25")
def op_binarize(spark, d):
    return partsupp(spark, d).binarize(25).cells


@query("op_joint", f"SELECT row_id, col_id, round(value / sum(value) OVER (), 9) AS value FROM ({Q.BRANDNATION})")
def op_joint(spark, d):
    return rounded(CellMatrix(S.brandnation(spark, d)).joint().cells, "value", places=9)


@query("op_row_profile", f"SELECT row_id, col_id, round(value / sum(value) OVER (PARTITION BY row_id), 6) AS value FROM ({Q.DOCTERM})")
def op_row_profile(spark, d):
    return rounded(CellMatrix(S.docterm(spark, d)).normalize("row", "l1").cells, "value", places=6)


@query("op_tfidf", f"WITH m AS ({Q.DOCTERM}), k AS (SELECT count(DISTINCT row_id) AS m FROM m), f AS (SELECT col_id, count(*) AS df FROM m GROUP BY 1) SELECT row_id, col_id, round(value * ln(k.m::DOUBLE / df), 6) AS value FROM m JOIN f USING (col_id), k WHERE value * ln(k.m::DOUBLE / df) <> 0")
def op_tfidf(spark, d):
    return rounded(CellMatrix(S.docterm(spark, d)).transform("tfidf").cells, "value", places=6)


@query("op_shift_nonneg", f"SELECT row_id, col_id, round(v, 6) AS value FROM (SELECT row_id, col_id, value - least(min(value) OVER (PARTITION BY col_id), 0.0) AS v FROM ({Q.EMBED})) WHERE v <> 0")
def op_shift_nonneg(spark, d):
    return rounded(CellMatrix(S.embed(spark, d)).transform("shift_nonnegative").cells, "value", places=6)


@query("op_sample_hash", f"SELECT c_custkey AS id FROM customer WHERE {uniform_sql('c_custkey', 11)} < 0.25")
def op_sample_hash(spark, d):
    from skeletoncc.functions import uniform

    return S.load_table(spark, d, "customer").where(uniform(F.col("c_custkey"), 11) < 0.25).select(F.col("c_custkey").alias("id"))


@query("op_key_filter", "SELECT doc_id, lang, source FROM documents WHERE lang IN ('en', 'de') AND source LIKE 'src1%' AND regexp_matches(text, '^[A-Z]') AND text IS NOT NULL")
def op_key_filter(spark, d):
    docs = S.load_table(spark, d, "documents")
    return docs.where(F.col("lang").isin("en", "de") & F.col("source").like("src1%") & F.col("text").rlike("^[A-Z]") & F.col("text").isNotNull()).select("doc_id", "lang", "source")


@query("op_casts", "SELECT o_orderkey, o_totalprice::DECIMAL(18,2)::VARCHAR AS price, o_custkey::DOUBLE AS cust, strftime(o_orderdate, '%Y-%m-%d') AS day FROM orders")
def op_casts(spark, d):
    orders = S.load_table(spark, d, "orders")
    return orders.select("o_orderkey", F.col("o_totalprice").cast("decimal(18,2)").cast("string").alias("price"), F.col("o_custkey").cast("double").alias("cust"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"))


@query("op_rows_dense", f"WITH m AS ({Q.CUSTMONTH}) SELECT g.row_id, g.j AS place, round(coalesce(m.value, 0), 2) AS value FROM (SELECT DISTINCT row_id, unnest(range(13))::INTEGER AS j FROM m) g LEFT JOIN m ON m.row_id = g.row_id AND m.col_id = g.j")
def op_rows_dense(spark, d):
    dense = CellMatrix(S.custmonth(spark, d)).to_rows(13)
    return rounded(dense.select("row_id", F.posexplode("v").alias("place", "value")), "value", places=2)


@query("op_rows_sparse_roundtrip", f"SELECT row_id, col_id, round(value, 2) AS value FROM ({Q.CUSTMONTH})")
def op_rows_sparse_roundtrip(spark, d):
    return rounded(CellMatrix.from_rows(CellMatrix(S.custmonth(spark, d)).to_rows()).cells, "value", places=2)


@query("op_summary", f"WITH m AS ({PART}) SELECT count(DISTINCT row_id) AS m, count(DISTINCT col_id) AS n, count(*) AS nnz, round(count(*) / (count(DISTINCT row_id) * count(DISTINCT col_id)), 6) AS density, round(sum(value), 2) AS total, round(sum(value * value), 2) AS frob_sq FROM m")
def op_summary(spark, d):
    s = partsupp(spark, d).summary()
    return s.select("m", "n", "nnz", F.round("density", 6).alias("density"), F.round("total", 2).alias("total"), F.round("frob_sq", 2).alias("frob_sq"))
