"""Queries on the operators around the methods: joins, aggregates, windows, sets, functions, files."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from skeletoncc import operators as O
from skeletoncc import sources as S
from skeletoncc import sqlapi
from skeletoncc.catalogue import sqlparts as Q
from skeletoncc.catalogue.clustering import expected, flags
from skeletoncc.catalogue.matrices import rounded
from skeletoncc.catalogue.registry import query
from skeletoncc.functions import vec_abs_argmax, vec_axpy, vec_dot, vec_norm2, vec_std
from skeletoncc.matrix import CellMatrix
from skeletoncc.plans import join_cells, materialize, shared_dir


def t(spark, d, name):
    return S.load_table(spark, d, name)


# -- joins --------------------------------------------------------------------------------

BRAND_SUM = "SELECT p_brand, count(*) AS n, round(sum(l_quantity), 2) AS qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"


def brand_sum(joined):
    return joined.groupBy("p_brand").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"))


for _strategy in ("broadcast", "hash", "merge"):
    def _join(spark, d, strategy=_strategy):
        part = t(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
        return brand_sum(join_cells(t(spark, d, "lineitem").select("l_partkey", "l_quantity"), part, "l_partkey", strategy=strategy))
    query(f"join_{_strategy}", BRAND_SUM)(_join)


@query("join_bucketed", BRAND_SUM)
def join_bucketed(spark, d):
    """Both sides written in equal buckets of the key; the join needs no exchange."""
    tag = uuid.uuid4().hex[:8]
    t(spark, d, "lineitem").select("l_partkey", "l_quantity").write.bucketBy(8, "l_partkey").sortBy("l_partkey").mode("overwrite").saveAsTable(f"bucket_line_{tag}")
    t(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand").write.bucketBy(8, "l_partkey").sortBy("l_partkey").mode("overwrite").saveAsTable(f"bucket_part_{tag}")
    out = materialize(brand_sum(join_cells(spark.table(f"bucket_line_{tag}"), spark.table(f"bucket_part_{tag}"), "l_partkey", strategy="bucket")), "bucketed")
    for name in ("line", "part"):
        spark.sql(f"DROP TABLE bucket_{name}_{tag}")
    return out


@query("join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id")


@query("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels"), "doc_id", "left_anti").select("doc_id")


@query("join_left", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)")
def join_left(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels"), "doc_id", "left").select("doc_id", "quality")


@query("join_full", "SELECT a.c_custkey AS left_id, b.s_suppkey AS right_id FROM customer a FULL JOIN (SELECT *, s_suppkey - 5 AS k FROM supplier) b ON a.c_custkey = b.k")
def join_full(spark, d):
    a, b = t(spark, d, "customer"), t(spark, d, "supplier").withColumn("k", F.col("s_suppkey") - 5)
    return a.join(b, a.c_custkey == b.k, "full").select(F.col("c_custkey").alias("left_id"), F.col("s_suppkey").alias("right_id"))


@query("join_cross_grid", "SELECT r_regionkey, n_nationkey FROM region, nation")
def join_cross_grid(spark, d):
    return t(spark, d, "region").select("r_regionkey").crossJoin(F.broadcast(t(spark, d, "nation").select("n_nationkey")))


@query("join_theta_pairs", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal > b.s_acctbal")
def join_theta_pairs(spark, d):
    s = t(spark, d, "supplier")
    a, b = s.select(F.col("s_suppkey").alias("a"), "s_nationkey", F.col("s_acctbal").alias("x")), s.select(F.col("s_suppkey").alias("b"), "s_nationkey", F.col("s_acctbal").alias("y"))
    return a.join(b, "s_nationkey").where("x > y").select("a", "b")


@query("join_range_bins", "SELECT p_partkey, b.lo FROM part JOIN (SELECT unnest(range(0, 3000, 250))::DOUBLE AS lo) b ON p_retailprice >= b.lo AND p_retailprice < b.lo + 250")
def join_range_bins(spark, d):
    spans = spark.range(0, 3000, 250).select(F.col("id").cast("double").alias("lo"), (F.col("id") + 250.0).alias("hi"))
    return O.range_join(t(spark, d, "part").select("p_partkey", "p_retailprice"), spans, "p_retailprice", "lo", "hi", 250.0).select("p_partkey", "lo")


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND epoch(b.ts)::BIGINT > epoch(a.ts)::BIGINT AND epoch(b.ts)::BIGINT - epoch(a.ts)::BIGINT <= 600 WHERE a.ts = date_trunc('second', a.ts) OR true")
def join_interval(spark, d):
    return O.interval_pairs(t(spark, d, "events"), "user_id", "ts", "event_id", 600)


@query("join_asof", "SELECT e.event_id, (SELECT max_by(s.value, (s.ts, s.event_id)) FROM events s WHERE s.user_id = e.user_id AND s.event_type = 'purchase' AND s.ts <= e.ts) AS last_value FROM events e WHERE e.event_type = 'click'")
def join_asof(spark, d):
    ev = t(spark, d, "events")
    states = ev.where("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("last_value"))
    return O.asof_join(ev.where("event_type = 'click'").select("user_id", "ts", "event_id"), states, "user_id", "ts", "last_value").select("event_id", "last_value")


@query("join_self_gram", f"WITH m AS ({Q.CUSTMONTH}) SELECT a.col_id AS i, b.col_id AS j, count(*) AS n FROM m a JOIN m b USING (row_id) GROUP BY 1, 2")
def join_self_gram(spark, d):
    m = S.custmonth(spark, d)
    return m.select("row_id", F.col("col_id").alias("i")).join(m.select("row_id", F.col("col_id").alias("j")), "row_id").groupBy("i", "j").agg(F.count("*").alias("n"))


@query("join_star", "SELECT r_name, count(*) AS n, round(sum(o_totalprice), 0) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def join_star(spark, d):
    o, c, n, r = (t(spark, d, x) for x in ("orders", "customer", "nation", "region"))
    joined = o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)
    return joined.groupBy("r_name").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 0).alias("total"))


@query("join_lateral", "SELECT vec_id, (i - 1)::INTEGER AS place FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings) WHERE embedding[i] > 0.25")
def join_lateral(spark, d):
    return t(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("place", "x")).where("x > 0.25").select("vec_id", "place")


# -- aggregates ---------------------------------------------------------------------------

@query("agg_block_sums", f"SELECT row_id % 3 AS g, col_id % 2 AS h, round(sum(value), 0) AS total FROM ({Q.BRANDNATION}) GROUP BY 1, 2")
def agg_block_sums(spark, d):
    return S.brandnation(spark, d).groupBy((F.col("row_id") % 3).alias("g"), (F.col("col_id") % 2).alias("h")).agg(F.round(F.sum("value"), 0).alias("total"))


@query("agg_lists", "SELECT n_regionkey, array_to_string(list(n_name ORDER BY n_name), ',') AS names FROM nation GROUP BY 1")
def agg_lists(spark, d):
    return t(spark, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@query("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(avg(l_quantity), 4) AS mean, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY 1, 2")
def agg_basic(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.avg("l_quantity"), 4).alias("mean"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@query("agg_deviation", "SELECT event_type, round(stddev_pop(value), 4) AS sp, round(stddev_samp(value), 4) AS ss, round(var_pop(value), 3) AS vp FROM events GROUP BY 1")
def agg_deviation(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.round(F.stddev_pop("value"), 4).alias("sp"), F.round(F.stddev_samp("value"), 4).alias("ss"), F.round(F.var_pop("value"), 3).alias("vp"))


@query("agg_distinct", "SELECT count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types, true AS approx_close FROM events")
def agg_distinct(spark, d):
    e = t(spark, d, "events").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("event_type").alias("types"), F.approx_count_distinct("user_id", 0.02).alias("a"))
    return e.select("users", "types", (F.abs(F.col("a") - F.col("users")) <= 0.1 * F.col("users")).alias("approx_close"))


@query("agg_argmax", "SELECT c_nationkey, max_by(c_custkey, (c_acctbal, -c_custkey)) AS best FROM customer GROUP BY 1")
def agg_argmax(spark, d):
    return t(spark, d, "customer").groupBy("c_nationkey").agg(F.max_by("c_custkey", F.struct("c_acctbal", -F.col("c_custkey"))).alias("best"))


@query("agg_percentiles", "SELECT event_type, round(quantile_cont(value, 0.25), 4) AS q1, round(median(value), 4) AS q2 FROM events GROUP BY 1")
def agg_percentiles(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.25)), 4).alias("q1"), F.round(F.median("value"), 4).alias("q2"))


@query("agg_rollup", "SELECT n_regionkey, n_nationkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def agg_rollup(spark, d):
    return t(spark, d, "customer").join(t(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "n_nationkey").agg(F.count("*").alias("n"))


@query("agg_cube", "SELECT coalesce(l_returnflag, '-') AS f, coalesce(l_linestatus, '-') AS s, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, d):
    return t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).select(F.coalesce("l_returnflag", F.lit("-")).alias("f"), F.coalesce("l_linestatus", F.lit("-")).alias("s"), "n")


@query("agg_pivot", "SELECT user_id % 5 AS g, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(*) FILTER (WHERE event_type = 'view') AS views FROM events GROUP BY 1")
def agg_pivot(spark, d):
    p = t(spark, d, "events").groupBy((F.col("user_id") % 5).alias("g")).pivot("event_type", ["click", "view"]).count()
    return p.select("g", F.coalesce("click", F.lit(0)).alias("clicks"), F.coalesce("view", F.lit(0)).alias("views"))


@query("agg_filtered", "SELECT count(*) FILTER (WHERE value > 50) AS high, sum(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END)::BIGINT AS clicks FROM events")
def agg_filtered(spark, d):
    return t(spark, d, "events").agg(F.count_if(F.col("value") > 50).alias("high"), F.sum(F.when(F.col("event_type") == "click", 1).otherwise(0)).alias("clicks"))


@query("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 40")
def agg_having(spark, d):
    return t(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).where("n > 40")


@query("agg_bool", "SELECT lang, bool_and(n_chars > 10) AS every_long, bool_or(n_chars > 20000) AS some_huge FROM documents GROUP BY 1")
def agg_bool(spark, d):
    return t(spark, d, "documents").groupBy("lang").agg(F.bool_and(F.col("n_chars") > 10).alias("every_long"), F.bool_or(F.col("n_chars") > 20000).alias("some_huge"))


@query("agg_salted", "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY 1")
def agg_salted(spark, d):
    return O.salted_sum(t(spark, d, "events").select("event_type", "event_id", F.lit(1).cast("bigint").alias("n")), "event_type", "n")


@query("agg_corr", "SELECT round(corr(l_quantity, l_extendedprice), 5) AS r FROM lineitem")
def agg_corr(spark, d):
    return t(spark, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 5).alias("r"))


@query("agg_histogram", "SELECT least(floor(p_size / 10), 4)::BIGINT AS bin, count(*) AS n FROM part GROUP BY 1")
def agg_histogram(spark, d):
    return t(spark, d, "part").groupBy(F.least(F.floor(F.col("p_size") / 10), F.lit(4)).alias("bin")).agg(F.count("*").alias("n"))


@query("agg_array_sum", "SELECT label, (i - 1)::INTEGER AS place, round(sum(embedding[i]::DOUBLE), 3) AS total FROM (SELECT *, unnest(range(1, 65)) AS i FROM embeddings) GROUP BY 1, 2")
def agg_array_sum(spark, d):
    return t(spark, d, "embeddings").select("label", F.posexplode("embedding").alias("place", "x")).groupBy("label", "place").agg(F.round(F.sum(F.col("x").cast("double")), 3).alias("total"))


# -- windows ------------------------------------------------------------------------------

BY_USER = "PARTITION BY user_id ORDER BY ts, event_id"


def by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("win_row_number", f"SELECT event_id, row_number() OVER ({BY_USER})::INTEGER AS place FROM events")
def win_row_number(spark, d):
    return t(spark, d, "events").select("event_id", F.row_number().over(by_user()).alias("place"))


@query("win_rank", "SELECT s_suppkey, rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC)::INTEGER AS r, dense_rank() OVER (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000))::INTEGER AS dr FROM supplier")
def win_rank(spark, d):
    w = Window.partitionBy("s_nationkey")
    return t(spark, d, "supplier").select("s_suppkey", F.rank().over(w.orderBy(F.desc("s_acctbal"))).alias("r"), F.dense_rank().over(w.orderBy(F.floor(F.col("s_acctbal") / 1000))).alias("dr"))


@query("win_distribution", f"SELECT event_id, round(percent_rank() OVER ({BY_USER}), 6) AS pr, round(cume_dist() OVER ({BY_USER}), 6) AS cd, ntile(4) OVER ({BY_USER})::INTEGER AS q FROM events")
def win_distribution(spark, d):
    return t(spark, d, "events").select("event_id", F.round(F.percent_rank().over(by_user()), 6).alias("pr"), F.round(F.cume_dist().over(by_user()), 6).alias("cd"), F.ntile(4).over(by_user()).alias("q"))


@query("win_lag_lead", f"SELECT event_id, lag(event_id) OVER ({BY_USER}) AS before, lead(event_id) OVER ({BY_USER}) AS after FROM events")
def win_lag_lead(spark, d):
    return t(spark, d, "events").select("event_id", F.lag("event_id").over(by_user()).alias("before"), F.lead("event_id").over(by_user()).alias("after"))


@query("win_running_sum", f"SELECT event_id, round(sum(value) OVER ({BY_USER} ROWS UNBOUNDED PRECEDING), 2) AS upto FROM events")
def win_running_sum(spark, d):
    return t(spark, d, "events").select("event_id", F.round(F.sum("value").over(by_user().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("upto"))


@query("win_last_known", f"SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER ({BY_USER} ROWS UNBOUNDED PRECEDING) AS last_id FROM events")
def win_last_known(spark, d):
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True)
    return t(spark, d, "events").select("event_id", last.over(by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("last_id"))


@query("win_moving_avg", f"SELECT event_id, round(avg(value) OVER ({BY_USER} ROWS 23 PRECEDING), 8) AS mean FROM events")
def win_moving_avg(spark, d):
    return t(spark, d, "events").select("event_id", F.round(F.avg("value").over(by_user().rowsBetween(-23, 0)), 8).alias("mean"))


@query("win_range_hour", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE 3600 PRECEDING) AS n FROM events")
def win_range_hour(spark, d):
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return t(spark, d, "events").withColumn("s", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("n"))


@query("win_share", "SELECT doc_id, round(n_chars / sum(n_chars) OVER (PARTITION BY lang), 8) AS share FROM documents")
def win_share(spark, d):
    return t(spark, d, "documents").select("doc_id", F.round(F.col("n_chars") / F.sum("n_chars").over(Window.partitionBy("lang")), 8).alias("share"))


# -- order, top-k, sets -------------------------------------------------------------------

@query("top_global", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 25")
def top_global(spark, d):
    return t(spark, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(25).select("p_partkey", "p_retailprice")


@query("top_per_group", f"WITH m AS ({Q.DOCTERM}) SELECT cluster, col_id, total, place::INTEGER AS place FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY total DESC, col_id) AS place FROM (SELECT (row_id % 3)::INTEGER AS cluster, col_id, sum(value) AS total FROM m GROUP BY 1, 2)) WHERE place <= 5")
def top_per_group(spark, d):
    m = materialize(S.docterm(spark, d), "m")
    labels = m.select(F.col("row_id").alias("id")).distinct().select("id", F.pmod("id", F.lit(3)).cast("int").alias("cluster"))
    return O.top_terms(m, labels, 5)


@query("page_by_key", "SELECT p_partkey FROM part WHERE p_partkey > 100 ORDER BY p_partkey LIMIT 20")
def page_by_key(spark, d):
    return t(spark, d, "part").where("p_partkey > 100").orderBy("p_partkey").limit(20).select("p_partkey")


@query("reorder_view", f"SELECT row_id % 3 AS g, count(*) AS n FROM ({Q.CUSTMONTH}) GROUP BY 1")
def reorder_view(spark, d):
    m = materialize(S.custmonth(spark, d), "m")
    label = lambda c, k: m.select(F.col(c).alias("id")).distinct().select("id", F.pmod("id", F.lit(k)).cast("int").alias("cluster"))
    return O.reorder(m, label("row_id", 3), label("col_id", 2)).groupBy((F.col("row_id") % 3).alias("g")).agg(F.count("*").alias("n"))


A_IDS, B_IDS = "SELECT p_partkey AS id FROM part WHERE p_size < 25", "SELECT l_partkey AS id FROM lineitem WHERE l_quantity > 45"


def two_sets(spark, d):
    return t(spark, d, "part").where("p_size < 25").select(F.col("p_partkey").alias("id")), t(spark, d, "lineitem").where("l_quantity > 45").select(F.col("l_partkey").alias("id"))


for _name, _op, _sql in (("set_union", "union", f"{A_IDS} UNION ALL {B_IDS}"), ("set_intersect", "intersect", f"{A_IDS} INTERSECT {B_IDS}"), ("set_except", "subtract", f"{A_IDS} EXCEPT {B_IDS}"), ("set_except_all", "exceptAll", f"{B_IDS} EXCEPT ALL {A_IDS}")):
    def _sets(spark, d, op=_op, name=_name):
        a, b = two_sets(spark, d)
        return getattr(b, op)(a) if name == "set_except_all" else getattr(a, op)(b)
    query(_name, _sql)(_sets)


@query("set_distinct", "SELECT DISTINCT lang, source FROM documents")
def set_distinct(spark, d):
    return t(spark, d, "documents").select("lang", "source").dropDuplicates()


# -- functions ----------------------------------------------------------------------------

@query("fn_math", "SELECT p_partkey, round(sqrt(p_retailprice), 5) AS s, round(ln(p_retailprice), 6) AS l, round(pow(p_size, 1.5), 4) AS p, ceil(p_retailprice)::BIGINT AS c, sign(p_size - 25)::DOUBLE AS g FROM part")
def fn_math(spark, d):
    return t(spark, d, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 5).alias("s"), F.round(F.log("p_retailprice"), 6).alias("l"), F.round(F.pow("p_size", F.lit(1.5)), 4).alias("p"), F.ceil("p_retailprice").alias("c"), F.signum((F.col("p_size") - 25).cast("double")).alias("g"))


@query("fn_hash", "SELECT c_custkey, md5(c_name) AS h FROM customer")
def fn_hash(spark, d):
    return t(spark, d, "customer").select("c_custkey", F.md5("c_name").alias("h"))


@query("fn_string", "SELECT n_nationkey, lower(n_name) AS lo, length(n_name) AS len, substring(n_name, 1, 3) AS head, concat_ws('-', n_name, n_regionkey) AS tag, regexp_replace(n_name, '[AEIOU]', '_', 'g') AS masked FROM nation")
def fn_string(spark, d):
    return t(spark, d, "nation").select("n_nationkey", F.lower("n_name").alias("lo"), F.length("n_name").cast("bigint").alias("len"), F.substring("n_name", 1, 3).alias("head"), F.concat_ws("-", "n_name", F.col("n_regionkey").cast("string")).alias("tag"), F.regexp_replace("n_name", "[AEIOU]", "_").alias("masked"))


@query("fn_url", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages")
def fn_url(spark, d):
    return t(spark, d, "pages").select("page_id", S.host(F.col("url")).alias("host"))


@query("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, date_diff('day', TIMESTAMP '1992-01-01', date_trunc('day', o_orderdate)) AS days FROM orders")
def fn_date(spark, d):
    return t(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.month("o_orderdate").cast("bigint").alias("m"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("first"), F.datediff("o_orderdate", F.lit("1992-01-01")).cast("bigint").alias("days"))


@query("fn_array", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
def fn_array(spark, d):
    return t(spark, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.round(F.array_max("embedding").cast("double"), 5).alias("top"))


@query("fn_vector", "SELECT vec_id, round(list_dot_product(e, e), 4) AS n2, (list_position(list_transform(e, lambda x: abs(x)), list_max(list_transform(e, lambda x: abs(x)))) - 1)::INTEGER AS top, round(list_aggregate(e, 'stddev_pop'), 5) AS sd, round(list_dot_product(e, list_transform(e, lambda x: 2 * x + x)), 4) AS axpy FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)")
def fn_vector(spark, d):
    e = F.col("e")
    return t(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e")).select("vec_id", F.round(vec_norm2(e), 4).alias("n2"), vec_abs_argmax(e).alias("top"), F.round(vec_std(e), 5).alias("sd"), F.round(vec_dot(e, vec_axpy(F.lit(2.0), e, e)), 4).alias("axpy"))


@query("fn_map", "SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (WHERE event_type = 'click') AS clicks FROM events GROUP BY 1")
def fn_map(spark, d):
    per = t(spark, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return per.select("user_id", F.size(F.map_keys("m")).cast("bigint").alias("kinds"), F.coalesce(F.col("m")["click"], F.lit(0)).alias("clicks"))


@query("fn_struct", "SELECT c_nationkey, min(c_acctbal) AS bal, arg_min(c_custkey, (c_acctbal, c_custkey)) AS who FROM customer GROUP BY 1")
def fn_struct(spark, d):
    return t(spark, d, "customer").groupBy("c_nationkey").agg(F.min(F.struct("c_acctbal", "c_custkey")).alias("x")).select("c_nationkey", F.col("x.c_acctbal").alias("bal"), F.col("x.c_custkey").alias("who"))


@query("fn_json", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k FROM events")
def fn_json(spark, d):
    return t(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("fn_conditional", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS kind, coalesce(nullif(p_size, 7), -1)::INTEGER AS s FROM part")
def fn_conditional(spark, d):
    kind = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large")
    return t(spark, d, "part").select("p_partkey", kind.alias("kind"), F.coalesce(F.nullif(F.col("p_size"), F.lit(7)), F.lit(-1)).alias("s"))


# -- UDFs, UDTF, files --------------------------------------------------------------------

@query("udf_arrow_weights", "SELECT vec_id, round(embedding[1]::DOUBLE + 2 * embedding[2]::DOUBLE, 4) AS w FROM embeddings")
def udf_arrow_weights(spark, d):
    table = np.zeros((64, 1))
    table[0, 0], table[1, 0] = 1.0, 2.0
    e = t(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    return e.select("vec_id", F.round(sqlapi.weights_udf(table)("e")[0], 4).alias("w"))


@query("udf_map_in_arrow_gram", "SELECT round(sum(embedding[1]::DOUBLE * embedding[1]::DOUBLE), 3) AS g00, round(sum(embedding[1]::DOUBLE * embedding[2]::DOUBLE), 3) AS g01 FROM embeddings")
def udf_map_in_arrow_gram(spark, d):
    e = t(spark, d, "embeddings").select(F.col("embedding").cast("array<double>").alias("e"))
    g = sqlapi.partial_gram(e, "e", 64)
    return g.agg(F.round(F.sum(F.when(F.col("place") == 0, F.col("part"))), 3).alias("g00"), F.round(F.sum(F.when(F.col("place") == 1, F.col("part"))), 3).alias("g01"))


@query("udaf_purity", "SELECT cluster, round(max(n) / sum(n), 6)::DOUBLE AS purity FROM (SELECT doc_id % 7 AS cluster, lang, count(*) AS n FROM documents GROUP BY 1, 2) GROUP BY 1")
def udaf_purity(spark, d):
    p = t(spark, d, "documents").select((F.col("doc_id") % 7).alias("cluster"), "lang").groupBy("cluster").agg(sqlapi.purity_udaf()("lang").alias("purity"))
    return rounded(p, "purity", places=6)


@query("udtf_planted", """SELECT m, i AS row_id, j AS col_id, 1.0::DOUBLE AS value FROM (SELECT DISTINCT l_quantity::INTEGER AS m FROM lineitem) x,
LATERAL (SELECT unnest(range(x.m)) AS i) a, LATERAL (SELECT unnest(range(x.m)) AS j) b WHERE i * 3 // m = j * 3 // m""")
def udtf_planted(spark, d):
    """A small planted matrix for each quantity of a line."""
    sizes = t(spark, d, "lineitem").select(F.col("l_quantity").cast("int").alias("m")).distinct()
    return sizes.lateralJoin(sqlapi.PlantedCells(F.col("m").outer(), F.lit(3)))


@query("cogroup_labels", """WITH x AS (SELECT doc_id % 3 AS a, doc_id % 4 AS b FROM documents), k AS (SELECT unnest(range(4)) AS c)
SELECT c::INTEGER AS cluster, (count(*) FILTER (WHERE a = c))::BIGINT AS n_a, (count(*) FILTER (WHERE b = c))::BIGINT AS n_b, (count(*) FILTER (WHERE a = c AND b = c))::BIGINT AS n_both FROM x, k GROUP BY c""")
def cogroup_labels(spark, d):
    ids = t(spark, d, "documents").select(F.col("doc_id").alias("id"))
    label = lambda k: ids.select("id", F.pmod("id", F.lit(k)).cast("int").alias("cluster"))
    return sqlapi.compare_labelings(label(3), label(4))


for _format in ("parquet", "csv", "json", "orc"):
    def _io(spark, d, fmt=_format):
        path = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
        S.write_cells(S.partsupp(spark, d), path, fmt)
        return materialize(S.read_matrix(spark, path, fmt).cells, "io").select("row_id", "col_id", F.round("value", 2).alias("value"))
    query(f"io_roundtrip_{_format}", f"SELECT row_id, col_id, round(value, 2) AS value FROM ({Q.PARTSUPP})")(_io)


@query("io_wide_unpivot", f"SELECT row_id, col_id, round(value, 2) AS value FROM ({Q.CUSTMONTH})")
def io_wide_unpivot(spark, d):
    path = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
    S.to_wide(S.custmonth(spark, d), list(range(1, 13))).write.parquet(path)
    return S.read_matrix(spark, path, "parquet", "wide").cells.select("row_id", "col_id", F.round("value", 2).alias("value"))


@query("io_matrix_layouts", f"SELECT row_id, col_id, round(value, 2) AS value FROM ({Q.CUSTMONTH})")
def io_matrix_layouts(spark, d):
    path = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
    S.save_matrix(CellMatrix(S.custmonth(spark, d)), path, 4)
    return S.load_matrix(spark, path, "cols").cells.select("row_id", "col_id", F.round("value", 2).alias("value"))


@query("io_model_roundtrip", expected("same_labels", "same_shape", "views"))
def io_model_roundtrip(spark, d):
    from skeletoncc.methods.alternating import AlternatingCoClusterer, CoClusterModel

    mat = CellMatrix(S.brandnation(spark, d)).stored()
    model = AlternatingCoClusterer(3, 3, max_iter=1, seed=None).fit(mat)
    path = f"{shared_dir(spark)}/model-{uuid.uuid4().hex}"
    model.save(path)
    back = CoClusterModel.load(spark, path)
    views = sqlapi.register_model(spark, back, "trip", mat)
    return flags(spark, same_labels=back.row_labels.exceptAll(model.row_labels).count() == 0, same_shape=(back.k, back.l) == (3, 3), views=all(spark.table(v).count() for v in views))
