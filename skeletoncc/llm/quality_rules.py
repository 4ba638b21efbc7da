"""Weak supervision of document quality, in DataFrame functions only.

Rules vote good (1), bad (-1) or abstain (0) on counts taken from a text. An
expectation-maximisation over the table of vote patterns estimates how often each rule
is right on good and on bad documents, and the posterior probability of being good
takes the place of a filter that every rule must pass. The pattern table has at most
3 ** len(rules) rows, whatever the input.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize

SPACE = "[\\x20\\x09-\\x0D]+"
BLANKS = " \t\n\x0b\x0c\r"
SYMBOLS = "[#*$%&|<>]"

#: (name, bad if, good if) over the counts, in SQL that Spark and DuckDB share
RULES = (
    ("length", "n_words < 50", "n_words >= 80"),
    ("symbols", "5 * n_symbols > n_words", "50 * n_symbols <= n_words"),
    ("symbol_chars", "100 * n_symbols > 4 * word_chars", "200 * n_symbols <= word_chars"),
    ("word_length", "word_chars < 2 * n_words OR word_chars > 14 * n_words", "word_chars >= 3 * n_words AND word_chars <= 10 * n_words"),
    ("repeats", "100 * n_repeat_words > 40 * n_words", "100 * n_repeat_words <= 15 * n_words"),
    ("line_copies", "2 * n_dup_lines > n_lines", "10 * n_dup_lines <= n_lines"),
    ("capitals", "100 * n_upper > 40 * word_chars", "100 * n_upper <= 15 * word_chars"),
    ("capital_words", "2 * n_upper > 3 * n_words", "2 * n_upper <= n_words"),
)
BASE_FAILED = "n_words < 50 OR 100 * n_repeat_words > 50 * n_words"
#: a bad vote is rare on good documents; a bad document is caught by a few rules only
START = {"good": 0.8, "right_on_good": 0.97, "right_on_bad": 0.35}
PRIOR_VOTES = 4.0
ROUNDS = 10


def word_array(text: Column) -> Column:
    """The words of a text; none for null."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE))


def _neighbours(sorted_keys: Column, n: Column) -> Column:
    """Low 24 bits of the keys that share their upper 40 bits with a neighbour."""
    after = F.slice(sorted_keys, F.lit(2), n)
    same = lambda a, b: F.shiftrightunsigned(a.bitwiseXOR(b), 24) == 0
    low = lambda x: x.bitwiseAND(0xFFFFFF)
    left = F.zip_with(sorted_keys, after, lambda a, b: F.when(same(a, b), low(a)))
    right = F.zip_with(sorted_keys, after, lambda a, b: F.when(same(a, b), low(b)))
    return F.filter(F.concat(left, right), lambda x: x.isNotNull())


def repeat_words(words: Column, run: int = 3, wide_from: int = 1 << 24) -> tuple[list[tuple[str, Column]], Column]:
    """Steps (columns to add in turn) and the number of words in runs that occur twice or more.

    Texts without a repeated run stop after one hash-set pass. Elsewhere positions are
    packed below 40 bits of the run's hash and sorted as plain longs, once with either
    end of the hash, so that a position counts only if both ends agree. Texts of
    ``wide_from`` words or more (positions need 24 bits) sort (hash, position) structures instead.
    """
    n = F.size(words)
    hashed = F.transform(words, lambda x: F.xxhash64(x))
    runs = reduce(lambda a, i: F.zip_with(a, F.slice(F.col("_h"), F.lit(i + 1), F.greatest(n, F.lit(1))), lambda x, y: F.xxhash64(x, y)), range(1, run), F.col("_h"))
    runs = F.when(n >= run, F.slice(runs, F.lit(1), F.greatest(n - (run - 1), F.lit(0)))).otherwise(F.array().cast("array<bigint>"))
    pack = lambda flip: F.sort_array(F.transform("_r", lambda x, i: (F.shiftleft(x, 24) if flip else x).bitwiseAND(~0xFFFFFF).bitwiseOR(i.cast("long"))))
    size = F.size("_r")
    pairs = F.array_sort(F.transform("_r", lambda x, i: F.struct(x.alias("h"), i.cast("long").alias("i"))))
    wide = F.concat(*[F.filter(F.zip_with("_p", F.slice("_p", F.lit(2), size), lambda a, b: F.when(a.h == b.h, x(a, b))), lambda x: x.isNotNull()) for x in (lambda a, b: a.i, lambda a, b: b.i)])
    small = size < wide_from
    none = F.array().cast("array<bigint>")
    steps = [
        ("_h", hashed),
        ("_r", runs),
        ("_twice", F.size(F.array_distinct("_r")) < size),
        ("_a", F.when(F.col("_twice") & small, pack(False)).otherwise(none)),
        ("_b", F.when(F.col("_twice") & small, pack(True)).otherwise(none)),
        ("_p", F.when(F.col("_twice") & ~small, pairs)),
        ("_at", F.when(~F.col("_twice"), none).when(small, F.sort_array(F.array_intersect(_neighbours(F.col("_a"), size), _neighbours(F.col("_b"), size)))).otherwise(F.sort_array(F.array_distinct(wide)))),
    ]
    gaps = F.zip_with("_at", F.slice("_at", F.lit(2), F.greatest(F.size("_at"), F.lit(1))), lambda a, b: F.least(F.lit(run).cast("long"), F.coalesce(b - a, F.lit(run).cast("long"))))
    return steps, F.aggregate(gaps, F.lit(0).cast("long"), lambda s, x: s + x)


def text_counts(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The counts of each text, beside the columns ``keep``; a null text counts as empty."""
    lines = F.filter(F.split("_t", "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))
    steps, repeated = repeat_words(F.col("_w"))
    df = docs.select(*[F.col(f"`{c}`") for c in keep], F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("_t"))
    df = df.withColumn("_w", word_array(F.col("_t"))).withColumn("_l", lines)
    for name, column in steps:
        df = df.withColumn(name, column)
    return df.select(
        *[F.col(f"`{c}`") for c in keep],
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.regexp_count("_t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        F.size("_l").cast("long").alias("n_lines"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        repeated.alias("n_repeat_words"),
        F.regexp_count("_t", F.lit("\\p{Lu}")).cast("long").alias("n_upper"),
    )


def vote_sql(rule: tuple[str, str, str]) -> str:
    return f"CASE WHEN {rule[1]} THEN -1 WHEN {rule[2]} THEN 1 ELSE 0 END"


def likelihood_sql(rules) -> tuple[str, str]:
    """SQL of P(good, votes) and P(bad, votes) over the columns v_<rule>, good, g_<rule> and b_<rule>."""
    def product(prior: str, side: str, right: int) -> str:
        return " * ".join([f"({prior})", *(f"(CASE v_{n} WHEN {right} THEN {side}_{n} WHEN {-right} THEN 1 - {side}_{n} ELSE 1 END)" for n, *_ in rules)])

    return product("good", "g", 1), product("1 - good", "b", -1)


def estimate(votes: DataFrame, rules=RULES, rounds: int = ROUNDS, start: dict = START, prior_votes: float = PRIOR_VOTES) -> dict[str, float]:
    """Share of good documents and each rule's accuracy on good (g_) and bad (b_) ones.

    ``votes`` has a column v_<rule> per rule. The patterns are counted once; a round is
    one aggregate over them. A rule that never votes on a class keeps its start value;
    no documents leave all values at their start.
    """
    names = [r[0] for r in rules]
    patterns = materialize(votes.groupBy(*[f"v_{n}" for n in names]).agg(F.count("*").alias("n")), "patterns")
    params = {"good": start["good"]} | {f"g_{n}": start["right_on_good"] for n in names} | {f"b_{n}": start["right_on_bad"] for n in names}
    good, bad = likelihood_sql(rules)
    sums = [F.sum("wg").alias("good"), F.sum("n").alias("all")]
    for name in names:
        v = F.col(f"v_{name}")
        sums += [F.sum(F.when(v == 1, F.col("wg")).otherwise(0.0)).alias(f"gr_{name}"), F.sum(F.when(v != 0, F.col("wg")).otherwise(0.0)).alias(f"gn_{name}")]
        sums += [F.sum(F.when(v == -1, F.col("wb")).otherwise(0.0)).alias(f"br_{name}"), F.sum(F.when(v != 0, F.col("wb")).otherwise(0.0)).alias(f"bn_{name}")]
    for _ in range(rounds):
        # the values come as a one-row table, so that every round runs the same compiled code
        current = votes.sparkSession.createDataFrame([tuple(params.values())], ", ".join(f"{n} double" for n in params))
        weighed = patterns.join(F.broadcast(current)).selectExpr("*", f"{good} AS lg", f"{bad} AS lb").selectExpr("*", "n * lg / (lg + lb) AS wg", "n * lb / (lg + lb) AS wb")
        row = weighed.agg(*sums).first()
        if not row["all"]:
            break
        params = {"good": (row["good"] + prior_votes * start["good"]) / (row["all"] + prior_votes)}
        for name in names:
            params[f"g_{name}"] = (row[f"gr_{name}"] + prior_votes * start["right_on_good"]) / (row[f"gn_{name}"] + prior_votes)
            params[f"b_{name}"] = (row[f"br_{name}"] + prior_votes * start["right_on_bad"]) / (row[f"bn_{name}"] + prior_votes)
    return params


def score_quality(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", rules=RULES, threshold: float = 0.5, rounds: int = ROUNDS, keep: tuple[str, ...] = ()) -> DataFrame:
    """Counts, posterior and verdict of every row of ``docs``.

    Returns doc_id, the columns ``keep``, the counts of ``text_counts``, base_failed,
    p_good double and kept (false if base_failed, else p_good >= threshold). Null and
    empty texts have zero counts and fail the base rule. Repeated rows vote as often as
    they occur. Only the named columns are read.
    """
    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), *[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").alias("_text"))
    counts = materialize(text_counts(slim, "_text", ("doc_id", *keep)), "counts")
    votes = counts.selectExpr("*", *[f"{vote_sql(r)} AS v_{r[0]}" for r in rules])
    params = estimate(votes, rules, rounds)
    good, bad = likelihood_sql(rules)
    names = ["doc_id", *keep, "n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_upper"]
    scored = votes.selectExpr("*", *[f"{v!r}D AS {n}" for n, v in params.items()]).selectExpr("*", f"{good} AS lg", f"{bad} AS lb").selectExpr(*[f"`{n}`" for n in names], f"({BASE_FAILED}) AS base_failed", "lg / (lg + lb) AS p_good")
    return scored.withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= threshold))


def counts_sql(table: str = "documents", keep: str = "doc_id") -> str:
    """DuckDB SQL of ``text_counts``."""
    return rf"""
  SELECT {keep}, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
    len(regexp_extract_all(t, '{SYMBOLS}'))::BIGINT AS n_symbols, len(l)::BIGINT AS n_lines, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines,
    coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, len(regexp_extract_all(t, '\p{{Lu}}'))::BIGINT AS n_upper
  FROM (
    SELECT *, row_number() OVER () AS r, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w, coalesce(text, '') AS t,
      list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l
    FROM {table}) d
  LEFT JOIN (
    SELECT u, count(DISTINCT p + o) AS n_repeat_words
    FROM (SELECT u, p, count(*) OVER (PARTITION BY u, g) AS c FROM (
      SELECT u, p, w[p] || ' ' || w[p + 1] || ' ' || w[p + 2] AS g FROM (
        SELECT text AS u, w, unnest(range(1, len(w) - 1)) AS p FROM (
          SELECT DISTINCT text, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM {table})))), range(3) AS s(o)
    WHERE c > 1 GROUP BY u) q ON d.text = q.u
"""


def verdict_sql(table: str = "documents", keep: str = "doc_id", rules=RULES, rounds: int = ROUNDS) -> str:
    """DuckDB SQL of ``score_quality``, as the body of a WITH list ending in ``verdict``."""
    names = [r[0] for r in rules]

    good, bad = likelihood_sql(rules)
    parts = [f"counts AS ({counts_sql(table, keep)})", f"votes AS (SELECT *, {', '.join(f'{vote_sql(r)} AS v_{r[0]}' for r in rules)} FROM counts)"]
    parts.append(f"patterns AS MATERIALIZED (SELECT {', '.join(f'v_{n}' for n in names)}, count(*)::DOUBLE AS n FROM votes GROUP BY ALL)")
    start = [f"{START['good']}::DOUBLE AS good"] + [f"{START['right_on_good']}::DOUBLE AS g_{n}, {START['right_on_bad']}::DOUBLE AS b_{n}" for n in names]
    parts.append(f"p0 AS (SELECT {', '.join(start)})")
    for i in range(1, rounds + 1):
        sums = [f"(sum(wg) + {PRIOR_VOTES * START['good']}) / (sum(n) + {PRIOR_VOTES}) AS good"]
        for n in names:
            sums.append(f"(sum(CASE WHEN v_{n} = 1 THEN wg ELSE 0 END) + {PRIOR_VOTES * START['right_on_good']}) / (sum(CASE WHEN v_{n} <> 0 THEN wg ELSE 0 END) + {PRIOR_VOTES}) AS g_{n}")
            sums.append(f"(sum(CASE WHEN v_{n} = -1 THEN wb ELSE 0 END) + {PRIOR_VOTES * START['right_on_bad']}) / (sum(CASE WHEN v_{n} <> 0 THEN wb ELSE 0 END) + {PRIOR_VOTES}) AS b_{n}")
        parts.append(f"p{i} AS MATERIALIZED (SELECT {', '.join(sums)} FROM (SELECT *, n * lg / (lg + lb) AS wg, n * lb / (lg + lb) AS wb FROM (SELECT *, {good} AS lg, {bad} AS lb FROM patterns, p{i - 1})))")
    parts.append(
        f"verdict AS (SELECT *, NOT base_failed AND lg / (lg + lb) >= 0.5 AS kept FROM (SELECT *, ({BASE_FAILED}) AS base_failed, {good} AS lg, {bad} AS lb FROM votes, p{rounds}))")
    return ",\n".join(parts)


OP4_SQL = f"WITH {verdict_sql()}\nSELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM verdict"


def op4_quality_rules(spark, sf_dir):
    """Counts and weakly supervised verdict of every document."""
    found = score_quality(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
