"""Null ids and texts, repeated rows, clashing column names, empty tables and very long texts, for every operator on documents."""

import os
import random
import re
import time

from skeletoncc import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

CLASH = ("row", "word", "mh", "spans", "sub", "line", "fp", "component_id", "size", "score", "n_words", "n_tokens", "kept", "copy", "h1", "root", "cell", "x", "ids")


@pytest.fixture(scope="module")
def odd(spark):
    """Rows of every odd kind, with columns named like the operators' own."""
    rng = random.Random(4)
    words = [f"w{i}" for i in range(300)]
    passage = " ".join(words[:40])
    long = " ".join(rng.choice(words) for _ in range(30_000))
    rows = [(1, passage, "a"), (2, "x " + passage, "a"), (2, "x " + passage, "a"), (2, "another text of the same id", None), (None, passage, "b"), (None, None, None), (3, None, "b"), (4, "", "b"), (5, " \n\t ", ""), (6, long, "c")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    return rows, df.select("*", *[F.lit("clash").alias(c) for c in CLASH])


def operators():
    from skeletoncc.llm import bpe, line_crf, line_dedup, masked_lm, mixing, near_copies, quality_rules, secret_scan, simhash, substrings

    ranks, coder = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("word_bpe_49k.json")

    def lm(df):
        vocabulary, counts = masked_lm.learn_vocabulary(df, most_words=50)
        return masked_lm.score_documents(df, vocabulary, counts, masked_lm.train(df, vocabulary))

    def crf(df):
        labels = df.where("doc_id is not null").select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality")).distinct()
        return line_crf.classify(df, line_crf.train(df, labels, "doc_id", "text", "quality"))

    return {
        "simhash": simhash.near_duplicates, "substrings": substrings.drop_repeated_spans, "quality": quality_rules.score_quality, "lm": lm,
        "secrets": lambda df: secret_scan.scan_secrets(df, ranks, _tokenizer_assets.PATTERN), "bpe": lambda df: bpe.encode_documents(df, coder),
        "mixing": mixing.mix_sources, "crf": crf, "lines": line_dedup.drop_repeated_lines, "near": near_copies.near_copies,
    }


@pytest.mark.parametrize("name", sorted(operators()))
def test_a_row_for_every_row(odd, name):
    rows, df = odd
    found = operators()[name](df)
    got = [r.asDict() for r in found.collect()]
    assert sorted(str(r["doc_id"]) for r in got) == sorted(str(i) for i, *_ in rows)
    # equal rows have equal results, but for the last digits of sums; the number of a copy tells them apart where there is one
    twice = [{k: round(v, 6) if isinstance(v, float) else v for k, v in r.items() if k not in ("copy", "copies", "taken")} for r in got if r["doc_id"] == 2]
    assert max(twice.count(x) for x in twice) >= 2
    assert operators()[name](df.limit(0)).count() == 0


def test_substrings_by_row(odd):
    from skeletoncc.llm.substrings import drop_repeated_spans

    rows, df = odd
    got = sorted(((r["doc_id"], r["n_words"], r["n_removed"]) for r in drop_repeated_spans(df).collect()), key=str)
    # the passage goes from the second document, in both of its rows; a null id neither loses nor removes
    assert got == sorted([(1, 40, 0), (2, 41, 40), (2, 41, 40), (2, 6, 0), (None, 40, 0), (None, 0, 0), (3, 0, 0), (4, 0, 0), (5, 0, 0), (6, 30_000, 0)], key=str)


def test_substrings_are_verified_at_their_source(spark):
    """A span whose words differ from those at its source, as after a hash collision, is not cut."""
    from skeletoncc.llm import substrings as S

    a, b = " ".join(f"a{i}" for i in range(20)), " ".join(f"b{i}" for i in range(20))
    keyed = spark.createDataFrame([(1, a), (2, a), (3, b)], "doc_id long, text string").select("doc_id", F.shiftright(F.xxhash64("text"), 32).cast("int").alias("sub"), "text")
    sub = {r["doc_id"]: r["sub"] for r in keyed.collect()}
    spans = spark.createDataFrame([(2, sub[2], 0, 8, 1, sub[1], 0), (3, sub[3], 0, 8, 1, sub[1], 0)], S.SPAN)
    cut = keyed.join(S.verified(keyed, spans, 13), "doc_id", "left").select("doc_id", "sub", "text", "spans").mapInArrow(S._cut(True, 13), "doc_id long, n_words long, n_removed long, kept string")
    assert {r["doc_id"]: r["n_removed"] for r in cut.collect()} == {1: 0, 2: 20, 3: 0}


def test_line_dedup_by_row(odd):
    from skeletoncc.llm.line_dedup import drop_repeated_lines

    rows, df = odd
    got = {(r["doc_id"], r["text"]): r["n_removed"] for r in drop_repeated_lines(df).collect()}
    assert got[(None, rows[0][1])] == 0 and got[(3, None)] == 0 and got[(6, rows[9][1])] == 0
    assert got[(2, "")] == 1  # two edits from the first document's line


def test_secret_spans_equal_the_patterns_on_whole_texts(spark):
    from skeletoncc.llm.secret_scan import scan_secrets

    rng = random.Random(8)
    bits = ["password = hunter2hunter2 ", "token:abc ", "API_KEY='Zm9vYmFyYmF6cXV4'", "AKIA" + "A1" * 9, "akia", "deadbeef" * 5, "deadbeef" * 3, "é ", "secret: \n", "https://example.org/docs/getting-started-with-the-new-configuration-v2Beta ", "apikey=", "x" * 50]
    texts = ["".join(rng.choice(bits) + rng.choice(["", " ", "\n", "."]) for _ in range(rng.randint(0, 30))) for _ in range(60)]
    sf = "/root/testdata/sf0.001/documents.parquet"
    texts += [r["text"] for r in spark.read.parquet(sf).collect()] if os.path.exists(sf) else []
    texts += [None, "", "a" * 100_000, "aB1" * 40_000, "password=" * 5_000]
    assign = re.compile(r"""(?ai)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    expected = {}
    for i, t in enumerate(texts):
        t = t or ""
        found = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[2]) >= 8]
        found += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if m.end() - m.start() >= 16]
        found += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if m.end() - m.start() >= 32]
        expected[i] = ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(found))
    began = time.time()
    got = {r["doc_id"]: r for r in scan_secrets(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN).collect()}
    assert time.time() - began < 60
    assert {i: r["base"] for i, r in got.items()} == expected
    assert all(set(filter(None, r["base"].split(","))) <= set(r["spans"].split(",")) for r in got.values())


def test_no_labels_leave_scores_at_a_half(spark):
    from skeletoncc.llm.line_crf import classify, train

    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert {r["score"] for r in classify(docs, train(docs, none, "doc_id", "text", "quality")).collect()} == {0.5}


def test_crf_bounds_its_sample_in_lines(spark):
    from skeletoncc.llm.line_crf import classify, train

    docs = spark.createDataFrame([(i, "\n".join(["good words stand here in a row"] * (5 if i else 500))) for i in range(20)], "doc_id long, text string")
    labels = docs.select("doc_id", F.lit(1).alias("quality"))
    few = train(docs, labels, "doc_id", "text", "quality", most_lines=20, longest=100)
    assert classify(docs, few).where("score > 0.5").count() == 20
