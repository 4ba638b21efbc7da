"""Substring deduplication by compaction of a De Bruijn graph of word runs.

A node of the graph is a run of ``window`` - 1 words, an edge a window of ``window``
words that leads from the run it begins with to the run it ends with. Edges are dealt out
by their minimizer, the smallest hash among their short word runs, so that a stretch of
consecutive edges of one text, a piece of a path, travels as one row. Only minimizers
that two documents share can carry a repeated edge; the others stop after the first
shuffle. In its bucket every edge finds its first occurrence, and a piece is compacted
as far as its path and that of its source go the same way: where they part, a node
branches. Across buckets, pieces are glued by a join of each piece's start with the
ends of others on the same source; pieces without a predecessor head a path. A glued
span is long, and is verified at its source coordinates: the words there must have the
same digest as its own.

Copies are combined before each shuffle: of equal pieces in one chunk of texts only the
first goes to the bucket, the others name it as their source, so that a passage of very
many documents isn't gathered in one task.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize
from skeletoncc.llm.textscan import RunHasher, mix, text_chunks, word_bounds

CONTENT, CHECK = RunHasher(0x51AB), RunHasher(0x7F03)


def _minimizers(words: np.ndarray, owner: np.ndarray, window: int, short: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows that lie in one text (by first word), the place of each one's minimizer, and run hashes."""
    n = len(words) - window + 1
    runs = CONTENT.runs(words, short)
    if n <= 0:
        none = np.zeros(0, np.int64)
        return none, none, runs
    best = runs[:n].copy()
    place = np.zeros(n, np.int64)
    for j in range(1, window - short + 1):
        other = runs[j : j + n]
        less = other < best
        best[less] = other[less]
        place[less] = j
    at = np.flatnonzero(owner[:n] == owner[window - 1 : window - 1 + n])
    return at, at + place[at], runs


def _chunk_words(batch: pa.RecordBatch):
    for part, data, offsets in text_chunks(batch, "text", 1 << 21):
        start, end, owner = word_bounds(data, offsets)
        yield part, data, offsets, start, end, owner


def _emit_minimizers(window: int, short: int):
    """(doc_id, sub, text) -> (mh, doc_id, shared): each different minimizer of each text.

    Where more than two documents of a chunk have one, only the first and the last go to
    its bucket; the others are known to share it.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, _, start, end, owner in _chunk_words(batch):
                _, place, runs = _minimizers(CONTENT.words(data, start, end), owner, window, short)
                place = place[np.flatnonzero(np.diff(place, prepend=-1))]
                mh, doc = runs[place].view(np.int64), part.column("doc_id").to_numpy()[owner[place]]
                order = np.lexsort((doc, mh))
                mh, doc = mh[order], doc[order]
                new = np.ones(len(mh), bool)
                new[1:] = (mh[1:] != mh[:-1]) | (doc[1:] != doc[:-1])
                mh, doc = mh[new], doc[new]
                inner = np.zeros(len(mh), bool)
                inner[1:-1] = (mh[1:-1] == mh[:-2]) & (mh[1:-1] == mh[2:])
                yield pa.RecordBatch.from_arrays([pa.array(mh), pa.array(doc), pa.array(inner)], ["mh", "doc_id", "shared"])
    return run


def _keep_shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (mh, doc_id) -> those of minimizers found in two documents or more.

    Only the rows of the first document of the current minimizer wait.
    """
    held = None
    for batch in batches:
        mh, doc, known = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
        yield pa.RecordBatch.from_arrays([pa.array(doc[known]), pa.array(mh[known])], ["doc_id", "mh"])
        mh, doc = mh[~known], doc[~known]
        real = np.ones(len(mh), bool)
        if held is not None:
            real = np.concatenate([held[2], real])
            mh, doc = np.concatenate([held[0], mh]), np.concatenate([held[1], doc])
        if not len(mh):
            continue
        edge = np.flatnonzero(np.diff(mh)) + 1
        lo, hi = np.concatenate([[0], edge]), np.concatenate([edge, [len(mh)]])
        shared = doc[lo] != doc[hi - 1]
        keep = np.repeat(shared, hi - lo) & real
        a = lo[-1]
        if not shared[-1]:
            held = mh[a:], doc[a:], real[a:]
        else:  # one row stands for the rest of the group, which may go on
            held = mh[a : a + 1], doc[a : a + 1] - 1, np.zeros(1, bool)
        yield pa.RecordBatch.from_arrays([pa.array(doc[keep]), pa.array(mh[keep])], ["doc_id", "mh"])


PIECE = "mh long, doc_id long, sub int, at int, edges binary, n int, sdoc long, ssub int, sat int"
NAMES = [x.split()[0] for x in PIECE.split(", ")]


def _emit_pieces(window: int, short: int):
    """Texts with their shared minimizers -> path pieces; copies of an earlier document's piece come with their source instead of edges."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, _, start, end, owner in _chunk_words(batch):
                at, place, runs = _minimizers(CONTENT.words(data, start, end), owner, window, short)
                wanted = np.unique(part.column("shared").flatten().to_numpy())
                ok = np.isin(runs[place].view(np.int64), wanted)
                at, place = at[ok], place[ok]
                if not len(at):
                    continue
                edges = CHECK.runs(CHECK.words(data, start, end), window)[at]
                first = np.flatnonzero((np.diff(place, prepend=-1) != 0) | (np.diff(at, prepend=-2) != 1))
                rows = owner[at[first]]
                pos = (at[first] - np.searchsorted(owner, rows)).astype(np.int32)  # position in its own text
                size = np.diff(np.concatenate([first, [len(at)]]))
                mh = runs[place[first]].view(np.int64)
                doc, sub = part.column("doc_id").to_numpy()[rows], part.column("sub").to_numpy()[rows]
                # equal pieces meet in one hash of their edges in order; the first document's is their source
                step = np.arange(len(at)) - np.repeat(first, size)
                same = np.add.reduceat(mix(edges + step.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), first)
                order = np.lexsort((pos, sub, doc, same, mh))
                new = np.ones(len(order), bool)
                new[1:] = (same[order][1:] != same[order][:-1]) | (mh[order][1:] != mh[order][:-1])
                source = np.empty(len(order), np.int64)
                source[order] = order[np.flatnonzero(new)][np.cumsum(new) - 1]
                copy = doc[source] < doc
                take = np.repeat(~copy, size)
                index = np.concatenate([[0], np.cumsum(np.where(copy, 0, size))]).astype(np.int32) * np.int32(8)
                packed = pa.Array.from_buffers(pa.binary(), len(first), [None, pa.py_buffer(index), pa.py_buffer(np.ascontiguousarray(edges[take]).tobytes())])
                by = lambda x: pa.array(x[source], mask=~copy)
                yield pa.RecordBatch.from_arrays([pa.array(mh), pa.array(doc), pa.array(sub), pa.array(pos), packed, pa.array(size.astype(np.int32)), by(doc), by(sub), by(pos)], NAMES)
    return run


SPAN = "doc_id long, sub int, a int, n int, sdoc long, ssub int, sat int"
COORDS = [x.split()[0] for x in SPAN.split(", ")]


def _compact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pieces sorted by (mh, doc_id, sub, at) -> stretches of n repeated edges from word a, each with where it lies in its source.

    An edge is a repeat if the same edge starts in a smaller doc_id; its source is the
    edge's first occurrence. Of the minimizer that is under way only its distinct edges
    and their first occurrences are kept.
    """
    state = None
    for batch in batches:
        done = pa.array(batch.column(6).is_valid())
        known = batch.filter(done)
        yield pa.RecordBatch.from_arrays([known.column(i) for i in (1, 2, 3, 5, 6, 7, 8)], COORDS)
        batch = batch.filter(pa.array(~done.to_numpy(zero_copy_only=False)))
        if not batch.num_rows:
            continue
        mh, doc, sub, at = (batch.column(i).to_numpy() for i in range(4))
        packed = batch.column(4)
        _, index, data = packed.buffers()
        index = np.frombuffer(index, np.int32)[packed.offset : packed.offset + len(packed) + 1].astype(np.int64)
        edge = np.frombuffer(data, np.uint8)[index[0] : index[-1]].copy().view(np.uint64)
        size = np.diff(index) // 8
        row = np.repeat(np.arange(len(size)), size)
        word = (at[row] + np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)).astype(np.int32)
        e = (mh[row], edge, doc[row], sub[row], word)
        seen = 0
        if state is not None:
            seen = len(state[0])
            e = tuple(np.concatenate([x, y]) for x, y in zip(state, e, strict=True))
        order = np.lexsort((e[1], e[0]))  # stable: documents stay in order
        s_mh, s_edge = e[0][order], e[1][order]
        new = np.ones(len(order), bool)
        new[1:] = (s_mh[1:] != s_mh[:-1]) | (s_edge[1:] != s_edge[:-1])
        source = np.empty(len(order), np.int64)
        source[order] = order[np.flatnonzero(new)][np.cumsum(new) - 1]
        keep = order[new & (s_mh == s_mh[-1])]
        s_doc, s_sub, s_at = (x[source][seen:] for x in e[2:])
        repeat = s_doc < doc[row]
        # the path goes on while its source's does
        on = np.zeros(len(row), bool)
        on[1:] = repeat[1:] & repeat[:-1] & (row[1:] == row[:-1]) & (s_doc[1:] == s_doc[:-1]) & (s_sub[1:] == s_sub[:-1]) & (s_at[1:] == s_at[:-1] + 1)
        starts = np.flatnonzero(repeat & ~on)
        ends = np.flatnonzero(repeat & ~np.concatenate([on[1:], [False]]))
        state = tuple(x[keep] for x in e)
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (doc[row[starts]], sub[row[starts]], word[starts], (ends - starts + 1).astype(np.int32), s_doc[starts], s_sub[starts], s_at[starts])], COORDS)


def glue(stretches: DataFrame) -> DataFrame:
    """Stretches -> maximal spans (SPAN): those that follow each other in both texts become one.

    A join of starts with ends finds the stretches that have a predecessor; the others head
    a path, and a path's stretches are summed up under its head.
    """
    place = lambda more: F.xxhash64("doc_id", "sub", "sdoc", "ssub", F.col("a") + more, F.col("sat") + more)
    ends = stretches.select(place(F.col("n")).alias("_end"))
    linked = stretches.withColumn("_start", place(F.lit(0))).join(ends, F.col("_start") == F.col("_end"), "left")
    # stretches of repeated rows are peers here, so that they share a head and count once
    path = ["doc_id", "sub", "sdoc", "ssub"]
    headed = linked.withColumn("_head", F.sum(F.col("_end").isNull().cast("int")).over(Window.partitionBy(*path).orderBy("a")))
    size = (F.max(F.col("a") + F.col("n")) - F.min("a")).alias("n")
    return headed.groupBy(*path, "_head").agg(F.min("a").alias("a"), size, F.min("sat").alias("sat")).select(*COORDS)


def _text_words(text: str | None) -> list[bytes]:
    return text.encode().split() if text else []


def _digest(words: list[bytes]) -> bytes:
    return hashlib.blake2b(b" ".join(words), digest_size=16).digest()


def _source_digests(window: int):
    """Texts with the source spans (ssub, sat, n) in them -> the digest of the words of each."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for doc, sub, text, spans in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "sub", "text", "asked")), strict=True):
                own = [x for x in spans if x["ssub"] == sub]
                words = _text_words(text) if own else []
                out += [(doc, sub, x["sat"], x["n"], _digest(words[x["sat"] : x["sat"] + x["n"] + window - 1])) for x in own]
            columns = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["sdoc", "ssub", "sat", "n", "digest"])
    return run


def _cut(keep_text: bool, window: int):
    """Texts with spans -> n_words, n_removed and the kept words (or their SHA-256); only spans whose words have their source's digest count."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, gone, out = [], [], []
            for sub, text, spans in zip(*(batch.column(c).to_pylist() for c in ("sub", "text", "spans")), strict=True):
                words = _text_words(text)
                n = len(words)
                own = [(x["a"], x["a"] + x["n"] + window - 1, x["digest"]) for x in spans or () if x["sub"] == sub]
                true = [(a, b) for a, b, d in own if _digest(words[a:b]) == d]
                if true:
                    a, b = np.array(true).T
                    step = np.zeros(n + 1, np.int64)
                    np.add.at(step, a, 1)
                    np.add.at(step, b, -1)
                    words = [words[j] for j in np.flatnonzero(np.cumsum(step)[:n] == 0).tolist()]
                total.append(n)
                gone.append(n - len(words))
                kept = b" ".join(words)
                out.append(kept.decode() if keep_text else hashlib.sha256(kept).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(out, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])
    return run


def repeated_spans(keyed: DataFrame, window: int = 13, short: int = 5) -> DataFrame:
    """Spans (SPAN) of the texts of (doc_id, sub, text) that repeat smaller documents, from word a over n windows."""
    spread = lambda known, *other: F.when(known, F.xxhash64(*other)).otherwise(F.col("mh"))
    found = (
        keyed.where("doc_id is not null").mapInArrow(_emit_minimizers(window, short), "mh long, doc_id long, shared boolean")
        .repartition(spread(F.col("shared"), "mh", "doc_id")).sortWithinPartitions("mh", "doc_id").mapInArrow(_keep_shared, "doc_id long, mh long")
    )
    shared = found.groupBy("doc_id").agg(F.collect_set("mh").alias("shared"))
    pieces = keyed.join(shared, "doc_id").select("doc_id", "sub", "text", "shared").mapInArrow(_emit_pieces(window, short), PIECE)
    stretches = pieces.repartition(spread(F.col("sdoc").isNotNull(), "doc_id", "at")).sortWithinPartitions("mh", "doc_id", "sub", "at").mapInArrow(_compact, SPAN)
    return materialize(glue(materialize(stretches, "stretches")), "spans")


def verified(keyed: DataFrame, spans: DataFrame, window: int, salts: int = 16) -> DataFrame:
    """(doc_id, spans) with the digest of each span's words at its source.

    A source span is read once however many texts repeat it, and is dealt to ``salts``
    places for the join back.
    """
    asked = spans.select("sdoc", "ssub", "sat", "n").distinct().groupBy(F.col("sdoc").alias("doc_id")).agg(F.collect_list(F.struct("ssub", "sat", "n")).alias("asked"))
    digests = keyed.join(asked, "doc_id").select("doc_id", "sub", "text", "asked").mapInArrow(_source_digests(window), "sdoc long, ssub int, sat int, n int, digest binary").distinct()
    dealt = digests.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    salted = spans.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
    return salted.join(dealt, ["sdoc", "ssub", "sat", "n", "salt"]).groupBy("doc_id").agg(F.collect_list(F.struct("sub", "a", "n", "digest")).alias("spans"))


def drop_repeated_spans(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = 13, keep_text: bool = True) -> DataFrame:
    """Remove every word under a window of words that also starts in a smaller doc_id.

    Returns doc_id, n_words long, n_removed long and kept (the kept words joined by one
    space; their SHA-256 in lowercase hex unless ``keep_text``), a row per row of
    ``docs``. Windows are judged on the input. A null text has no words. A text shorter
    than the window loses nothing. Rows that repeat a doc_id don't remove words from
    each other. A null doc_id neither loses words nor removes any. Edges are found by
    two independent 64-bit hashes, of their minimizer and of all their words; a span
    whose words differ from those at its source is not cut. Other columns of ``docs`` are
    not read.
    """
    slim = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    keyed = slim.select("doc_id", F.shiftright(F.xxhash64("text"), 32).cast("int").alias("sub"), "text")
    spans = repeated_spans(keyed, window)
    return keyed.join(verified(keyed, spans, window), "doc_id", "left").select("doc_id", "sub", "text", "spans").mapInArrow(_cut(keep_text, window), "doc_id long, n_words long, n_removed long, kept string")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), win AS (
  SELECT doc_id, p, array_to_string(w[p:p + 12], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS p FROM d)
), firsts AS (
  SELECT g, min(doc_id) AS first_doc FROM win GROUP BY g HAVING min(doc_id) < max(doc_id)
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(p, p + 13)) AS p FROM win JOIN firsts USING (g) WHERE doc_id > first_doc
), cut AS (
  SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id
), words AS (
  SELECT doc_id, unnest(w) AS x, unnest(range(1, len(w) + 1)) AS p FROM d
), kept AS (
  SELECT words.doc_id, string_agg(x, ' ' ORDER BY words.p) AS t
  FROM words ANTI JOIN gone ON words.doc_id = gone.doc_id AND words.p = gone.p GROUP BY words.doc_id
)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(len(ps), 0)::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN cut USING (doc_id) LEFT JOIN kept USING (doc_id)
"""


def op2_substrings(spark, sf_dir):
    """Thirteen-word repeats removed from every document."""
    cut = drop_repeated_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"), keep_text=False)
    return cut.select("doc_id", "n_words", "n_removed", F.col("kept").alias("kept_sha256"))
