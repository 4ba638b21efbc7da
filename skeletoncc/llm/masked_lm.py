"""Masked pseudo-likelihood of documents under a bidirectional window network.

Every word of the corpus is counted. A tree over all words, split by mass eight ways a
level, carries a hierarchical softmax: a small network trained in numpy on every token of
every text sees the words on both sides and decides the three upper levels, down to 512
leaves of about equal mass; below them the branches have biases alone, whose best values
are the words' shares by their own counts. A word's conditional probability is the product
along its path, so the probabilities of all words add up to one. A document's score is the
sum of their logarithms over all its tokens.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize
from skeletoncc.llm.textscan import RunHasher, text_chunks, word_bounds

#: bytes of a word that isn't among the named ones, up to which lengths are told apart
LENGTHS = 8
BRANCHES = 8
LEAVES = BRANCHES**3
#: stands for places beyond either end of a text
EDGE = LEAVES
HASHER = RunHasher(0x3A11)
#: scores are kept where their exponentials are exact enough in single precision
MOST = np.float32(60)
ONES = np.ones(BRANCHES, np.float32)


def chunk_words(batch: pa.RecordBatch, column: str) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray]]:
    """Slices of a batch with the hash, the length group and the owning text of every word."""
    for part, data, offsets in text_chunks(batch, column, 1 << 21):
        start, end, owner = word_bounds(data, offsets)
        yield part, HASHER.words(data, start, end).view(np.int64), np.minimum(end - start, LENGTHS) - 1, owner


def word_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """(word long, b int, n long): hash, length group and count of every word, over all whole texts."""
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, words, lengths, _ in chunk_words(batch, "text"):
                found, first, n = np.unique(words, return_index=True, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(found), pa.array(lengths[first].astype(np.int32)), pa.array(n)], ["word", "b", "n"])

    slim = docs.select(F.col(f"`{text}`").alias("text")).where("text is not null")
    return slim.mapInArrow(count, "word long, b int, n long").groupBy("word").agg(F.min("b").alias("b"), F.sum("n").alias("n"))


class Vocabulary:
    """Words and length groups of rarer words -> leaves, and the log share of each within its leaf."""

    def __init__(self, words: np.ndarray, counts: np.ndarray, rare: np.ndarray):
        """``words`` and ``counts`` of the named words, most frequent first; ``rare``: tokens of the others by length group."""
        every = np.concatenate([counts, rare]).astype(np.float64)
        mass = np.cumsum(every) - every / 2
        self.leaf = np.minimum(mass / max(every.sum(), 1) * LEAVES, LEAVES - 1).astype(np.int32)
        self.mass = np.bincount(self.leaf, every, LEAVES)
        with np.errstate(divide="ignore", invalid="ignore"):
            share = np.log(every) - np.log(self.mass[self.leaf])
            # of a rare word the share of its group; its own count over the group's is joined later
            share[len(words):] -= np.where(rare > 0, np.log(rare), 0)
        self.share = np.where(every > 0, share, 0.0)
        order = np.argsort(words)
        self.sorted, self.order = words[order], order.astype(np.int32)
        self.n_named = len(words)
        self.has_rare = bool(rare.sum())
        self.tokens = float(every.sum())

    def ids(self, words: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        if not self.n_named:
            return (lengths + self.n_named).astype(np.int32)
        at = np.minimum(np.searchsorted(self.sorted, words), self.n_named - 1)
        return np.where(self.sorted[at] == words, self.order[at], self.n_named + lengths).astype(np.int32)


class WindowNetwork:
    """Leaves at ``window`` places on either side -> tanh layer -> three levels of eight branches."""

    def __init__(self, mass: np.ndarray, window: int = 2, hidden: int = 24, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.window = window
        self.tables = rng.normal(0, 0.1, (2 * window, LEAVES + 1, hidden)).astype(np.float32)
        # nodes: the root, those of level two, those of level three
        nodes = 1 + BRANCHES + BRANCHES**2
        self.out = rng.normal(0, 0.1, (nodes, hidden, BRANCHES)).astype(np.float32)
        m = mass.reshape(BRANCHES, BRANCHES, BRANCHES) + 0.01
        levels = [m.sum(axis=(1, 2))[None], m.sum(axis=2), m.reshape(-1, BRANCHES)]
        self.bias = np.log(np.concatenate([x / x.sum(axis=1, keepdims=True) for x in levels])).astype(np.float32)
        self.moments = [np.zeros_like(p) for p in self.parts()]

    def parts(self) -> list[np.ndarray]:
        return [self.tables, self.out, self.bias]

    @staticmethod
    def paths(leaf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Node and branch of each leaf at the three levels."""
        top, mid = leaf // BRANCHES**2, leaf // BRANCHES
        return np.stack([np.zeros_like(leaf), 1 + top, 1 + BRANCHES + mid]), np.stack([top, mid % BRANCHES, leaf % BRANCHES])

    def contexts(self, leaf: np.ndarray, owner: np.ndarray) -> np.ndarray:
        """Leaves around each token; EDGE beyond the ends of its text."""
        n, w = len(leaf), self.window
        out = np.full((2 * w, n), EDGE, np.int16)
        for k, d in enumerate([*range(-w, 0), *range(1, w + 1)]):
            a, b = (slice(-d, n), slice(0, n + d)) if d < 0 else (slice(0, n - d), slice(d, n))
            if abs(d) < n:
                out[k, a] = np.where(owner[a] == owner[b], leaf[b], EDGE)
        return out

    def hidden(self, ctx: np.ndarray) -> np.ndarray:
        h = self.tables[0][ctx[0]]
        for k in range(1, len(ctx)):
            h += self.tables[k][ctx[k]]
        return np.tanh(h, out=h)

    def branches(self, h: np.ndarray, leaf: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[list[tuple[int, int, int]]]]:
        """Scores (level, token, branch) for tokens sorted by leaf, the branches taken, and the runs of tokens of one node."""
        node, branch = self.paths(leaf)
        z = np.empty((3, len(leaf), BRANCHES), np.float32)
        runs = []
        for level in range(3):
            cuts = np.concatenate([[0], np.flatnonzero(np.diff(node[level])) + 1, [len(leaf)]])
            own = [(int(node[level][a]), int(a), int(b)) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
            for x, a, b in own:
                np.dot(h[a:b], self.out[x], out=z[level, a:b])
                z[level, a:b] += self.bias[x]
            runs.append(own)
        np.clip(z, -MOST, MOST, out=z)
        return z, branch, runs

    def fit(self, leaf: np.ndarray, owner: np.ndarray, batch: int = 4096, rate: float = 0.01, seed: int = 5) -> WindowNetwork:
        """Go on training, once through the tokens of some texts."""
        ctx, order = self.contexts(leaf, owner), np.random.default_rng(seed).permutation(len(leaf))
        for at in range(0, len(order), batch):
            pick = order[at : at + batch]
            pick = pick[np.argsort(leaf[pick], kind="stable")]
            n, around = len(pick), ctx[:, pick]
            h = self.hidden(around)
            z, branch, runs = self.branches(h, leaf[pick])
            np.exp(z, out=z)
            z /= (z @ ONES)[:, :, None]
            for level in range(3):
                z[level, np.arange(n), branch[level]] -= 1
            z /= n
            g_out, g_bias, g_tables, dh = np.zeros_like(self.out), np.zeros_like(self.bias), np.zeros_like(self.tables), np.zeros_like(h)
            for level, own in enumerate(runs):
                g_bias[[x for x, _, _ in own]] = np.add.reduceat(z[level], [a for _, a, _ in own], axis=0)
                for x, a, b in own:
                    np.dot(h[a:b].T, z[level, a:b], out=g_out[x])
                    dh[a:b] += z[level, a:b] @ self.out[x].T
            dh *= 1 - h * h
            for k, c in enumerate(around):
                by = np.argsort(c, kind="stable")
                first = np.flatnonzero(np.diff(c[by], prepend=-1))
                g_tables[k, c[by[first]]] = np.add.reduceat(dh[by], first)
            for value, m, g in zip(self.parts(), self.moments, (g_tables, g_out, g_bias), strict=True):
                m += 0.01 * (g * g - m)
                value -= rate * g / (np.sqrt(m) + 1e-4)
        return self

    def weights(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in (*self.parts(), *self.moments)])

    def with_weights(self, flat: np.ndarray) -> WindowNetwork:
        at, found = 0, []
        for x in self.parts() * 2:
            found.append(flat[at : at + x.size].reshape(x.shape).astype(np.float32))
            at += x.size
        self.tables, self.out, self.bias, *self.moments = found
        return self

    def log_probs(self, leaf: np.ndarray, owner: np.ndarray, block: int = 1 << 14) -> np.ndarray:
        """log P(leaf of each token | both sides)."""
        ctx = self.contexts(leaf, owner)
        out = np.empty(len(leaf))
        for at in range(0, len(leaf), block):
            own = leaf[at : at + block]
            by = np.argsort(own, kind="stable")
            h = self.hidden(ctx[:, at : at + block][:, by])
            z, branch, _ = self.branches(h, own[by])
            taken = np.take_along_axis(z, branch[:, :, None], axis=2)[:, :, 0]
            np.exp(z, out=z)
            out[at + by] = (taken - np.log(z @ ONES)).sum(axis=0, dtype=np.float64)
        return out


def learn_vocabulary(docs: DataFrame, text: str = "text", most_words: int = 20_000) -> tuple[Vocabulary, DataFrame]:
    """The tree from the counts of all words, and these counts.

    The ``most_words`` most frequent words are named; the others are counted one by one
    too, and share the leaves of their length groups.
    """
    counts = materialize(word_counts(docs, text), "words")
    top = counts.orderBy(F.desc("n"), "word").limit(most_words).collect()
    rare = np.zeros(LENGTHS)
    for r in counts.groupBy("b").agg(F.sum("n").alias("n")).collect():
        rare[r["b"]] = r["n"]
    np.subtract.at(rare, [r["b"] for r in top], [r["n"] for r in top])
    return Vocabulary(np.array([r["word"] for r in top], np.int64), np.array([r["n"] for r in top], np.float64), rare), counts


def train(docs: DataFrame, vocabulary: Vocabulary, text: str = "text", rounds: int = 4) -> WindowNetwork:
    """Fit on every token of every text.

    Texts are dealt to ``rounds`` by hash. In a round each partition goes on training
    from the same weights with its texts, and the weights are averaged by tokens.
    """
    net = WindowNetwork(vocabulary.mass)
    slim = docs.select(F.col(f"`{text}`").alias("text")).where("text is not null")
    kind = "n double, w binary"

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, w = 0.0, 0.0
        for batch in batches:
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                n, w = n + k, w + k * np.frombuffer(x, np.float32).astype(np.float64)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([(w / n).astype(np.float32).tobytes()], pa.binary())], ["n", "w"])

    for r in range(rounds if vocabulary.tokens else 0):
        def learn(batches: Iterator[pa.RecordBatch], start: np.ndarray = net.weights()) -> Iterator[pa.RecordBatch]:
            own, n = WindowNetwork(vocabulary.mass).with_weights(start), 0
            for batch in batches:
                for _, words, lengths, owner in chunk_words(batch, "text"):
                    if len(words):
                        own.fit(vocabulary.leaf[vocabulary.ids(words, lengths)], owner)
                        n += len(words)
            if n:
                yield pa.RecordBatch.from_arrays([pa.array([float(n)]), pa.array([own.weights().tobytes()], pa.binary())], ["n", "w"])

        part = slim.where(F.pmod(F.xxhash64("text"), F.lit(rounds)) == r)
        rows = part.mapInArrow(learn, kind).repartition(16).mapInArrow(total, kind).collect()
        if rows:
            mean = sum(x["n"] * np.frombuffer(x["w"], np.float32).astype(np.float64) for x in rows) / sum(x["n"] for x in rows)
            net = WindowNetwork(vocabulary.mass).with_weights(mean)
    return net


def score_documents(docs: DataFrame, vocabulary: Vocabulary, counts: DataFrame, net: WindowNetwork, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, mean_log_likelihood, log_likelihood, n_tokens) of every row of ``docs``.

    Every token of the whole text is predicted from both sides. ``counts`` must hold the
    words of ``docs``. A null or empty text has no tokens, a sum of 0 and a null mean; a
    null doc_id is scored like any other. Repeated rows get equal scores; other columns
    are not read. Words are told apart by a 64-bit hash.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, words, lengths, owner in chunk_words(batch, "text"):
                ids = vocabulary.ids(words, lengths)
                sizes = np.bincount(owner, minlength=part.num_rows)
                sums = np.zeros(part.num_rows)
                if len(ids):
                    sums = np.bincount(owner, net.log_probs(vocabulary.leaf[ids], owner) + vocabulary.share[ids], part.num_rows)
                far = ids >= vocabulary.n_named
                ends = np.concatenate([[0], np.cumsum(np.bincount(owner[far], minlength=part.num_rows))]).astype(np.int32)
                rare = pa.ListArray.from_arrays(pa.array(ends), pa.array(words[far]))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes), pa.array(sums), rare], ["doc_id", "n_tokens", "log_likelihood", "rare"])

    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    found = slim.mapInArrow(run, f"doc_id {slim.schema['doc_id'].dataType.simpleString()}, n_tokens long, log_likelihood double, rare array<long>")
    if vocabulary.has_rare:
        found = materialize(found.withColumn("row", F.monotonically_increasing_id()), "scores")
        tokens = found.select("row", F.explode("rare").alias("word"))
        counted = tokens.join(counts.select("word", F.log("n").alias("more")), "word").groupBy("row").agg(F.sum("more").alias("more"))
        found = found.drop("rare").join(counted, "row", "left").withColumn("log_likelihood", F.col("log_likelihood") + F.coalesce("more", F.lit(0.0)))
    mean = F.when(F.col("n_tokens") > 0, F.col("log_likelihood") / F.col("n_tokens"))
    return found.select("doc_id", mean.alias("mean_log_likelihood"), "log_likelihood", "n_tokens")


def op5_masked_lm(spark, sf_dir):
    """Masked pseudo-likelihood of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    vocabulary, counts = learn_vocabulary(docs)
    return score_documents(docs, vocabulary, counts, train(docs, vocabulary))
