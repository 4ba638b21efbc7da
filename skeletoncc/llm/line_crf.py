"""Document quality by a linear-chain conditional random field over lines."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.textscan import RunHasher, text_chunks, word_bounds

HASH = RunHasher(0x11E5)


def _class_table() -> np.ndarray:
    """Byte -> class: 0 other, 1 upper, 2 lower or above ASCII, 3 digit, 4 blank, 5 symbol, 6 exclamation, 7 bar, 8 stop or comma."""
    t = np.zeros(256, np.uint8)
    t[0x80:] = 2
    for k, chars in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz", b"0123456789", b" \t\r\x0b\x0c", b"#*$%&<>@~^=+_{}[]\\/", b"!?", b"|", b".,;:"), 1):
        t[list(chars)] = k
    return t


CLASSES = _class_table()
N_CLASSES = 9
STEPS = (0.02, 0.08, 0.25, 0.5)


def line_features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features, byte length and text index of every line (a text without a break is one line)."""
    breaks = np.flatnonzero(data == 10)
    starts = np.sort(np.concatenate([offsets[:-1], breaks + 1]), kind="stable")
    text = np.concatenate([np.arange(len(offsets) - 1), np.searchsorted(offsets, breaks, "right") - 1])
    text = np.sort(text, kind="stable")
    ends = np.empty(len(starts), np.int64)
    last = np.flatnonzero(np.concatenate([text[1:] != text[:-1], [True]]))
    ends[:-1] = starts[1:] - 1
    ends[last] = offsets[text[last] + 1]
    length = ends - starts
    counts = np.zeros((len(starts), N_CLASSES))
    kinds = CLASSES[data]
    for k in range(1, N_CLASSES):
        total = np.concatenate([[0], np.cumsum(kinds == k, dtype=np.int64)])
        counts[:, k] = total[ends] - total[starts]
    w_start, w_end, _ = word_bounds(data, offsets)
    line = np.searchsorted(starts, w_start, "right") - 1
    n_words = np.bincount(line, minlength=len(starts)).astype(float)
    hashes = HASH.words(data, w_start, w_end)
    order = np.lexsort((hashes, line))
    new = np.ones(len(order), bool)
    new[1:] = (hashes[order][1:] != hashes[order][:-1]) | (line[order][1:] != line[order][:-1])
    distinct = np.bincount(line[order][new], minlength=len(starts))
    running = np.concatenate([np.zeros(1, np.uint64), np.cumsum(hashes)])
    edge = np.searchsorted(w_start, np.concatenate([starts, offsets[-1:]]))
    sums = running[edge[1:]] - running[edge[:-1]]
    order = np.lexsort((np.arange(len(starts)), sums, text))
    again = np.zeros(len(starts), bool)
    again[order[1:]] = (sums[order][1:] == sums[order][:-1]) & (text[order][1:] == text[order][:-1]) & (n_words[order][1:] > 0)
    size = np.maximum(length, 1)[:, None]
    ratios = counts[:, 1:] / size
    words = np.maximum(n_words, 1)
    repeated = 1 - distinct / words
    ratios = np.column_stack([ratios, np.where(n_words > 0, repeated, 0)])
    bins = np.concatenate([ratios > s for s in STEPS], axis=1)
    mean_word = length / words
    shape = np.column_stack([
        n_words == 0, n_words < 4, n_words < 12, n_words > 100, n_words > 400, mean_word < 4, mean_word > 9, mean_word > 15, again, repeated > 0.7, np.log1p(n_words) / 6,
    ])
    own = np.column_stack([ratios, bins, shape]).astype(np.float64)
    before, after = np.zeros_like(own), np.zeros_like(own)
    inner = text[1:] == text[:-1]
    before[1:][inner] = own[:-1][inner]
    after[:-1][inner] = own[1:][inner]
    return np.column_stack([own, before, after, np.ones(len(own))]), length, text


class Chains:
    """Many chains of lines, stepped through together."""

    def __init__(self, text: np.ndarray, n_texts: int):
        self.size = np.bincount(text, minlength=n_texts)
        self.first = np.concatenate([[0], np.cumsum(self.size)[:-1]])
        self.order = np.argsort(-self.size, kind="stable")
        most = int(self.size.max(initial=0))
        self.active = [int(np.searchsorted(-self.size[self.order], -t, "left")) for t in range(most)]

    def marginals(self, unary: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """P(good) of each line, and expected transition counts summed over chains."""
        first, order = self.first, self.order
        alpha, beta = np.zeros_like(unary), np.zeros_like(unary)
        for t, n in enumerate(self.active):
            at = first[order[:n]] + t
            alpha[at] = unary[at] if t == 0 else unary[at] + np.logaddexp(alpha[at - 1][:, :1] + trans[0], alpha[at - 1][:, 1:] + trans[1])
        pairs = np.zeros((2, 2))
        total = np.zeros(len(self.size))
        ends = first + np.maximum(self.size, 1) - 1
        has = self.size > 0
        total[has] = np.logaddexp(alpha[ends[has], 0], alpha[ends[has], 1])
        for t in range(len(self.active) - 2, -1, -1):
            own = order[: self.active[t + 1]]
            at = first[own] + t
            nxt = unary[at + 1] + beta[at + 1]
            beta[at] = np.logaddexp(trans[:, 0] + nxt[:, :1], trans[:, 1] + nxt[:, 1:])
            joint = alpha[at][:, :, None] + trans[None] + nxt[:, None, :] - total[own][:, None, None]
            pairs += np.exp(joint).sum(axis=0)
        score = alpha + beta
        return 1 / (1 + np.exp(np.clip(score[:, 0] - score[:, 1], -500, 500))), pairs


class LineCrf:
    """Two states, bad and good; unary weights for good over bad, and a transition table."""

    def __init__(self, n_features: int):
        self.w = np.zeros(n_features)
        self.trans = np.zeros((2, 2))

    def fit(self, x: np.ndarray, text: np.ndarray, label: np.ndarray, rounds: int = 300, rate: float = 0.05, decay: float = 2e-4) -> LineCrf:
        """Maximise the conditional likelihood of lines that carry their document's label."""
        n_texts = len(label)
        chains = Chains(text, n_texts)
        y = label[text].astype(float)
        weight = 1.0 / max(1, len(y))
        seen = np.zeros((2, 2))
        inner = text[1:] == text[:-1]
        for value in (0, 1):
            seen[value, value] = (inner & (y[1:] == value)).sum()
        state = [np.zeros_like(self.w), np.zeros_like(self.w), np.zeros((2, 2)), np.zeros((2, 2))]
        for i in range(1, rounds + 1):
            good, pairs = chains.marginals(self.unary(x), self.trans)
            for k, (grad, value) in enumerate(((x.T @ (y - good) * weight - decay * self.w, self.w), ((seen - pairs) * weight - decay * self.trans, self.trans))):
                m, v = state[2 * k], state[2 * k + 1]
                m += 0.1 * (grad - m)
                v += 0.01 * (grad**2 - v)
                value += rate * (m / (1 - 0.9**i)) / (np.sqrt(v / (1 - 0.99**i)) + 1e-8)
        return self

    def unary(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.zeros(len(x)), x @ self.w])

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Length-weighted mean probability of good lines of each text."""
        n = len(offsets) - 1
        x, length, text = line_features(data, offsets)
        good, _ = Chains(text, n).marginals(self.unary(x), self.trans)
        weight = length + 1.0
        return np.clip(np.bincount(text, good * weight, n) / np.bincount(text, weight, n), 0, 1)


def train(docs: DataFrame, labels: DataFrame, doc_id: str, text: str, label: str, most_docs: int = 4000, most_lines: int = 400_000, longest: int = 2000) -> LineCrf:
    """Fit on a bounded sample of labelled rows.

    ``labels`` has (doc_id, label) rows that may be learned from; ids are taken in the
    order of a hash, at most ``most_docs`` of them and as many as have ``most_lines`` lines
    in all; texts of over ``longest`` lines are not learned from. Only the features of the
    chosen documents' lines come to the driver. Without labelled rows every score is 0.5.
    """
    chosen = labels.where(f"{doc_id} is not null and {label} in (0, 1)").groupBy(doc_id).agg(F.max(label).alias("_label")).orderBy(F.xxhash64(doc_id), doc_id).limit(most_docs)
    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    n_lines = F.length("text") - F.length(F.translate("text", "\n", "")) + 1
    sized = slim.join(F.broadcast(chosen.select(F.col(doc_id).alias("doc_id"), "_label")), "doc_id").groupBy("doc_id", "_label").agg(F.sum(F.coalesce(n_lines, F.lit(1))).alias("n"), F.max(F.coalesce(n_lines, F.lit(1))).alias("most"))
    near = sorted(sized.select(F.xxhash64("doc_id").alias("h"), "doc_id", "_label", "n", "most").where(F.col("most") <= longest).collect())
    within = [r for r, upto in zip(near, np.cumsum([r["n"] for r in near]), strict=True) if upto <= most_lines]
    table = docs.sparkSession.createDataFrame([(r["doc_id"], r["_label"]) for r in within], "doc_id long, _label int")
    rows = slim.join(F.broadcast(table), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, offsets in text_chunks(batch, "text"):
                x, _, owner = line_features(data, offsets)
                at = np.searchsorted(owner, np.arange(part.num_rows + 1))
                blobs = [x[a:b].astype(np.float32).tobytes() for a, b in zip(at, at[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("_label").cast(pa.int32()), pa.array(blobs, pa.binary()), pa.array(np.diff(at).astype(np.int32))], ["doc_id", "y", "x", "n"])

    got = rows.select("doc_id", "text", "_label").mapInArrow(run, "doc_id long, y int, x binary, n int").toPandas().sort_values(["doc_id", "n"], kind="stable")
    n_features = line_features(np.zeros(0, np.uint8), np.zeros(2, np.int64))[0].shape[1]
    model = LineCrf(n_features)
    if len(got):
        x = np.frombuffer(b"".join(got.x), np.float32).reshape(-1, n_features).astype(np.float64)
        model.fit(x, np.repeat(np.arange(len(got)), got.n.to_numpy()), got.y.to_numpy())
    return model


def classify(docs: DataFrame, model: LineCrf, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, score) of every row of ``docs``; score is near 1 for good documents.

    Whole texts are read line by line, of any length. A null or empty text is one empty
    line and gets that line's probability. Repeated rows get equal scores. Only the two
    named columns are read.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, offsets in text_chunks(batch, "text", 1 << 21):
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(model.score(data, offsets))], ["doc_id", "score"])

    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    return slim.mapInArrow(run, f"doc_id {slim.schema['doc_id'].dataType.simpleString()}, score double")


def held_out(doc_id: str = "doc_id"):
    """Rows that are never learned from."""
    return F.crc32(F.col(doc_id).cast("string")) % 5 == 0


def op9_line_crf(spark, sf_dir):
    """Quality of every document, learned from the labelled rows outside the held-out fold."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = train(docs, labels.where(~held_out()), "doc_id", "text", "quality")
    return classify(docs, model).select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
