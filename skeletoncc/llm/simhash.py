"""SimHash near-duplicates: word-shingle fingerprints joined with themselves in a binary trie."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from skeletoncc.llm.components import connected_components
from skeletoncc.llm.store import materialize

WIDTH = 64


def fingerprint(text: str | None, shingle: int = 3, seed: int = 42) -> int:
    """The fingerprint of one text, as an unsigned number."""
    words = text.encode().lower().split() if text else []
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        return xxh64_intdigest(joined, seed)
    end = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = [0, *end[:-shingle].tolist()]
    stops = (end[shingle - 1 :] - 1).tolist()
    h = np.array([xxh64_intdigest(joined[a:b], seed) for a, b in zip(starts, stops, strict=True)], "<u8")
    ones = np.zeros(WIDTH, np.int64)
    for at in range(0, len(h), 1 << 16):
        ones += np.unpackbits(h[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 3) -> DataFrame:
    """(doc_id, fp long): one row per row of ``docs``; fp holds the 64 bits, signed."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t, shingle) for t in batch.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    slim = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    return slim.mapInArrow(run, "doc_id long, fp long")


class TrieJoin:
    """Self-join of sorted 64-bit keys within groups: all pairs at most ``budget`` bits apart.

    A node of the trie is a range of the sorted keys. Pairs of nodes go down together,
    a level at a time; a pair whose prefixes already differ in too many bits is dropped,
    and so is a pair of single keys that are known to be connected.
    """

    def __init__(self, keys: np.ndarray, group: np.ndarray, budget: int, chunk: int = 1 << 18):
        self.keys, self.budget, self.chunk = keys, budget, chunk
        self.label = np.arange(len(keys))
        edges = np.flatnonzero(np.diff(group)) + 1
        self.roots = np.stack([np.concatenate([[0], edges]), np.concatenate([edges, [len(keys)]])], axis=1) if len(keys) else np.zeros((0, 2), np.int64)

    def _unite(self, a: np.ndarray, b: np.ndarray) -> None:
        label = self.label
        while len(a):
            la, lb = label[a], label[b]
            apart = la != lb
            if not apart.any():
                return
            a, b, la, lb = a[apart], b[apart], la[apart], lb[apart]
            np.minimum.at(label, np.maximum(la, lb), np.minimum(la, lb))
            while True:
                up = label[label]
                if (up == label).all():
                    break
                label[:] = up

    def _near(self, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Whether the single keys at u and v are linked."""
        return np.bitwise_count(self.keys[u] ^ self.keys[v]) <= self.budget

    def _apart(self, ok: np.ndarray, a_lo: np.ndarray, a_hi: np.ndarray, b_lo: np.ndarray, b_hi: np.ndarray) -> np.ndarray:
        """``ok`` without pairs of nodes that are known to be connected."""
        alone = ok & (a_hi - a_lo == 1) & (b_hi - b_lo == 1)
        if alone.any():
            ok = ok & ~(alone & (self.label[np.minimum(a_lo, len(self.keys) - 1)] == self.label[np.minimum(b_lo, len(self.keys) - 1)]))
        return ok

    def _split(self, lo: np.ndarray, hi: np.ndarray, depth: np.ndarray) -> np.ndarray:
        """First position of each node whose key has the bit at ``depth`` set."""
        bit = np.uint64(WIDTH - 1) - depth.astype(np.uint64)
        first = self.keys[lo]
        target = ((first >> bit) | np.uint64(1)) << bit
        a, b = lo.copy(), hi.copy()
        while True:
            open_ = a < b
            if not open_.any():
                return a
            mid = (a + b) // 2
            less = self.keys[np.minimum(mid, len(self.keys) - 1)] < target
            a = np.where(open_ & less, mid + 1, a)
            b = np.where(open_ & ~less, mid, b)

    def run(self) -> np.ndarray:
        """For each key, the position of the first key connected with it."""
        big = self.roots[self.roots[:, 1] - self.roots[:, 0] > 1]
        stack = [np.column_stack([big, big, np.zeros((len(big), 2), np.int64)])] if len(big) else []
        while stack:
            x = stack.pop()
            if len(x) > self.chunk:
                stack += [x[self.chunk :], x[: self.chunk]]
                continue
            ulo, uhi, vlo, vhi, depth, diff = x.T
            single = (uhi - ulo == 1) & (vhi - vlo == 1)
            if single.any():
                u, v = ulo[single], vlo[single]
                near = (u != v) & self._near(u, v)
                self._unite(u[near], v[near])
                x = x[~single]
                ulo, uhi, vlo, vhi, depth, diff = x.T
            if not len(x):
                continue
            su, sv = self._split(ulo, uhi, depth), self._split(vlo, vhi, depth)
            same = ulo == vlo
            one = np.ones(len(x), bool)
            down = []
            for a_lo, a_hi, b_lo, b_hi, cost, use in (
                (ulo, su, vlo, sv, 0, one), (su, uhi, sv, vhi, 0, one), (ulo, su, sv, vhi, 1, one), (su, uhi, vlo, sv, 1, ~same),
            ):
                ok = use & (a_lo < a_hi) & (b_lo < b_hi) & (diff + cost <= self.budget)
                ok &= ~((a_lo == b_lo) & (a_hi - a_lo == 1) & (b_hi - b_lo == 1))
                ok = self._apart(ok, a_lo, a_hi, b_lo, b_hi)
                down.append(np.column_stack([a_lo, a_hi, b_lo, b_hi, depth + 1, diff + cost])[ok])
            nxt = np.concatenate(down)
            if len(nxt):
                stack.append(nxt)
        return self.label


def _local_forest(budget: int):
    """Arrow stream, sorted by (block, part) -> edges (a, b) of a spanning forest of each group."""
    def solve(block: np.ndarray, part: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        keys = fp.view(np.uint64)
        order = np.lexsort((keys, part, block))
        keys = keys[order]
        group = np.cumsum(np.concatenate([[0], (np.diff(block[order]) != 0) | (np.diff(part[order]) != 0)]))
        first = TrieJoin(keys, group, budget).run()
        moved = np.flatnonzero(first != np.arange(len(first)))
        return pa.RecordBatch.from_arrays([pa.array(keys[moved].view(np.int64)), pa.array(keys[first[moved]].view(np.int64))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for batch in batches:
            held.append(np.stack([batch.column(i).to_numpy() for i in range(3)]))
            last = held[-1][:2, -1]
            if sum(h.shape[1] for h in held) < 200_000 or (held[0][:2, 0] == last).all():
                continue
            rows = np.concatenate(held, axis=1)
            keep = (rows[0] == last[0]) & (rows[1] == last[1])
            yield solve(*rows[:, ~keep])
            held = [rows[:, keep]]
        if held:
            yield solve(*np.concatenate(held, axis=1))

    return run


def hamming_links(fps: DataFrame, fp: str = "fp", budget: int = 3, hot_block: int = 1_000_000) -> DataFrame:
    """Edges (a, b) whose components are those of all pairs at most ``budget`` bits apart.

    ``fps`` holds distinct fingerprints. Of budget + 1 blocks of bits a linked pair
    agrees in one at least, so each fingerprint goes to the trie of each of its blocks.
    A trie emits a spanning forest, never all pairs. A block with over ``hot_block``
    fingerprints is split below its root: by its next eight bits, into one task for
    each pair of sub-tries that differ in ``budget`` bits or fewer.
    """
    n = budget + 1
    cuts = [round(WIDTH * i / n) for i in range(n + 1)]
    blocks = fps.select(F.col(fp).alias("fp")).select(
        F.explode(F.array(*[F.struct(
            (F.lit(i << 40) + F.shiftrightunsigned("fp", cuts[i]).bitwiseAND((1 << (cuts[i + 1] - cuts[i])) - 1)).alias("block"),
            F.shiftrightunsigned("fp", (cuts[i] + (WIDTH - 8 if i else cuts[1])) % WIDTH).bitwiseAND(255).alias("next"),
        ) for i in range(n)])).alias("x"), "fp").select("x.block", "x.next", "fp")
    hot = blocks.groupBy("block").agg(F.count("*").alias("n")).where(F.col("n") > hot_block).select("block", F.lit(True).alias("hot"))
    masks = [sum(1 << b for b in bits) for k in range(budget + 1) for bits in combinations(range(8), k)]
    other = F.transform(F.array(*map(F.lit, masks)), lambda m: F.col("next").bitwiseXOR(m.cast("long")))
    parts = F.transform(other, lambda o: F.least("next", o) * 256 + F.greatest("next", o))
    dealt = blocks.join(hot, "block", "left").select(
        "block", F.explode(F.when(F.col("hot"), parts).otherwise(F.array(F.lit(-1).cast("long")))).alias("part"), "fp")
    return dealt.repartition("block", "part").sortWithinPartitions("block", "part").mapInArrow(_local_forest(budget), "a long, b long")


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 3, budget: int = 3) -> DataFrame:
    """(doc_id, fp, component_id) of every row of ``docs``.

    component_id is the smallest doc_id that can be reached over links between
    fingerprints at most ``budget`` bits apart. Null and empty texts, and texts without
    a word, have fingerprint zero and are linked like any other; repeated rows keep
    their places; a null doc_id never is a component_id unless its component holds
    nothing else. Other columns of ``docs`` are not read.
    """
    marks = materialize(fingerprints(docs, doc_id, text, shingle), "fingerprints")
    classes = materialize(marks.groupBy("fp").agg(F.min("doc_id").alias("first")), "classes")
    roots = connected_components(hamming_links(classes, "fp", budget))
    rooted = classes.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    smallest = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    named = rooted.join(smallest, "root").select("fp", "component_id")
    return marks.join(named, "fp").select("doc_id", "fp", "component_id")


def op1_simhash(spark, sf_dir):
    """Fingerprint and component of every document."""
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
