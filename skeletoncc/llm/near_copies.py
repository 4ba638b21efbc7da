"""Near copies: links between texts by the exact Jaccard similarity of their word shingles.

Candidates come from SimHash fingerprints, joined with themselves in binary tries. A
fingerprint has 32 words of 64 bits, for at similarity 0.8 sets differ in 0.1515 of their
bits: more than a budget for one word could both allow and tell from chance. Each of its
128 blocks of 16 bits is a place where a pair may agree; those that agree there meet in a trie
over the next word, under a budget of bits, and the word after that is held to a budget too.
A pair at 0.8 agrees in no block with a chance of about 7 in 100,000 (about 1 in 100 where a set has
four shingles and the other one more, whose bits differ more often).

Tries give connected groups of fingerprints. In each group all sets are first compared with
its smallest one. Sets that are still apart then meet in tiles of bounded size, where all pairs
are compared in place and only links leave.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from skeletoncc.llm.components import connected_components
from skeletoncc.llm.simhash import TrieJoin
from skeletoncc.llm.store import materialize
from skeletoncc.llm.textscan import RunHasher, mix, text_chunks, word_bounds

#: words of a fingerprint, and its blocks of 16 bits
WORDS, BLOCKS = 32, 128
#: bits in which a candidate pair may differ in the trie's word, and in it and the next one: 9.7 and 19.4 are expected at 0.8
NEAR, NEAR_BOTH = 18, 31
#: bits of the whole fingerprint, of 2048, in which a linked pair may differ: 310 are expected at 0.8, 384 for sets of four and five
MOST_APART = 460
#: texts and bytes of shingle hashes in a tile
TILE_ROWS, TILE_BYTES = 128, 1 << 24
HASHER = RunHasher(17)
SALTS = np.random.default_rng(29).integers(1, 1 << 63, WORDS, dtype=np.uint64)
#: the eight bits of a byte in bytes of their own
SPREAD = np.array([sum(((b >> i) & 1) << (8 * i) for i in range(8)) for b in range(256)], np.uint64)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, shingle: int) -> list[np.ndarray]:
    """Sorted 64-bit hashes of the different shingles of each text, letters A to Z in lower case.

    A text with fewer words has one shingle of all its words, a text without words none.
    """
    low = np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)
    start, end, owner = word_bounds(low, offsets)
    words = HASHER.words(low, start, end)
    at = np.searchsorted(owner, np.arange(len(offsets)))
    runs = HASHER.runs(words, shingle)
    return [np.unique(runs[a : b - shingle + 1]) if b - a >= shingle else HASHER.runs(words[a:b], max(1, b - a)) for a, b in zip(at[:-1], at[1:], strict=True)]


def _key(own: np.ndarray) -> int:
    return xxh64_intdigest(own.tobytes(), 7) if len(own) else 0


def _signed(x) -> pa.Array:
    return pa.array(np.array(x, np.uint64).view(np.int64))


def set_prints(sets: list[np.ndarray]) -> np.ndarray:
    """(n, WORDS) fingerprints of sets of hashes: a bit is 1 if set in over half of them; zero for an empty set.

    Bits are counted in bytes, eight at a time, over stretches of 255 hashes at most.
    """
    sizes = np.array([len(x) for x in sets], np.int64)
    out = np.zeros((len(sets), WORDS), np.uint64)
    some = np.flatnonzero(sizes)
    if not len(some):
        return out
    h, n = np.concatenate(sets), sizes[some]
    begin = np.cumsum(n) - n
    pieces = -(-n // 255)
    first = np.cumsum(pieces) - pieces
    within = np.arange(pieces.sum()) - np.repeat(first, pieces)
    starts = np.repeat(begin, pieces) + 255 * within
    lanes = np.empty((len(starts), 8), np.uint64)
    for w, salt in enumerate(SALTS):
        octets = mix(h ^ salt).view(np.uint8).reshape(-1, 8)
        for j in range(8):
            lanes[:, j] = np.add.reduceat(SPREAD[octets[:, j]], starts)
        ones = np.add.reduceat(lanes.view(np.uint8).reshape(len(starts), 64).astype(np.int64), first, axis=0)
        out[some, w] = np.packbits(2 * ones > n[:, None], axis=1, bitorder="little").view(np.uint64)[:, 0]
    return out


def _marks(shingle: int):
    """Arrow stream of (doc_id, text, text_hash) -> (doc_id, text_hash, set_id, size, print)."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, offsets in text_chunks(batch, "text", 1 << 18):
                sets = shingle_sets(data, offsets, shingle)
                prints = pa.array([x.tobytes() for x in set_prints(sets)], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column("text_hash"), _signed([_key(s) for s in sets]), pa.array([len(s) for s in sets], pa.int64()), prints], ["doc_id", "text_hash", "set_id", "size", "print"])

    return run


def print_words(column: pa.Array) -> np.ndarray:
    """(n, WORDS) fingerprints of a binary column."""
    return np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(len(column), WORDS)


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Arrow stream of (set_id, print) -> (block, set_id, x, y): a row for each block, with the two words after the block's own."""
    per = BLOCKS // WORDS
    for batch in batches:
        for at in range(0, batch.num_rows, 1024):
            part = batch.slice(at, 1024)
            words = print_words(part.column(1))
            pieces = words.view(np.uint16).reshape(len(words), BLOCKS).astype(np.int64) | np.arange(BLOCKS) << 16
            x, y = (np.repeat(np.roll(words, -i, axis=1), per, axis=1) for i in (1, 2))
            yield pa.RecordBatch.from_arrays([pa.array(pieces.ravel()), pa.array(np.repeat(part.column(0).to_numpy(), BLOCKS)), _signed(x.ravel()), _signed(y.ravel())], ["block", "set_id", "x", "y"])


class GroupTrie(TrieJoin):
    """A trie join that also holds a second word to a budget and drops pairs of nodes that are connected already.

    Keys are first compared with the middle one of their group, so that a large group of near
    copies is connected before its pairs of nodes are formed.
    """

    def __init__(self, keys: np.ndarray, more: np.ndarray, group: np.ndarray):
        super().__init__(keys, group, NEAR)
        self.more = more
        sizes = self.roots[:, 1] - self.roots[:, 0]
        u, v = np.arange(len(keys)), np.repeat(self.roots[:, 0] + sizes // 2, sizes)
        near = (u != v) & self._near(u, v)
        self._unite(u[near], v[near])

    def _unite(self, a: np.ndarray, b: np.ndarray) -> None:
        super()._unite(a, b)
        # for each key, where the stretch of keys with its label ends
        ends = np.append(np.flatnonzero(np.diff(self.label)) + 1, len(self.label))
        self.until = np.repeat(ends, np.diff(ends, prepend=0))

    def _near(self, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        apart = np.bitwise_count(self.keys[u] ^ self.keys[v])
        return (apart <= self.budget) & (apart + np.bitwise_count(self.more[u] ^ self.more[v]) <= NEAR_BOTH)

    def _apart(self, ok, a_lo, a_hi, b_lo, b_hi):
        last = len(self.keys) - 1
        a, b = np.minimum(a_lo, last), np.minimum(b_lo, last)
        return ok & ~((self.label[a] == self.label[b]) & (self.until[a] >= a_hi) & (self.until[b] >= b_hi))


def _group_forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Arrow stream, sorted by block, of (block, set_id, x, y) -> edges (a, b) of a spanning forest of each block."""
    def solve(block: np.ndarray, ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pa.RecordBatch:
        keys = x.view(np.uint64)
        order = np.lexsort((ids, keys, block))
        block, ids, keys, y = block[order], ids[order], keys[order], y.view(np.uint64)[order]
        new = np.ones(len(ids), bool)
        new[1:] = (np.diff(block) != 0) | (keys[1:] != keys[:-1])
        # sets with one key are linked to the first of them, which goes to the trie
        lead = np.flatnonzero(new)
        group = np.cumsum(np.diff(block[lead], prepend=block[:1]) != 0)
        first = lead[GroupTrie(keys[lead], y[lead], group).run()][np.cumsum(new) - 1]
        moved = np.flatnonzero(first != np.arange(len(ids)))
        return pa.RecordBatch.from_arrays([pa.array(ids[moved]), pa.array(ids[first[moved]])], ["a", "b"])

    held: list[np.ndarray] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(np.stack([batch.column(i).to_numpy() for i in range(4)]))
        last = held[-1][0, -1]
        if sum(h.shape[1] for h in held) < 200_000 or held[0][0, 0] == last:
            continue
        rows = np.concatenate(held, axis=1)
        keep = rows[0] == last
        yield solve(*rows[:, ~keep])
        held = [rows[:, keep]]
    if held:
        yield solve(*np.concatenate(held, axis=1))


def print_links(nodes: DataFrame) -> DataFrame:
    """(a, b): links between sets (set_id, print) whose components are those of all candidate pairs."""
    dealt = nodes.select("set_id", "print").mapInArrow(_blocks, "block long, set_id long, x long, y long")
    return dealt.repartition("block").sortWithinPartitions("block").mapInArrow(_group_forest, "a long, b long").distinct()


def _sets(shingle: int):
    """Arrow stream of (text) -> (set_id, hashes)."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, data, offsets in text_chunks(batch, "text", 1 << 20):
                sets = shingle_sets(data, offsets, shingle)
                yield pa.RecordBatch.from_arrays([_signed([_key(s) for s in sets]), pa.array([s.tobytes() for s in sets], pa.binary())], ["set_id", "hashes"])

    return run


def _similar(least: tuple[int, int]):
    """Arrow stream of (a, b, x, y) -> the pairs (a, b) whose sets reach the similarity."""
    up, down = least

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                short, long = sorted((len(x), len(y)))
                both = len(np.intersect1d(x, y, assume_unique=True)) if down * short >= up * long else 0
                keep.append(down * both >= up * (short + long - both))
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    return run


def text_sets(slim: DataFrame, nodes: DataFrame, need: DataFrame, shingle: int) -> DataFrame:
    """(set_id, hashes) of the wanted nodes, from their first texts."""
    texts = slim.join(nodes.join(need, "set_id", "left_semi").select(F.col("first")).distinct(), F.col("doc_id").eqNullSafe(F.col("first")), "left_semi")
    sets = texts.select("text").mapInArrow(_sets(shingle), "set_id long, hashes binary")
    return materialize(sets.join(need, "set_id", "left_semi").dropDuplicates(["set_id"]), "sets")


def tile_links(slim: DataFrame, nodes: DataFrame, members: DataFrame, shingle: int, least: tuple[int, int]) -> DataFrame:
    """(a, b): links between members (whole, set_id, root) of one group that aren't connected yet.

    A group is dealt to tiles of bounded rows and bytes, and each pair of its tiles is one
    task; enough links leave a task to connect what its pairs connect.
    """
    up, down = least

    def solve(table: pa.Table) -> pa.Table:
        ids, roots, tiles = (table.column(c).to_numpy() for c in ("set_id", "root", "tile"))
        sizes = table.column("size").to_numpy()
        prints = print_words(table.column("print"))
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in table.column("hashes")]
        crossing = table.column("ti")[0].as_py() != table.column("tj")[0].as_py()
        above = {int(x): int(x) for x in np.unique(roots)}

        def top(x: int) -> int:
            while above[x] != x:
                above[x] = x = above[above[x]]
            return x

        found = []
        for i in range(len(ids) - 1):
            j = np.arange(i + 1, len(ids))
            may = roots[j] != roots[i]
            if crossing:
                may &= tiles[j] != tiles[i]
            lo, hi = np.minimum(sizes[j], sizes[i]), np.maximum(sizes[j], sizes[i])
            j = j[may & (down * lo >= up * hi)]
            if not len(j):
                continue
            j = j[np.bitwise_count(prints[j] ^ prints[i]).sum(axis=1, dtype=np.int64) <= MOST_APART]
            for k in j.tolist():
                a, b = top(int(roots[i])), top(int(roots[k]))
                if a == b:
                    continue
                both = len(np.intersect1d(sets[i], sets[k], assume_unique=True))
                if down * both >= up * (len(sets[i]) + len(sets[k]) - both):
                    above[max(a, b)] = min(a, b)
                    found.append((int(ids[i]), int(ids[k])))
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    sized = members.join(nodes.select("set_id", "size", "print"), "set_id")
    tiles = sized.groupBy("whole").agg(F.greatest(F.ceil(F.count("*") / TILE_ROWS), F.ceil(F.sum("size") * 8 / TILE_BYTES)).cast("int").alias("n_tiles"))
    dealt = sized.join(tiles, "whole").withColumn("tile", F.pmod(F.xxhash64("set_id"), F.col("n_tiles")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n_tiles") - 1)))
    placed = dealt.withColumn("ti", F.least("tile", "other")).withColumn("tj", F.greatest("tile", "other")).drop("other", "n_tiles")
    sets = text_sets(slim, nodes, members.select("set_id").distinct(), shingle)
    return placed.join(sets, "set_id").groupBy("whole", "ti", "tj").applyInArrow(solve, "a long, b long")


def one_of_each(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` without near copies: of each component the text with the smallest doc_id, once.

    A null doc_id counts as the largest; of several texts under one doc_id that with the
    smallest hash stays. All columns are kept.
    """
    marks = near_copies(docs, doc_id, text, **options)
    first = marks.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")).alias("x"))
    stay = first.select(F.col("x.doc_id").alias("_stay"), F.col("x.text_hash").alias("_stay_hash"))
    own = docs.withColumn("_hash", F.xxhash64(F.coalesce(F.col(f"`{text}`"), F.lit(""))))
    kept = own.join(stay, F.col(f"`{doc_id}`").eqNullSafe(F.col("_stay")) & (F.col("_hash") == F.col("_stay_hash")), "left_semi")
    return kept.dropDuplicates([doc_id, "_hash"]).drop("_hash")


def near_copies(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 5, least: tuple[int, int] = (4, 5)) -> DataFrame:
    """(doc_id, component_id, root, text_hash) of every row of ``docs``; root names the component.

    Two texts are linked if their sets of ``shingle``-word runs have a Jaccard similarity
    of ``least`` (a fraction) or more; component_id is the smallest doc_id over links.
    Texts with equal sets, also empty ones, are one node. Null texts count as empty; a null
    doc_id is a component_id only where nothing else is in the component; repeated rows
    keep their places. Other columns of ``docs`` are not read.
    """
    slim = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    hashed = slim.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"))
    marks = materialize(hashed.mapInArrow(_marks(shingle), "doc_id long, text_hash long, set_id long, size long, print binary"), "marks")
    nodes = materialize(marks.groupBy("set_id").agg(F.min("doc_id").alias("first"), F.first("size").alias("size"), F.first("print").alias("print")), "nodes")
    groups = materialize(connected_components(print_links(nodes.where("size > 0"))), "groups")

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        sets = text_sets(slim, nodes, pairs.select(F.col("a").alias("set_id")).union(pairs.select("b")).distinct(), shingle)
        both = pairs.join(sets.select(F.col("set_id").alias("a"), F.col("hashes").alias("x")), "a").join(sets.select(F.col("set_id").alias("b"), F.col("hashes").alias("y")), "b")
        return materialize(both.select("a", "b", "x", "y").mapInArrow(_similar(least), "a long, b long"), name)

    links = verified(groups.select(F.col("root").alias("a"), F.col("node").alias("b")), "links")
    # a verified link leads to the smallest set of its group
    members = groups.select(F.col("root").alias("whole"), F.col("node").alias("set_id")).join(links.select(F.col("b").alias("set_id"), F.col("a").alias("root")), "set_id", "left")
    split = members.where("root is null").select("whole").distinct()
    heads = split.select("whole", F.col("whole").alias("set_id"), F.col("whole").alias("root"))
    open_ = materialize(members.join(split, "whole").select("whole", "set_id", F.coalesce("root", "set_id").alias("root")).union(heads), "open")
    roots = links.select(F.col("b").alias("node"), F.col("a").alias("root"))
    if not open_.isEmpty():
        roots = connected_components(links.union(materialize(tile_links(slim, nodes, open_, shingle, least), "links")))
    named = nodes.join(roots, F.col("set_id") == F.col("node"), "left").select("set_id", "first", F.coalesce("root", "set_id").alias("root"))
    smallest = named.groupBy("root").agg(F.min("first").alias("component_id"))
    return marks.select("doc_id", "text_hash", "set_id").join(named.join(smallest, "root").select("set_id", "root", "component_id"), "set_id").select("doc_id", "component_id", "root", "text_hash")
