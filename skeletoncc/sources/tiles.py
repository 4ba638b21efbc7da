"""Norms of planted matrices, counted tile by tile without making a cell, and their cells listed by the same tiles.

A place's flip number is a polynomial of ``row * a + col * b`` modulo a prime, plus row
and column. In terms of v = column + row * a / b (modulo the prime) it is a table of v plus a
number that only depends on the row, so each row reads one stretch of the table and
compares it with one interval. Every place of the grid is still judged.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.bits import WIDTH, Bits, binary_array

#: items of the counted side and of the other side in a tile; the latter must stay below the prime
OWN, OTHER = 4096, 65536


@lru_cache(maxsize=4)
def stretch_table(b: int, salt: int, shift: int, prime: int) -> np.ndarray:
    """The flip numbers by v, twice in a row so that stretches needn't wrap."""
    v = np.arange(prime, dtype=np.int64)
    x = (v * b + salt) % prime
    x = (x * x + shift) % prime
    return np.tile(((x * x + v) % prime).astype(np.uint32), 2)


def tile_counts(own: np.ndarray, own_block: np.ndarray, other: np.ndarray, other_block: np.ndarray, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> np.ndarray:
    """For each own item, the other items (repeats count) where being in its block differs from being flipped.

    ``a`` and ``b`` multiply own and other ids in the flip number; a place is flipped if its number is less than ``below``.
    """
    table = stretch_table(b, salt, shift, prime)
    first, width = int(other.min()), int(other.max() - other.min()) + 1
    times = np.bincount(other - first, minlength=width)
    levels = [None if (times >= n).all() else times >= n for n in range(1, int(times.max()) + 1)]
    blocks = np.full(width, -1, np.int64)
    blocks[other - first] = other_block
    same = {g: blocks == g for g in np.unique(own_block).tolist()}
    out, gap, flips = np.zeros(len(own), np.int64), np.empty(width, np.uint32), np.empty(width, bool)
    turns = own * (a * pow(b, -1, prime) % prime) % prime
    for i, (item, g, turn) in enumerate(zip(own.tolist(), own_block.tolist(), turns.tolist(), strict=True)):
        at = (first + turn) % prime
        low = (turn - item) % prime
        # one comparison of unsigned gaps: with the interval, or with what it leaves free if it wraps
        wraps = low + below > prime
        np.subtract(table[at : at + width], np.uint32(low + below - prime if wraps else low), out=gap)
        np.less(gap, np.uint32(prime - below if wraps else below), out=flips)
        differs = np.equal(flips, same[g], out=flips) if wraps else np.not_equal(flips, same[g], out=flips)
        out[i] = sum(np.count_nonzero(differs if level is None else differs & level) for level in levels)
    return out


def tiled_counts(own: DataFrame, other: DataFrame, m: int, k: int, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> DataFrame:
    """(id, n_cells) of the items of ``own`` that have cells; both tables are (id, block) with ids below m and k blocks."""
    tiles = lambda df, size, t, x: df.groupBy(F.floor(F.col("id") / size).alias(t)).agg(F.collect_list(F.col("id") * k + F.col("block")).alias(x))
    n = -(-m // OWN) * -(-m // OTHER)
    pairs = tiles(own, OWN, "ti", "own").crossJoin(F.broadcast(tiles(other, OTHER, "tj", "other")))
    pairs = pairs.repartition(n, "ti", "tj") if n > 1 else pairs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                x, y = (batch.column(j)[i].values.to_numpy() for j in (0, 1))
                found = tile_counts(x // k, x % k, y // k, y % k, a, b, salt, shift, prime, below)
                yield pa.RecordBatch.from_arrays([pa.array(x // k), pa.array(found)], ["id", "n_cells"])

    found = pairs.select("own", "other").mapInArrow(run, "id bigint, n_cells bigint")
    return found.groupBy("id").agg(F.sum("n_cells").alias("n_cells")).where("n_cells > 0")


def tile_cells(own: np.ndarray, own_block: np.ndarray, other: np.ndarray, other_block: np.ndarray, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> Iterator[np.ndarray]:
    """For each own item, the other ids (repeats stay) where being in its block differs from being flipped."""
    table = stretch_table(b, salt, shift, prime)
    first, width = int(other.min()), int(other.max() - other.min()) + 1
    plain = len(other) == width and bool((np.diff(other) == 1).all())
    same = {g: other_block == g for g in np.unique(own_block).tolist()}
    turns = own * (a * pow(b, -1, prime) % prime) % prime
    for item, g, turn in zip(own.tolist(), own_block.tolist(), turns.tolist(), strict=True):
        at, low = (first + turn) % prime, (turn - item) % prime
        wraps = low + below > prime
        gap = table[at : at + width] - np.uint32(low + below - prime if wraps else low)
        flips = gap < np.uint32(prime - below if wraps else below)
        flips = flips if plain else flips[other - first]
        found = np.flatnonzero(flips == same[g] if wraps else flips != same[g])
        yield found + first if plain else other[found]


def tiled_cells(own: DataFrame, other: DataFrame, m: int, k: int, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> DataFrame:
    """(id, others array) with the cells of each item of ``own`` in a tile; tables as for ``tiled_counts``."""
    size = max(1, min(OWN, m // 64))
    tiles = lambda df, size, t, x: df.groupBy(F.floor(F.col("id") / size).alias(t)).agg(F.array_sort(F.collect_list(F.col("id") * k + F.col("block"))).alias(x))
    n = -(-m // size) * -(-m // OTHER)
    pairs = tiles(own, size, "ti", "own").crossJoin(F.broadcast(tiles(other, OTHER, "tj", "other")))
    pairs = pairs.repartition(n, "ti", "tj") if n > 1 else pairs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                x, y = (batch.column(j)[i].values.to_numpy() for j in (0, 1))
                ids, held, n_held = [], [], 0
                for item, found in zip((x // k).tolist(), tile_cells(x // k, x % k, y // k, y % k, a, b, salt, shift, prime, below), strict=True):
                    ids.append(item)
                    held.append(found.astype(np.int32) if m <= 1 << 31 else found)
                    n_held += len(found)
                    if n_held > 1 << 20:
                        yield _listed(ids, held)
                        ids, held, n_held = [], [], 0
                if ids:
                    yield _listed(ids, held)

    return pairs.select("own", "other").mapInArrow(run, f"id bigint, others array<{'int' if m <= 1 << 31 else 'bigint'}>")


def tile_bits(own: np.ndarray, own_block: np.ndarray, other: np.ndarray, other_block: np.ndarray, first: int, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> tuple[np.ndarray, np.ndarray]:
    """For each own item, the cells among the other items as bits from place ``first`` on; a row for every time that an item can repeat."""
    table = stretch_table(b, salt, shift, prime)
    width = int(other.max()) - first + 1
    flags = np.zeros(-(-width // 64) * 64, bool)
    pack = lambda: np.packbits(flags, bitorder="little").view(np.uint64)

    def packed(found: np.ndarray) -> np.ndarray:
        flags[:width] = found
        return pack()

    times, blocks = np.bincount(other - first, minlength=width), np.full(width, -1, np.int64)
    levels = [packed(times >= n) for n in range(1, int(times.max()) + 1)]
    blocks[other - first] = other_block
    same = {g: packed(blocks == g) for g in np.unique(own_block).tolist()}
    out, gap = np.empty((len(own), len(levels), len(flags) // 64), np.uint64), np.empty(width, np.uint32)
    turns = own * (a * pow(b, -1, prime) % prime) % prime
    for i, (item, g, turn) in enumerate(zip(own.tolist(), own_block.tolist(), turns.tolist(), strict=True)):
        at, low = (first + turn) % prime, (turn - item) % prime
        wraps = low + below > prime
        np.subtract(table[at : at + width], np.uint32(low + below - prime if wraps else low), out=gap)
        np.less(gap, np.uint32(prime - below if wraps else below), out=flags[:width])
        differs = pack() ^ same[g]
        for level, mask in enumerate(levels):
            np.bitwise_and(~differs if wraps else differs, mask, out=out[i, level])
    return np.repeat(own, len(levels)), out.reshape(-1, out.shape[2])


def tiled_bits(own: DataFrame, other: DataFrame, m: int, k: int, a: int, b: int, salt: int, shift: int, prime: int, below: int) -> Bits:
    """(id, tile, bits) of the items of ``own``, as in ``skeletoncc.bits``; tables as for ``tiled_counts``. A task makes all bits of its items."""
    size = max(256, min(OWN, m // 64))
    tiles = lambda df, size, t, x: df.groupBy(F.floor(F.col("id") / size).alias(t)).agg(F.collect_list(F.col("id") * k + F.col("block")).alias(x))
    owns = tiles(own, size, "ti", "own")
    owns = owns.repartition(-(-m // size), "ti") if m > size else owns
    width = WIDTH
    pairs = owns.crossJoin(F.broadcast(tiles(other, width, "tj", "other")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                x, y = (batch.column(j)[i].values.to_numpy() for j in (0, 1))
                tile = batch.column(2)[i].as_py()
                for at in range(0, len(x), 256):
                    part = x[at : at + 256]
                    ids, words = tile_bits(part // k, part % k, y // k, y % k, tile * width, a, b, salt, shift, prime, below)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.full(len(ids), tile)), binary_array(words)], ["id", "tile", "bits"])

    return Bits(pairs.select("own", "other", "tj"), run)


def _listed(ids: list, held: list) -> pa.RecordBatch:
    offsets = np.cumsum([0, *map(len, held)]).astype(np.int32)
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(held)))], ["id", "others"])
