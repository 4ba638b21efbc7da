"""Cells of a 0/1 matrix as rows of bits, and the sums that methods take from them.

A table of bits is (id, tile, bits): bit p of ``bits`` (lowest first, whole 64-bit words, all of a tile
alike long) is the place ``tile * WIDTH + p`` of the item. An item has a row for every tile; where
cells repeat it has more than one. Any 0/1 matrix can be packed, whatever it comes from.
Sums over groups of places are counts of the bits that an item has in common with the groups' masks.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.plans import materialize

#: places in a tile of bits
WIDTH = 65536
#: rows of bits that are compared at once, so that they stay in a core's cache
CHUNK = 16
BITS = "id bigint, tile bigint, bits binary"


@dataclass(frozen=True)
class Bits:
    """A table of bits that is made where it is read: ``make`` turns batches of ``source`` into batches of bits."""

    source: DataFrame
    make: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]

    def mapInArrow(self, run, schema: str) -> DataFrame:  # noqa: N802
        """``run`` on the bits, in the Python task that makes them, so that they are never moved."""
        make = self.make
        return self.source.mapInArrow(lambda batches: run(make(batches)), schema)

    def table(self) -> DataFrame:
        return self.source.mapInArrow(self.make, BITS)


def binary_array(words: np.ndarray) -> pa.Array:
    """A binary value for each row of 64-bit words."""
    data = np.ascontiguousarray(words)
    ends = np.arange(len(data) + 1, dtype=np.int32) * (data.shape[1] * 8)
    return pa.Array.from_buffers(pa.binary(), len(data), [None, pa.py_buffer(ends), pa.py_buffer(data)])


def runs(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, int, np.ndarray]]:
    """(ids, tile, words) of every stretch of rows of one tile."""
    ids, tiles, bits = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2)
    ends = np.frombuffer(bits.buffers()[1], np.int32)[bits.offset : bits.offset + len(bits) + 1]
    data = np.frombuffer(bits.buffers()[2], np.uint8)
    cuts = [0, *(np.flatnonzero(np.diff(tiles)) + 1).tolist(), len(tiles)]
    for a, b in zip(cuts, cuts[1:], strict=False):
        if a < b:
            yield ids[a:b], int(tiles[a]), data[ends[a] : ends[b]].reshape(b - a, -1).view(np.uint64)


def packed(places: DataFrame) -> Bits:
    """(id, tile, bits) from (id, place); repeated places get a further row of bits."""
    width = WIDTH
    levels = places.groupBy("id", "place").agg(F.count("*").alias("n")).select("id", "place", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))).alias("level"))
    listed = levels.groupBy("id", F.floor(F.col("place") / width).alias("tile"), "level").agg(F.collect_list(F.pmod("place", F.lit(width)).cast("int")).alias("x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                flags = np.zeros((batch.num_rows, width), bool)
                x = batch.column(2)
                flags[np.repeat(np.arange(len(x)), np.diff(x.offsets.to_numpy())), x.flatten().to_numpy()] = True
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), binary_array(np.packbits(flags, axis=1, bitorder="little").view(np.uint64))], ["id", "tile", "bits"])

    # few lists a batch: their flags are held at once
    return Bits(listed.select("id", "tile", "x"), _few(run, 64))


def _few(run, most: int):
    """``run`` on slices of batches."""
    return lambda batches: run(batch.slice(at, most) for batch in batches for at in range(0, batch.num_rows, most))


def masks_of(groups: DataFrame) -> dict[int, tuple[list[int], np.ndarray]]:
    """By tile: the groups and the words of their masks, from (id, g); these bits come to the driver."""
    found: dict[int, list] = {}
    for r in packed(groups.select(F.col("g").cast("bigint").alias("id"), F.col("id").alias("place"))).table().collect():
        found.setdefault(r["tile"], []).append((r["id"], np.frombuffer(r["bits"], np.uint64)))
    return {t: ([g for g, _ in x], np.array([w for _, w in x])) for t, x in found.items()}


def common(words: np.ndarray, masks: np.ndarray, owner: list[int], n: int) -> np.ndarray:
    """For each row of words, the number of bits shared with the masks, added up by their owner."""
    width = words.shape[1]
    out, both, count = np.zeros((len(words), n)), np.empty((CHUNK, width), np.uint64), np.empty((CHUNK, width), np.uint8)
    for at in range(0, len(words), CHUNK):
        part = words[at : at + CHUNK]
        b, c = both[: len(part)], count[: len(part)]
        for g, mask in zip(owner, masks, strict=True):
            np.bitwise_and(part, mask[:width], out=b)
            np.bitwise_count(b, out=c)
            out[at : at + CHUNK, g] += c.sum(axis=1, dtype=np.uint32)
    return out


def bit_sums(bits: Bits, groups: DataFrame, n: int) -> DataFrame:
    """(id, x array): each item's cells in the groups 0 to n - 1 of the other side's items; ``groups`` is (id, g)."""
    masks = masks_of(groups)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for ids, tile, words in runs(batch):
                if tile in masks:
                    owner, held = masks[tile]
                    x = common(words, held, owner, n)
                    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * n, pa.int32()), pa.array(x.ravel()))
                    yield pa.RecordBatch.from_arrays([pa.array(ids), lists], ["id", "x"])

    found = bits.mapInArrow(run, "id bigint, x array<double>")
    return found.groupBy("id").agg(F.array(*[F.sum(F.col("x")[j]) for j in range(n)]).alias("x"))


def bit_total(bits: Bits) -> int:
    """The number of cells."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = sum(int(np.bitwise_count(words[at : at + CHUNK]).sum(dtype=np.int64)) for batch in batches for _, _, words in runs(batch) for at in range(0, len(words), CHUNK))
        yield pa.RecordBatch.from_arrays([pa.array([total])], ["n"])

    return bits.mapInArrow(run, "n bigint").agg(F.sum("n")).first()[0] or 0


def bit_items(bits: Bits) -> DataFrame:
    """(own, id): the items that have a cell (own true), and the other side's items that have one, from one pass."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, np.ndarray] = {}
        for batch in batches:
            for ids, tile, words in runs(batch):
                held = ids[words.any(axis=1)]
                any_row = np.bitwise_or.reduce(words, axis=0)
                seen[tile] = seen[tile] | any_row if tile in seen else any_row
                yield pa.RecordBatch.from_arrays([pa.array(held), pa.nulls(len(held), pa.int64()), pa.nulls(len(held), pa.binary())], ["id", "tile", "bits"])
        for tile, words in seen.items():
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.array([tile]), binary_array(words[None])], ["id", "tile", "bits"])

    width = WIDTH

    def opened(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, np.ndarray] = {}
        for batch in batches:
            for _, tile, words in runs(batch):
                any_row = np.bitwise_or.reduce(words, axis=0)
                seen[tile] = seen[tile] | any_row if tile in seen else any_row
        for tile, words in seen.items():
            yield pa.RecordBatch.from_arrays([pa.array(tile * width + np.flatnonzero(np.unpackbits(words.view(np.uint8), bitorder="little")))], ["id"])

    found = materialize(bits.mapInArrow(run, BITS), "items")
    own = found.where("id is not null").select(F.lit(True).alias("own"), "id").distinct()
    masks = found.where("id is null").select(F.lit(0).cast("bigint").alias("id"), "tile", "bits").repartition("tile")
    return own.unionByName(masks.mapInArrow(opened, "id bigint").select(F.lit(False).alias("own"), "id"))
