"""The data matrix as a table of cells."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skeletoncc.bits import Bits, bit_items, bit_total, packed
from skeletoncc.plans import materialize

AXES = {"row": "row_id", "col": "col_id"}


@dataclass(frozen=True)
class CellMatrix:
    """cells(row_id bigint, col_id bigint, value double), zeros absent, one cell a place.

    ``rows`` and ``cols`` (id bigint) list the items of each axis, so that items without
    a cell exist; by default they are the ids found in the cells. ``norms`` (axis, id,
    n_cells, norm) keeps the squared norms of both axes beside the matrix. ``bits`` has, for
    each axis, the cells of a 0/1 matrix packed by the items of this axis.
    """

    cells: DataFrame
    rows: DataFrame | None = None
    cols: DataFrame | None = None
    norms: DataFrame | None = None
    bits: dict[str, Bits] | None = None

    def _with(self, cells: DataFrame) -> CellMatrix:
        """Other cells on the same axes; what was kept for the old ones is dropped."""
        return CellMatrix(cells, self.rows, self.cols)

    @staticmethod
    def of(df: DataFrame, row: str = "row_id", col: str = "col_id", value: str = "value", rows: DataFrame | None = None, cols: DataFrame | None = None) -> CellMatrix:
        """Clean cells from any table: null keys or values and zeros go, repeated places are summed."""
        cells = df.select(F.col(row).cast("bigint").alias("row_id"), F.col(col).cast("bigint").alias("col_id"), F.col(value).cast("double").alias("value"))
        cells = cells.where("row_id is not null and col_id is not null and value is not null").groupBy("row_id", "col_id").agg(F.sum("value").alias("value"))
        return CellMatrix(cells.where("value <> 0"), rows, cols)

    def axis(self, axis: str) -> DataFrame:
        """(id) of every item of an axis."""
        known = self.rows if axis == "row" else self.cols
        if known is None and self.norms is not None:
            return self.norms.where(F.col("axis") == axis).select("id")
        return known if known is not None else self.cells.select(F.col(AXES[axis]).alias("id")).distinct()

    def size(self, axis: str) -> int:
        return self.axis(axis).count()

    def transpose(self) -> CellMatrix:
        """Rows and columns change places; nothing is moved."""
        norms = None if self.norms is None else self.norms.withColumn("axis", F.when(F.col("axis") == "row", "col").otherwise("row"))
        return CellMatrix(self.cells.select(F.col("col_id").alias("row_id"), F.col("row_id").alias("col_id"), "value"), self.cols, self.rows, norms, self.bits and {"row": self.bits["col"], "col": self.bits["row"]})

    def near(self, axis: str, ids) -> DataFrame:
        """Cells of some items of an axis; the ids are a sample, so the list that reaches the scan is bounded."""
        return self.cells.where(F.col(AXES[axis]).isin(sorted(set(map(int, ids))))).select("row_id", "col_id", "value")

    def stored(self, norms: bool = False) -> CellMatrix:
        """Written once to the shared folder, for methods that scan it repeatedly; ``norms`` keeps those of both axes too."""
        keep = lambda df: None if df is None else materialize(df, "axis")
        out = CellMatrix(materialize(self.cells, "cells"), keep(self.rows), keep(self.cols))
        return out.with_norms() if norms else out

    def kept(self) -> CellMatrix:
        """Axes and norms written once; cells stay a plan, for matrices whose cells cost less to make where they are read."""
        keep = lambda df: None if df is None else materialize(df, "axis")
        out = CellMatrix(self.cells, keep(self.rows), keep(self.cols), None if self.norms is None else materialize(self.norms, "norms"), self.bits)
        return out.with_norms()

    def packed(self) -> CellMatrix:
        """The same 0/1 matrix with its cells also packed by both axes."""
        if self.cells.where("value <> 1").limit(1).count():
            raise ValueError("only cells of value 1 can be packed")
        places = lambda axis, other: self.cells.select(F.col(AXES[axis]).alias("id"), F.col(AXES[other]).alias("place"))
        return CellMatrix(self.cells, self.rows, self.cols, self.norms, {"row": packed(places("row", "col")), "col": packed(places("col", "row"))})

    def found(self) -> CellMatrix:
        """The same cells over the items that have one; packed cells are read once for both axes."""
        if self.bits is None:
            return CellMatrix(self.cells, norms=self.norms).kept()
        items = materialize(bit_items(self.bits["row"]), "axis")
        return CellMatrix(self.cells, items.where("own").select("id"), items.where("not own").select("id"), bits=self.bits)

    def with_norms(self) -> CellMatrix:
        """The same matrix with its norms kept; they are computed once."""
        if self.norms is not None:
            return self
        v = F.col("value")
        both = self.cells.groupingSets([["row_id"], ["col_id"]], "row_id", "col_id").agg(F.grouping("row_id").alias("g"), F.count("*").alias("n_cells"), F.sum(v * v).alias("norm"))
        found = both.select(F.when(F.col("g") == 0, "row").otherwise("col").alias("axis"), F.coalesce("row_id", "col_id").alias("id"), "n_cells", "norm")
        return CellMatrix(self.cells, self.rows, self.cols, materialize(found, "norms"), self.bits)

    def map_value(self, value: Column) -> CellMatrix:
        return self._with(self.cells.withColumn("value", value).where("value <> 0"))

    def restrict(self, rows: list[int] | DataFrame | None = None, cols: list[int] | DataFrame | None = None) -> CellMatrix:
        """Cells of some rows and columns: short lists are pushed to the scan, tables are semi-joined."""
        cells, out = self.cells, {"row": self.rows, "col": self.cols}
        for axis, ids in (("row", rows), ("col", cols)):
            if ids is None:
                continue
            if isinstance(ids, DataFrame):
                cells = cells.join(ids.select(F.col("id").alias(AXES[axis])), AXES[axis], "left_semi")
                out[axis] = ids.select("id")
            else:
                cells = cells.where(F.col(AXES[axis]).isin(list(map(int, ids))))
                out[axis] = self.axis(axis).where(F.col("id").isin(list(map(int, ids))))
        return CellMatrix(cells, out["row"], out["col"])

    def head_axes(self, m: int | None = None, n: int | None = None) -> CellMatrix:
        """Items with ids below m and n."""
        cells, rows, cols = self.cells, self.rows, self.cols
        if m is not None:
            cells, rows = cells.where(F.col("row_id") < m), self.axis("row").where(F.col("id") < m)
        if n is not None:
            cells, cols = cells.where(F.col("col_id") < n), self.axis("col").where(F.col("id") < n)
        return CellMatrix(cells, rows, cols)

    def block(self, row_labels: DataFrame, col_labels: DataFrame, g: int, h: int) -> DataFrame:
        """Cells of row cluster g and column cluster h."""
        r = row_labels.where(F.col("cluster") == g).select(F.col("id").alias("row_id"))
        c = col_labels.where(F.col("cluster") == h).select(F.col("id").alias("col_id"))
        return self.cells.join(r, "row_id", "left_semi").join(c, "col_id", "left_semi")

    def validate(self, nonneg: bool = False) -> dict[str, int]:
        """Counts of bad cells; raises on NaN, infinity and, if asked, negative values. A bit can't be any of these."""
        if self.bits is not None:
            return {"cells": bit_total(self.bits["row"]), "nan": 0, "infinite": 0, "negative": 0}
        v = F.col("value")
        row = self.cells.agg(
            F.count("*").alias("cells"), F.count_if(F.isnan(v)).alias("nan"), F.count_if(F.abs(v) == float("inf")).alias("infinite"), F.count_if(v < 0).alias("negative")).first().asDict()
        if row["nan"] or row["infinite"] or nonneg and row["negative"]:
            raise ValueError(f"cells that can't be used: {row}")
        return row

    def trim(self, min_row_cells: int = 1, min_col_cells: int = 1) -> CellMatrix:
        """Without rows and columns of few cells (each judged on the matrix given)."""
        thick = lambda axis, least: self.cells.groupBy(F.col(AXES[axis]).alias("id")).agg(F.count("*").alias("k")).where(F.col("k") >= least).select("id")
        return self.restrict(thick("row", min_row_cells), thick("col", min_col_cells))

    def binarize(self, threshold: float = 0.0) -> CellMatrix:
        return self.map_value(F.when(F.col("value") > threshold, 1.0).otherwise(0.0))

    def joint(self) -> CellMatrix:
        """Cells as shares of the total."""
        total = self.cells.agg(F.sum("value").alias("total"))
        return self._with(self.cells.crossJoin(F.broadcast(total)).select("row_id", "col_id", (F.col("value") / F.col("total")).alias("value")))

    def normalize(self, axis: str = "row", how: str = "l1") -> CellMatrix:
        """Every row (or column) scaled to length one."""
        key = AXES[axis]
        length = F.sum(F.abs("value")) if how == "l1" else F.sqrt(F.sum(F.col("value") * F.col("value")))
        lengths = self.cells.groupBy(key).agg(length.alias("length"))
        return self._with(self.cells.join(lengths, key).select("row_id", "col_id", (F.col("value") / F.col("length")).alias("value")))

    def transform(self, how: str) -> CellMatrix:
        """log1p; tfidf over rows; scale to a largest magnitude of one; shift_nonnegative per column."""
        if how == "log1p":
            return self.map_value(F.log1p("value"))
        if how == "tfidf":
            m = self.size("row")
            df = self.cells.groupBy("col_id").agg(F.count("*").alias("df"))
            weighed = self.cells.join(df, "col_id").select("row_id", "col_id", (F.col("value") * F.log(F.lit(float(m)) / F.col("df"))).alias("value"))
            return self._with(weighed.where("value <> 0"))
        if how == "scale":
            top = self.cells.agg(F.max(F.abs("value")).alias("top"))
            return self._with(self.cells.crossJoin(F.broadcast(top)).select("row_id", "col_id", (F.col("value") / F.col("top")).alias("value")))
        if how == "shift_nonnegative":
            low = self.cells.groupBy("col_id").agg(F.min("value").alias("low"))
            shifted = self.cells.join(low, "col_id").select("row_id", "col_id", (F.col("value") - F.least("low", F.lit(0.0))).alias("value"))
            return self._with(shifted.where("value <> 0"))
        raise ValueError(how)

    def sample(self, fraction: float, axis: str | None = None, seed: int = 0) -> CellMatrix:
        """A random share of the rows, the columns or (axis None) the cells."""
        if axis is None:
            return self._with(self.cells.sample(fraction=fraction, seed=seed))
        ids = self.axis(axis).sample(fraction=fraction, seed=seed)
        return self.restrict(**{f"{axis}s": ids})

    def to_rows(self, dense: int | None = None) -> DataFrame:
        """(row_id, idx, val) sorted by column, or (row_id, v array) of ``dense`` columns."""
        pairs = self.cells.groupBy("row_id").agg(F.array_sort(F.collect_list(F.struct("col_id", "value"))).alias("x"))
        if dense is None:
            return pairs.select("row_id", F.col("x.col_id").alias("idx"), F.col("x.value").alias("val"))
        lookup = F.map_from_entries("x")
        return pairs.withColumn("lookup", lookup).select("row_id", F.transform(F.sequence(F.lit(0), F.lit(dense - 1)), lambda j: F.coalesce(F.col("lookup")[j.cast("bigint")], F.lit(0.0))).alias("v"))

    @staticmethod
    def from_rows(df: DataFrame) -> CellMatrix:
        """Back from ``to_rows``, sparse or dense."""
        if "v" in df.columns:
            return CellMatrix(df.select("row_id", F.posexplode("v").alias("col_id", "value")).select("row_id", F.col("col_id").cast("bigint").alias("col_id"), "value").where("value <> 0"))
        pairs = df.select("row_id", F.explode(F.arrays_zip("idx", "val")).alias("x"))
        return CellMatrix(pairs.select("row_id", F.col("x.idx").alias("col_id"), F.col("x.val").alias("value")))

    def summary(self) -> DataFrame:
        """One row: m, n, nnz, density, total, frob_sq."""
        agg = self.cells.agg(F.count("*").alias("nnz"), F.coalesce(F.sum("value"), F.lit(0.0)).alias("total"), F.coalesce(F.sum(F.col("value") * F.col("value")), F.lit(0.0)).alias("frob_sq"))
        m, n = self.axis("row").agg(F.count("*").alias("m")), self.axis("col").agg(F.count("*").alias("n"))
        return agg.crossJoin(m).crossJoin(n).select("m", "n", "nnz", (F.col("nnz") / (F.col("m") * F.col("n"))).alias("density"), "total", "frob_sq")
