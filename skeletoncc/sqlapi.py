"""SQL access: views of a model, UDFs, a UDTF and cogrouped comparison."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skeletoncc.methods.alternating import CoClusterModel
from skeletoncc.methods.labels import label_vector


def register_model(spark: SparkSession, model: CoClusterModel, prefix: str, mat=None) -> list[str]:
    """Temporary views <prefix>_row_labels, _col_labels, _history and, with a matrix, _blocks."""
    views = {"row_labels": model.row_labels, "col_labels": model.col_labels, "history": model.history_frame(spark)}
    if mat is not None:
        views["blocks"] = model.blocks(mat)
    for name, df in views.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
    return [f"{prefix}_{n}" for n in views]


def label_from_weights(w, sample_labels, k: int):
    """Cluster of a weight array, as a plain column expression."""
    s = label_vector(w, np.asarray(sample_labels), k)
    return F.coalesce((F.array_position(s, F.array_max(s)) - 1).cast("int"), F.lit(0))


def weights_udf(table: np.ndarray):
    """Arrow-batched UDF: an array column times a small matrix."""
    @F.pandas_udf("array<double>")
    def run(u: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(u.to_numpy()) @ table))
    return run


def partial_gram(df: DataFrame, column: str, width: int) -> DataFrame:
    """(place, part) sums of outer products per partition, then over all."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((width, width))
        for b in batches:
            x = b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(-1, width)
            total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(width * width)), pa.array(total.ravel())], ["place", "part"])
    return df.select(column).mapInArrow(run, "place bigint, part double").groupBy("place").agg(F.sum("part").alias("part"))


def purity_udaf():
    """Grouped-aggregate UDF: share of the most frequent class of a group."""
    @F.pandas_udf("double")
    def run(c: pd.Series) -> float:
        return float(c.value_counts().iloc[0] / len(c)) if len(c) else 0.0
    return run


@F.udtf(returnType="row_id bigint, col_id bigint, value double")
class PlantedCells:
    """planted_cells(m, k): noise-free cells of an m x m matrix with k equal blocks of consecutive ids."""

    def eval(self, m: int, k: int):
        for i in range(m):
            for j in range(m):
                if i * k // m == j * k // m:
                    yield i, j, 1.0


def compare_labelings(a: DataFrame, b: DataFrame) -> DataFrame:
    """(cluster, n_a, n_b, n_both) of equal cluster ids, by cogrouped pandas frames."""
    def run(key, x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"cluster": [key[0]], "n_a": [len(x)], "n_b": [len(y)], "n_both": [len(set(x["id"]) & set(y["id"]))]})
    return a.groupBy("cluster").cogroup(b.groupBy("cluster")).applyInPandas(run, "cluster int, n_a bigint, n_b bigint, n_both bigint")
