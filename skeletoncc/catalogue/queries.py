"""All registered queries."""

from __future__ import annotations

from pyspark.sql import DataFrame

from skeletoncc.catalogue import clustering, matrices, streams, surroundings  # noqa: F401
from skeletoncc.catalogue.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "flagship"]


def flagship(spark, sf_dir: str) -> DataFrame:
    """(id, cluster, class): rows of the planted matrix, their skeleton cluster and planted block."""
    from skeletoncc import sources as S
    from skeletoncc.methods.skeleton import SkeletonCoClusterer

    m = matrices.keys_of(spark, sf_dir)
    mat = S.planted_tables(spark, sf_dir, m, 0.05).stored()
    model = SkeletonCoClusterer(5, 5, "kmeans", max_iter=5).fit(mat)
    return model.row_labels.join(S.planted_truth(mat.axis("row"), m), "id")
