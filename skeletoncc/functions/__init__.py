"""Column functions over arrays of doubles, and repeatable uniform draws."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def vec_dot(a: Column, b: Column) -> Column:
    """Inner product."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def vec_norm2(a: Column) -> Column:
    """Squared length."""
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x * x)


def vec_axpy(scale: Column, a: Column, b: Column) -> Column:
    """scale * a + b."""
    return F.zip_with(a, b, lambda x, y: scale * x + y)


def vec_abs_argmax(a: Column) -> Column:
    """Place (from 0) of the entry of largest magnitude; the first one of several."""
    mags = F.transform(a, lambda x: F.abs(x))
    return F.array_position(mags, F.array_max(mags)).cast("int") - 1


def vec_std(a: Column, ddof: int = 0) -> Column:
    """Standard deviation of the entries that are not null; null if there are none."""
    kept = F.filter(a, lambda x: x.isNotNull())
    n = F.size(kept)
    pair = F.aggregate(
        kept, F.struct(F.lit(0.0).alias("s"), F.lit(0.0).alias("q")),
        lambda s, x: F.struct((s["s"] + x).alias("s"), (s["q"] + x * x).alias("q")))
    var = (pair["q"] - pair["s"] * pair["s"] / n) / F.nullif(n - F.lit(ddof), F.lit(0))
    return F.when(n > 0, F.sqrt(F.greatest(var, F.lit(0.0))))


def uniform(item: Column, seed: int) -> Column:
    """A number in (0, 1) from an id and a seed, equal in any engine that has MD5."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), item.cast("string")))
    return (F.conv(F.substring(digest, 1, 8), 16, 10).cast("double") + 0.5) / 4294967296.0


def uniform_sql(item: str, seed: int) -> str:
    """``uniform`` in DuckDB's SQL."""
    return f"((('0x' || substr(md5('{seed}:' || ({item})::VARCHAR), 1, 8))::BIGINT)::DOUBLE + 0.5) / 4294967296.0"
