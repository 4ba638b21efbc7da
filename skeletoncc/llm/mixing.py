"""Mixing sources to target weights by pivotal rounding, in DataFrame functions only.

Every document of a source asks for target / size-of-source copies. The whole part is
given; the fractional parts are rounded by pivotal pairing: two documents trade words
until one of them is at zero or one, in a random direction whose odds keep each
document's expectation. Trading words, not probabilities, leaves a source's taken words
unchanged. Documents trade within small chunks; the one left over in each chunk goes up
a reduction tree, level by level, until one is left in a source, which goes to its nearer
end. Large documents trade first, so the one left is small as a rule.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skeletoncc.llm.quality_rules import word_array
from skeletoncc.llm.store import materialize

#: weights by rank of the source, repeated
WEIGHTS = (5, 2, 1)
UNIT = "struct<doc_id:bigint,copy:bigint,size:bigint,base:bigint,p:double,u:double>"


def source_targets(sizes: DataFrame, share: float = 1.5, most: float = 2.0, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """(source, source_size, target) for (source, size) rows.

    Sources in code point order, null last, have the weights in turn. They share
    ``share`` of all sizes by weight; a target stops at ``most`` times its source's size
    and the excess goes to the others by weight until none is above. Saturated sources
    are those with the smallest size per weight, so one sorted pass finds the level.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weight = F.element_at(F.array(*map(F.lit, weights)), F.pmod(rank - 1, F.lit(len(weights))) + 1)
    named = per.withColumn("w", weight.cast("double"))
    order = Window.orderBy(F.col("source_size") / F.col("w"), "w", F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    level = (F.lit(share) * F.sum("source_size").over(whole) - F.lit(most) * F.coalesce(F.sum("source_size").over(before), F.lit(0))) / (
        F.sum("w").over(whole) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    # the level rises while sources saturate; the first that doesn't sets it for all after
    marked = named.withColumn("level", level).withColumn("full", F.col("level") * F.col("w") > F.col("source_size") * F.lit(most))
    final = F.min(F.when(~F.col("full"), F.struct(F.col("source_size") / F.col("w"), F.col("w"), F.coalesce("source", F.lit("")), F.col("source").isNull(), F.col("level")))).over(whole)
    return marked.withColumn("at", final["level"]).select(
        "source", "source_size", F.when(F.col("full"), F.col("source_size") * F.lit(most)).otherwise(F.coalesce("at", F.lit(0.0)) * F.col("w")).alias("target"))


def _trade(units: Column) -> Column:
    """Fold a chunk: done units with p at 0 or 1, and the one still between."""
    def step(state: Column, x: Column) -> Column:
        held = state["held"]
        words = lambda a, b: F.least(a, b)
        up = words((1 - held["p"]) * held["size"], x["p"] * x["size"])  # words that held can gain from x
        down = words(held["p"] * held["size"], (1 - x["p"]) * x["size"])
        gains = x["u"] * (up + down) < down
        moved = F.when(gains, up).otherwise(-down)
        # the unit that reaches its end is set there exactly; the other keeps the rest
        h_full = F.when(gains, (1 - held["p"]) * held["size"] <= x["p"] * x["size"]).otherwise(held["p"] * held["size"] <= (1 - x["p"]) * x["size"])
        set_p = lambda unit, p: F.struct(*[unit[n].alias(n) for n in ("doc_id", "copy", "size", "base")], p.alias("p"), unit["u"].alias("u"))
        h_end, x_end = F.when(gains, 1.0).otherwise(0.0), F.when(gains, 0.0).otherwise(1.0)
        bounded = lambda p: F.greatest(F.lit(0.0), F.least(F.lit(1.0), p))
        done = F.when(h_full, set_p(held, h_end)).otherwise(set_p(x, x_end))
        rest = F.when(h_full, set_p(x, bounded(x["p"] - moved / x["size"]))).otherwise(set_p(held, bounded(held["p"] + moved / held["size"])))
        return F.struct(F.concat(state["done"], F.array(done)).alias("done"), rest.alias("held"))

    first = F.struct(F.array().cast(f"array<{UNIT}>").alias("done"), F.element_at(units, 1).cast(UNIT).alias("held"))
    return F.aggregate(F.slice(units, F.lit(2), F.greatest(F.size(units) - 1, F.lit(1))), first, step)


def mix_sources(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source", share: float = 1.5, most: float = 2.0, weights: tuple[int, ...] = WEIGHTS, seed: int = 7, chunk: int = 128) -> DataFrame:
    """(doc_id, source, size, copy, source_size, target, copies, taken) for every row of ``docs``.

    size is the number of words (null text: none), taken = copies * size. Copies are
    whole numbers from 0 to ``most``; a source's taken words differ from its target by
    half a document at most. Documents without words take no part in the rounding and get
    the whole part of their share. Rows that repeat a doc_id and size count as many
    documents, told apart by the number ``copy``. Chance comes from hashes of ids and the seed, so reruns agree whatever
    the partitioning. Other columns are not read.
    """
    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col(f"`{source}`").alias("source"), F.size(word_array(F.col(f"`{text}`"))).cast("long").alias("size"))
    counted = materialize(slim.groupBy("doc_id", "source", "size").agg(F.count("*").alias("n")), "sizes")
    targets = materialize(source_targets(counted.select("source", (F.col("size") * F.col("n")).alias("size")), share, most, weights), "targets")
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    same = counted["source"].eqNullSafe(targets["source"])
    asked = counted.join(targets.withColumn("ratio", ratio), same).select("doc_id", counted["source"], "size", "n", "source_size", "target", F.floor("ratio").alias("base"), (F.col("ratio") - F.floor("ratio")).alias("p"))
    each = asked.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))))
    fields = ["doc_id", "copy", "size", "base", "p"]
    free = (F.col("size") > 0) & (F.col("p") > 0) & (F.col("p") < 1)
    unit = F.struct(*fields, F.lit(0.5).alias("u")).cast(UNIT)
    fixed = each.where(~free).select("source", F.struct(*fields, F.lit(0.0).alias("u")).cast(UNIT).alias("x")).withColumn("x", F.col("x").withField("p", F.lit(0.0)))
    level = each.where(free).select("source", unit.alias("x"))
    biggest = each.where(free).groupBy("source").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    depth = 1
    while chunk ** depth < biggest:
        depth += 1
    settled = [fixed]
    for i in range(depth):
        # the top level is one chunk per source
        groups = max(1, -(-biggest // chunk)) if i < depth - 1 else 1
        draw = lambda salt: F.xxhash64(F.lit(seed), F.lit(i), F.lit(salt), "x.doc_id", "x.copy", "x.size")  # noqa: B023, E731
        uniform = F.shiftrightunsigned(draw("trade"), 11) / float(1 << 53)
        dealt = level.select("source", F.pmod(draw("chunk"), F.lit(groups)).alias("g"), F.col("x").withField("u", uniform).alias("x"))
        ordered = F.array_sort(F.collect_list(F.struct((-F.col("x.size")).alias("s"), F.col("x.u").alias("o"), "x")))
        folded = dealt.groupBy("source", "g").agg(F.transform(ordered, lambda y: y["x"]).alias("xs")).select("source", _trade(F.col("xs")).alias("s"))
        folded = materialize(folded.select("source", "s.done", "s.held"), f"level{i}")
        settled.append(folded.select("source", F.explode("done").alias("x")))
        level = folded.select("source", F.col("held").alias("x"))
        biggest = groups
    last = level.withColumn("x", F.col("x").withField("p", F.when(F.col("x.p") >= 0.5, 1.0).otherwise(0.0)))
    settled.append(last)
    all_units = reduce(DataFrame.unionByName, settled)
    copies = (F.col("x.base") + F.col("x.p").cast("long")).alias("copies")
    found = all_units.select("source", F.col("x.doc_id").alias("doc_id"), F.col("x.size").alias("size"), F.col("x.copy").alias("copy"), copies)
    return found.join(targets, found["source"].eqNullSafe(targets["source"])).select(
        "doc_id", found["source"], "size", "copy", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def op8_mixing(spark, sf_dir):
    """All documents mixed to 150 % of their words with weights 5, 2, 1."""
    return mix_sources(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "size", "source_size", "target", "taken")
