"""Corpus pipeline: quality rules, line dedup, near-dedup, mixing, encoding.

Each stage takes (spark, docs, sf_dir); all but the last return the columns of
``documents``. No stage but the first knows which table the rows came from.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from skeletoncc.llm.bpe import encode_documents
from skeletoncc.llm.line_dedup import drop_repeated_lines
from skeletoncc.llm.mixing import mix_sources
from skeletoncc.llm.near_copies import one_of_each
from skeletoncc.llm.quality_rules import score_quality, word_array
from skeletoncc.llm.store import materialize


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised rules keep.

    Null and empty texts and texts of under 50 words are rejected, also under a null doc_id. Equal rows get equal verdicts. An empty table stays empty.
    """
    rows = docs.select("doc_id", "text", F.struct("*").alias("_row"))
    return score_quality(rows, keep=("_row",)).where("kept").select("_row.*")


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that repeat earlier ones; n_chars follows the text.

    Every row stays, with an empty text if all its lines go. Null texts stay null, and rows with a null doc_id whole. Rows of one doc_id don't cut each other's equal lines at equal places.
    """
    cut = drop_repeated_lines(docs)
    return cut.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (5-word shingles, similarity 0.8): the one with the smallest doc_id.

    Texts without words are one group. Equal rows count as copies; of several texts under one doc_id each is judged by itself. A null doc_id gives way to any other.
    """
    return one_of_each(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each document as the mix takes: from none to two, whole documents.

    A null source is a source of its own. Null and empty texts have no words and get the whole part of their source's share. Equal rows count as many documents; a null doc_id is mixed like any other.
    """
    keys = lambda size: [F.xxhash64("doc_id", "source", size, F.isnull("doc_id")).alias("_k1"), F.xxhash64(size, F.isnull("source"), "source", "doc_id").alias("_k2")]
    copies = mix_sources(docs).select(*keys(F.col("size")), "copy", "copies").groupBy("_k1", "_k2").agg(F.transform(F.array_sort(F.collect_list(F.struct("copy", "copies"))), lambda x: x["copies"]).alias("_copies"))
    size = F.size(word_array(F.col("text"))).cast("long")
    place = F.row_number().over(Window.partitionBy("_k1", "_k2").orderBy(F.xxhash64("text"))).alias("_i")
    numbered = docs.select("*", *keys(size)).select("*", place)
    taken = numbered.join(copies, ["_k1", "_k2"]).withColumn("_n", F.get("_copies", F.col("_i") - 1))
    return taken.where("_n > 0").withColumn("_c", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_n")))).select(*docs.columns)


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every copy, with a digest of the text that they decode to.

    A null text counts as empty and has no tokens; copies and equal rows are encoded alike.
    """
    from skeletoncc import _tokenizer_assets

    coded = encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return coded.select("doc_id", "lang", "source", "n_tokens", "ids_text", F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


STAGES = [("quality_rules", quality_rules), ("line_dedup", line_dedup), ("near_dedup", near_dedup), ("mixing", mixing), ("bpe", bpe)]
#: fingerprints, chance draws and token ids are beyond SQL; tests/llm holds brute-force versions
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply every stage to ``documents``; each result is written before the next stage reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
