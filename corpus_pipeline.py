"""Corpus cleaning in five stages. Each takes (spark, docs, sf_dir) and gives the next one's documents.

Every stage but the last returns the columns of documents; the last returns one row per copy of a
document in the mix: doc_id, n_tokens, ids_sha256, decoded_sha256.
"""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagstore.llm import bpe, common, jaccard_join, mixing, outliers, queries, toxicity
from dagstore.scratch import Scratch, remove


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the classifier, trained on the labels at hand, scores 0.5 or more."""
    return toxicity.reject(docs, toxicity.fit(docs, queries.table(spark, sf_dir, "labels")))


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return outliers.keep_good(docs)


def _with_row(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """docs with a number for each row in `_row`, written once, so that it stays the same: doc_ids may repeat or be null."""
    return Scratch(spark).save(docs.withColumn("_row", F.monotonically_increasing_id()), "rows")


def one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked or equal documents the one with the smallest doc_id (null last) stays, and one row of it; texts without words all stay.

    Documents link from a Jaccard similarity of 0.8 of their five-word shingles on; 4 and 0.85 are the contract of op7 alone.
    """
    own = _with_row(spark, docs)
    linked = Scratch(spark).save(jaccard_join.link(own, width=5, percent=80, row="_row").where("n_shingles > 0"), "linked")
    first = linked.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")).alias("_f")).select(F.col("_f.row").alias("_first"))
    gone = linked.join(common.small(first), F.col("row") == F.col("_first"), "left_anti").select(F.col("row").alias("_gone"))
    return own.join(common.small(gone), F.col("_row") == F.col("_gone"), "left_anti").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: not at all, once or twice."""
    own = _with_row(spark, docs)
    copies = Scratch(spark).save(mixing.mix(own, row="_row").where("copies > 0").select(F.col("_row").alias("_r"), F.col("copies").alias("_copies")), "copies")
    d = own.join(common.small(copies), F.col("_row") == F.col("_r"))
    return d.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies").cast("int")))).select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    with common.small_batches(spark):  # saved here, as batches are sized when a query is run
        return Scratch(spark).save(bpe.encode(docs, queries.tokenizer_path(), keep_ids=False), "encoded")


_left: list[str] = []  # folders of intermediate tables that stages of this process have left


def _tidy(stage):
    """The stage, after removing what earlier stages left and its input does not read: that input was written anew."""

    @wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        read = docs.inputFiles() if _left else []
        for root in [r for r in _left if not any(r.rsplit("/", 1)[1] in f for f in read)]:
            remove(spark, root)
            _left.remove(root)
        before = len(Scratch.roots)
        out = stage(spark, docs, sf_dir)
        _left.extend(Scratch.roots[before:])
        return out

    return run_stage


STAGES = [
    ("toxicity", _tidy(drop_toxic)),
    ("quality rules", _tidy(keep_good_quality)),
    ("n-gram Jaccard join", _tidy(one_of_near_duplicates)),
    ("mixing sources to target weights", _tidy(mix_sources)),
    ("BPE encoding and decoding", _tidy(encode)),
]

#: Training, robust estimates and seeded mixing have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents, each written as Parquet and read again."""
    scratch, docs = Scratch(spark), queries.table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = scratch.save(stage(spark, docs, sf_dir), f"stage{k}")
    return docs
