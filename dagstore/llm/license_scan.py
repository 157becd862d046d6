"""License scan by diagonal voting.

Rolling word 2-grams of every text are joined by hash to the positions of the same grams
in license templates. Each hit votes for the diagonal `text position - template position`;
votes are summed by diagonal, every diagonal gathers its neighbours within the template's slack, and
one that has the most votes among these stands for a span, which counts only after its covered words
have been verified. A span is thus never longer than its template and twice the slack, and hits
elsewhere, however many, don't change it.

Defined results: null and empty texts have 0 words and no label; a repeated row gives a
repeated result; columns other than doc_id and text are ignored; an empty table gives an
empty result. Text is lower-cased by `lower`, which agrees with lower-casing A-Z on every
word of the templates.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import positions


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    base: bool = False

    @property
    def words(self) -> list[str]:
        return self.text.split()


# Phrases that license notices use, with the label each one stands for.
TEMPLATES = (
    Template("cc-by", "cc by", True),
    Template("gpl", "general public license", True),
    Template("reserved", "all rights reserved", True),
    Template("cc-by-nc", "licensed under cc by nc 4 0"),
    Template("cc-by-sa", "licensed under cc by sa 4 0"),
    Template("creative-commons", "licensed under a creative commons attribution license"),
    Template("gpl-3", "this work is licensed under the gnu general public license version 3"),
    Template("lgpl", "gnu lesser general public license"),
    Template("apache-2.0", "licensed under the apache license version 2 0"),
    Template("mit", "released under the mit license"),
    Template("mit-text", "permission is hereby granted free of charge to any person obtaining a copy of this software"),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    Template("mpl-2.0", "subject to the terms of the mozilla public license v 2 0"),
    Template("public-domain", "this work has been released into the public domain"),
)

SEPARATOR = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
GRAM = 2


def slack(n_words: int) -> int:
    """How far apart merged diagonals may be: none for phrases, up to 3 inserted or lost words for sentences."""
    return 0 if n_words <= 4 else min(3, n_words // 4)


def license_words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), SEPARATOR), "")


def template_positions(spark: SparkSession, templates=TEMPLATES) -> DataFrame:
    """One row for each gram of each template; its size is fixed by the templates alone."""
    rows = [
        (k, t.label, t.base, len(t.words), slack(len(t.words)), p, t.words[p], t.words[p + 1])
        for k, t in enumerate(templates)
        for p in range(len(t.words) - GRAM + 1)
    ]
    df = spark.createDataFrame(rows, "tid int, label string, base boolean, t_len int, slack int, t_pos int, t1 string, t2 string")
    return df.withColumn("gram", F.xxhash64("t1", "t2"))


def find_spans(docs: DataFrame, templates=TEMPLATES, min_coverage: float = 0.8) -> DataFrame:
    """Verified spans, and one row with a null label for each document without any.

    Columns: rid, doc_id, n_words, label, base, first_word, last_word, coverage, exact.
    """
    if any(len(t.words) < GRAM for t in templates):
        raise ValueError("a template needs two words at least")
    first = sorted({w for t in templates for w in t.words[:-1]})
    second = sorted({w for t in templates for w in t.words[1:]})
    d = docs.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id"), license_words(F.col("text")).alias("w"))
    d = d.withColumn("n_words", F.size("w").cast("long"))
    w = F.col("w")
    # A position whose two words occur in no template can match none; only the others leave the row.
    hit = F.filter(positions(F.size("w"), GRAM), lambda i: w[i].isin(first) & w[i + 1].isin(second))
    d = d.select("rid", "doc_id", "n_words", F.transform(hit, lambda i: F.struct(i.alias("pos"), w[i].alias("w1"), w[i + 1].alias("w2"))).alias("hits"))
    hits = d.select("rid", "doc_id", "n_words", F.explode_outer("hits").alias("hit")).select("rid", "doc_id", "n_words", "hit.*")
    hits = hits.withColumn("gram", F.when(F.col("w1").isNotNull(), F.xxhash64("w1", "w2")))
    t = template_positions(docs.sparkSession, templates)
    votes = hits.join(F.broadcast(t), "gram", "left")
    # The words themselves are compared, so equal hashes of different words never vote.
    votes = votes.withColumn("ok", (F.col("w1") == F.col("t1")) & (F.col("w2") == F.col("t2")))
    votes = votes.select("rid", "doc_id", "n_words", *(F.when(F.col("ok"), F.col(c)).alias(c) for c in ("tid", "label", "base", "t_len", "slack", "pos", "t_pos")))
    votes = votes.withColumn("diagonal", F.col("pos") - F.col("t_pos")).repartition("rid")
    diagonals = votes.groupBy("rid", "tid", "diagonal").agg(
        *(F.first(c).alias(c) for c in ("doc_id", "n_words", "label", "base", "t_len", "slack")),
        F.count("pos").alias("n_votes"), F.min("pos").alias("p0"), F.max("pos").alias("p1"), F.collect_set("t_pos").alias("t_set"),
    )
    # Every diagonal lends its votes to the anchors within its slack; null diagonals are documents without a hit.
    near = F.when(F.col("diagonal").isNull(), F.array(F.lit(None).cast("int"))).otherwise(F.sequence(F.col("diagonal") - F.col("slack"), F.col("diagonal") + F.col("slack")))
    diagonals = diagonals.withColumn("anchor", F.explode(near))
    spans = diagonals.groupBy("rid", "tid", "anchor").agg(
        *(F.first(c).alias(c) for c in ("doc_id", "n_words", "label", "base", "t_len")),
        F.max(F.struct("n_votes", (-F.col("diagonal")).alias("less"))).alias("top"), F.max(F.col("n_votes") == F.col("t_len") - (GRAM - 1)).alias("exact"),
        F.min("p0").alias("first_word"), F.max("p1").alias("p1"), F.array_distinct(F.flatten(F.collect_list("t_set"))).alias("t_set"),
    ).where("anchor is null or top.less = -anchor")
    covered = F.size(F.array_union("t_set", F.transform("t_set", lambda p: p + 1)))
    spans = spans.withColumn("coverage", F.when(F.col("tid").isNotNull(), covered / F.col("t_len")))
    good = (F.col("coverage") >= min_coverage) & (~F.col("base") | F.col("exact"))
    keep = F.coalesce(good, F.lit(False))
    return spans.select(
        "rid", "doc_id", "n_words", *(F.when(keep, F.col(c)).alias(c) for c in ("label", "base", "first_word", "coverage", "exact")),
        F.when(keep, F.col("p1") + (GRAM - 1)).alias("last_word"),
    )


def scan_documents(docs: DataFrame, templates=TEMPLATES, min_coverage: float = 0.8) -> DataFrame:
    """One row per document: counts and labels of its verified spans; score is the best coverage of any template."""
    s = find_spans(docs, templates, min_coverage)
    b = F.coalesce(F.col("base"), F.lit(False))
    joined = lambda c: F.concat_ws(",", F.array_sort(F.collect_set(c)))
    out = s.groupBy("rid").agg(
        F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"),
        F.sum(b.cast("long")).alias("n_base"),
        F.min(F.when(b, F.col("first_word"))).cast("long").alias("first_word"),
        F.max(F.when(b, F.col("first_word"))).cast("long").alias("last_word"),
        joined(F.when(b, F.col("label"))).alias("base_labels"), joined(F.col("label")).alias("labels"),
        F.coalesce(F.max("coverage"), F.lit(0.0)).alias("score"),
    )
    return out.drop("rid")
