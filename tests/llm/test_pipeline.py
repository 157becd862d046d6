"""The pipeline's stages one after the other, each against what its operator's brute force says of the same input."""

import hashlib
from collections import Counter

import corpus_pipeline
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from dagstore.llm import bpe, mixing, outliers, queries, toxicity
from dagstore.scratch import Scratch

from .test_operators import brute_components, brute_counts


@pytest.fixture(scope="module")
def stages(spark, sf):
    scratch, docs = Scratch(spark), queries.table(spark, sf, "documents")
    copies = docs.where("doc_id < 6").withColumn("doc_id", F.col("doc_id") + 900000)
    docs = scratch.save(docs.unionByName(copies), "input")
    out = [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out.append(scratch.save(stage(spark, out[-1], sf), f"s{k}"))
    return out


def ids(df):
    return Counter(r.doc_id for r in df.select("doc_id").collect())


def test_schemas(stages):
    assert all(s.schema == stages[0].schema for s in stages[1:-1])
    assert set(stages[-1].columns) == {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"}


def test_toxicity_stage(spark, sf, stages):
    net = toxicity.fit(stages[0], queries.table(spark, sf, "labels"))
    want = Counter(r.doc_id for r in toxicity.score(stages[0], net).where("score < 0.5").select("doc_id").collect())
    assert ids(stages[1]) == want


def test_quality_stage(stages):
    kept = ids(stages[2])
    for r in stages[1].select("doc_id", "text").collect():
        n, _, _, _, again = brute_counts(r.text)
        if n < 50 or 100 * again > 50 * n:
            assert r.doc_id not in kept
    assert Counter(r.doc_id for r in outliers.rate(stages[1]).where("kept").select("doc_id").collect()) == kept


def test_dedup_stage(stages):
    rows = [(r.doc_id, r.text) for r in stages[2].select("doc_id", "text").collect()]
    want = {c for _, _, c in brute_components(rows)}
    assert ids(stages[3]) == Counter(want) and not any(i >= 900000 for i in want if i - 900000 in dict(rows))


def test_dedup_stage_takes_five_words_and_a_similarity_of_80_percent(spark, sf):
    rows = []
    for k in range(12):  # 200 words with 4 spread replacements: 176/216 of five words, 181/213 of four
        w = [f"w{k}x{i}" for i in range(200)]
        rows += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(f"new{i}" if i in (40, 80, 120, 160) else x for i, x in enumerate(w)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = {c for _, _, c in brute_components(rows, width=5, percent=80)}
    assert len(want) == 12 and ids(corpus_pipeline.one_of_near_duplicates(spark, docs, sf)) == Counter(want)


def test_stages_decide_by_row(spark, sf):
    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "abc")
    rows = [(1, a), (1, a), (None, a), (None, b), (None, b + " more"), (2, c), (None, c), (3, None), (3, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter((r.doc_id, (r.text or " ")[0]) for r in corpus_pipeline.one_of_near_duplicates(spark, docs, sf).collect())
    assert got == Counter({(1, "a"): 1, (None, "b"): 1, (2, "c"): 1, (3, " "): 2})
    # One source of 7 words in repeated ids: the budget of 1.5 times its size is met by rows, not by ids.
    docs = spark.createDataFrame([(1, "x " * 3, "s"), (1, "x " * 4, "s")], "doc_id long, text string, source string")
    want = sum(r.copies for r in mixing.mix(docs).collect())
    assert want == 3 and corpus_pipeline.mix_sources(spark, docs, sf).count() == want


def test_clashing_columns_pass_through(spark, sf):
    rows = [(k, " ".join(f"w{k}x{i}" for i in range(20)), "s", 7, "r", -1, 2.5) for k in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, copies int, row string, component int, size double")
    mixed = corpus_pipeline.mix_sources(spark, docs, sf)
    assert mixed.schema == docs.schema and {tuple(r) for r in mixed.collect()} <= set(rows) and mixed.count() == 9
    assert {tuple(r) for r in corpus_pipeline.one_of_near_duplicates(spark, docs, sf).collect()} == set(rows)


def test_mix_stage(stages):
    want = {r.doc_id: r.copies for r in mixing.mix(stages[3]).where("copies > 0").select("doc_id", "copies").collect()}
    assert ids(stages[4]) == Counter(want)


def test_encode_stage(stages):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(queries.tokenizer_path())
    want = Counter()
    for r in stages[4].select("doc_id", "text").collect():
        got = lib.encode(r.text, add_special_tokens=False).ids
        want[(r.doc_id, len(got), hashlib.sha256(" ".join(map(str, got)).encode()).hexdigest())] += 1
    assert Counter((r.doc_id, r.n_tokens, r.ids_sha256) for r in stages[5].collect()) == want


def test_empty_input(spark, sf, stages):
    scratch, docs = Scratch(spark), stages[0].limit(0)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = scratch.save(stage(spark, docs, sf), f"empty{k}")
        assert not docs.head(1)


def test_encoding_hands_few_rows_at_once_to_python(spark, monkeypatch):
    def sizes(*_):
        def run(batches):
            for b in batches:
                n = pa.array([b.num_rows] * b.num_rows, pa.int64())
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), n, n.cast(pa.string()), n.cast(pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

        return run

    monkeypatch.setattr(bpe, "_encoder", sizes)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("one text").alias("text")).coalesce(1)
    got = corpus_pipeline.encode(spark, docs, "").collect()
    assert len(got) == 3000 and max(r.n_tokens for r in got) <= 1000
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before
