"""The operators over their whole tables, as queries; and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, interpolation, jaccard_join, license_scan, mixing, outliers, spotsigs, toxicity, url_reputation, wrapper


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from dagstore import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan_documents(table(spark, sf_dir, "documents"))


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = mixing.mix(table(spark, sf_dir, "documents"))
    return d.select("doc_id", "size", "source_size", "target", "taken")


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents"), tokenizer_path(), keep_ids=False)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (toxicity.crc_mod(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op5_spotsigs(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = spotsigs.edited(table(spark, sf_dir, "documents"))
    return d.select(
        "doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        spotsigs.fingerprint("sigs").alias("fingerprint"), spotsigs.fingerprint("edited_sigs").alias("edited_fingerprint"),
        spotsigs.jaccard("sigs", "edited_sigs").alias("near_edited"), spotsigs.jaccard("sigs", "next_sigs").alias("near_next"),
    )


def op6_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = outliers.rate(table(spark, sf_dir, "documents"))
    return d.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.link(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Outcomes are the labels with the page's number: a page is bad if it is toxic or of low quality."""
    labels = table(spark, sf_dir, "labels")
    bad = (F.coalesce(F.col("toxic"), F.lit(0)) == 1) | (F.coalesce(F.col("quality"), F.lit(1)) == 0)
    d = url_reputation.judge(table(spark, sf_dir, "pages"), labels.select(F.col("doc_id").alias("page_id"), bad.cast("int").alias("bad")))
    return d.select("page_id", "host", "path", "rule", "verdict")


def op9_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wrapper.extract_pages(table(spark, sf_dir, "pages"))


def op10_interpolation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interpolation.score(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_license_scan, op2_source_mixing, op3_bpe, op4_toxicity, op5_spotsigs, op6_outliers, op7_jaccard_join, op8_url_filter, op9_main_text, op10_interpolation)}
UP, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

JOIN_SQL = f"""WITH RECURSIVE w AS (SELECT doc_id, [x FOR x IN string_split_regex(translate(coalesce(text, ''), '{UP}', '{LOW}'), '[\\x20\\x09-\\x0D]+') IF x <> ''] AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')] ELSE list_distinct([w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3] FOR i IN range(1, len(w) - 2)]) END AS s FROM w),
n AS (SELECT doc_id, len(s) AS n FROM s), e AS (SELECT doc_id, unnest(s) AS g FROM s),
shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM e a JOIN e b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM shared JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * k >= 85 * (p.n + q.n - k)),
reach(x, y) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x)
SELECT n.doc_id, n.n AS n_shingles, min(r.y) AS component_id FROM n JOIN reach r ON r.x = n.doc_id GROUP BY n.doc_id, n.n"""


def _level_sql(name: str, src: str, key: str, parent: str | None, mean: str) -> str:
    """One level of shrinkage: rows of src with the parent's mean m, then the level's concentration."""
    given = f"SELECT c.*, {mean} AS m0 FROM {src} c" + (f" JOIN {parent}" if parent else "")
    return f"""{name}_m AS (SELECT *, least(greatest(m0, 1e-3), 1 - 1e-3) AS m FROM ({given})),
{name}_k AS (SELECT least(greatest((coalesce(sum(n * (bad / n - m) * (bad / n - m) / (m * (1 - m))) FILTER (n > 0), 0) - count(*) FILTER (n > 0) + 50.0 / 11) / (coalesce(sum(greatest(n - 1, 0)), 0) + 50), 1.0 / 501), 0.5) AS rho FROM {name}_m),
{name} AS (SELECT {key}, alpha / (alpha + beta) AS mean, alpha + beta AS mass FROM (SELECT *, bad + m * (1 / rho - 1) AS alpha, n - bad + (1 - m) * (1 / rho - 1) AS beta FROM {name}_m, {name}_k))"""


def url_sql() -> str:
    rules = sorted(url_reputation.RULES, key=lambda r: (-len(r.where), r.where))
    fits = [(f"(host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}')", r) for r in rules]
    name = " ".join(f"WHEN {c} THEN '{r.where}'" for c, r in fits)
    verdict = " ".join(f"WHEN {c} THEN '{'allow' if r.allow else 'block'}'" for c, r in fits)
    two = ", ".join(f"'{x}'" for x in url_reputation.TWO_LABEL_SUFFIXES)
    return f"""WITH rest AS (SELECT page_id, CASE WHEN position('://' IN url) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(coalesce(rest, ''), '^([^/?#]*)', 1), '{UP}', '{LOW}') AS host, regexp_extract(coalesce(rest, ''), '^[^/?#]*([^?#]*)', 1) AS path FROM rest),
o AS (SELECT doc_id AS page_id, max(CASE WHEN coalesce(toxic, 0) = 1 OR coalesce(quality, 1) = 0 THEN 1 ELSE 0 END) AS bad FROM labels GROUP BY doc_id),
h0 AS (SELECT host, string_split(host, '.') AS s, CAST(count(bad) AS DOUBLE) AS n, CAST(coalesce(sum(bad), 0) AS DOUBLE) AS bad FROM p LEFT JOIN o USING (page_id) GROUP BY host),
h1 AS (SELECT *, array_to_string(s[-2:], '.') AS two, array_to_string(s[-3:], '.') AS three FROM h0),
h AS (SELECT host, n, bad, CASE WHEN two IN ({two}) THEN three ELSE two END AS domain, CASE WHEN two IN ({two}) THEN two ELSE s[-1] END AS suffix FROM h1),
d AS (SELECT domain, any_value(suffix) AS suffix, sum(n) AS n, sum(bad) AS bad FROM h GROUP BY domain),
x AS (SELECT suffix, sum(n) AS n, sum(bad) AS bad FROM d GROUP BY suffix),
t AS (SELECT CASE WHEN sum(n) > 0 THEN (sum(bad) + 0.5) / (sum(n) + 1) ELSE 0 END AS all_mean FROM x),
{_level_sql("lx", "x", "suffix", "t ON true", "t.all_mean")},
{_level_sql("ld", "d", "domain", "lx USING (suffix)", "lx.mean")},
{_level_sql("lh", "h", "host", "ld USING (domain)", "ld.mean")}
SELECT page_id, host, path, CASE {name} END AS rule, CASE {verdict} WHEN mean - 2 * sqrt(mean * (1 - mean) / (mass + 1)) > 0.4 THEN 'block' ELSE 'allow' END AS verdict FROM p JOIN lh USING (host)"""


#: The other operators train, estimate, sample or hash in ways that SQL doesn't have; tests hold them against brute force.
ORACLE_SQL: dict[str, str] = {"op7_jaccard_join": JOIN_SQL, "op8_url_filter": url_sql()}
