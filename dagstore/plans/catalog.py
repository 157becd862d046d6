"""Registry of the engine's queries and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import chunking, measures
from ..functions.chunking import PROFILES, FixedBlocks, Lines, WholeFile, chunk
from ..functions.chunklist import EveryN, Flat, Landmark, build_lists, one_level
from ..functions.linkmodel import predict, with_times
from ..functions.serde import hex_of, node_hash
from ..operators import baselines, encode, graph, protocol, store
from ..scratch import Scratch
from ..sources import snapshots
from . import sql
from .workloads import files, remembered
from .workloads import graph as workload

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
KEYS = ["instance", "version"]


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def w1(select: str) -> str:
    return sql.query(*sql.W1, select=select)


def r6(c, name: str):
    return F.round(c, 6).alias(name)


def long(c, name: str):
    return c.cast("long").alias(name)


# ---------------------------------------------------------------- shared tables


def g1(spark, sf):
    return workload(spark, sf)


def edge(spark, sf) -> DataFrame:
    return remembered(spark, (sf, "edge"), lambda: Scratch(spark).save(encode.edges(g1(spark, sf).body), "edge"))


def sent(spark, sf, name: str = "w1", chunker: str = "fixed") -> DataFrame:
    return remembered(spark, (sf, "sent", name, chunker), lambda: Scratch(spark).save(protocol.sent_by_hash(workload(spark, sf, name, chunker).node), "sent"))


def log(spark, sf, name: str = "w1", chunker: str = "fixed") -> DataFrame:
    def make():
        g = workload(spark, sf, name, chunker)
        return Scratch(spark).save(protocol.upload_log(g.node, g.root, sent(spark, sf, name, chunker), protocol.hybrid(g.node, g.file_root, g.below)), "log")

    return remembered(spark, (sf, "log", name, chunker), make)


def ratios(spark, sf, name: str = "w1", chunker: str = "fixed") -> DataFrame:
    return measures.ratios(log(spark, sf, name, chunker), workload(spark, sf, name, chunker).node, sent(spark, sf, name, chunker))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Compression ratios by upload of the evolving tree, content-defined chunks of the mid profile."""
    return ratios(spark, sf_dir, "w1", "mid").select(*KEYS, *(r6(F.col(c), c) for c in ("upload", "within", "across", "both")))


def contents(spark, sf) -> DataFrame:
    """documents as files to cut: (file_id, content)."""
    return snapshots.corpus(spark, sf).select(F.col("doc_id").alias("file_id"), F.col("text").cast("binary").alias("content"))


# ---------------------------------------------------------------- hash graph

DOC_HEX = "SELECT doc_id, lower(hex(encode(coalesce(text, '')))) AS h FROM documents"


@query("g_node_hash", f"SELECT doc_id, '01' || md5(unhex('0100000000' || h)) AS md5_hash, '02' || sha1(unhex('0100000000' || h)) AS sha1_hash, '03' || sha256(unhex('0100000000' || h)) AS sha256_hash FROM ({DOC_HEX})")
def g_node_hash(spark, sf):
    d = contents(spark, sf)
    return d.select(F.col("file_id").alias("doc_id"), *(hex_of(node_hash("chunk", None, F.col("content"), a)).alias(f"{a}_hash") for a in ("md5", "sha1", "sha256")))


WHOLE = f"""WITH c AS (SELECT d.doc_id, length(h) // 2 AS size, '01' || md5(unhex('0100000000' || h)) AS chunk FROM ({DOC_HEX}) d),
f AS (SELECT doc_id, size, chunk, doc_id || '.txt|file|1704153600|' || size AS meta FROM c)
SELECT doc_id, chunk, '01' || md5(unhex('03' || CASE WHEN size > 0 THEN '00000001' || chunk ELSE '00000000' END || lower(hex(encode(meta))))) AS file FROM f"""


def whole_files(spark, sf) -> DataFrame:
    d = contents(spark, sf).withColumn("size", F.octet_length("content"))
    d = d.withColumn("chunk", node_hash("chunk", None, F.col("content")))
    kids = F.when(F.col("size") > 0, F.array("chunk")).otherwise(F.array().cast("array<binary>"))
    meta = encode.metadata(F.concat(F.col("file_id").cast("string"), F.lit(".txt")), "file", snapshots.day(F.lit(1)), F.col("size"))
    return d.select("file_id", "chunk", "size", node_hash("file", kids, meta).alias("file"))


@query("g_two_level_file", WHOLE)
def g_two_level_file(spark, sf):
    return whole_files(spark, sf).select(F.col("file_id").alias("doc_id"), hex_of("chunk").alias("chunk"), hex_of("file").alias("file"))


@query("g_shared_content", f"SELECT chunk, count(DISTINCT file) AS n_parents FROM ({WHOLE}) GROUP BY chunk HAVING count(DISTINCT file) > 1")
def g_shared_content(spark, sf):
    return whole_files(spark, sf).groupBy("chunk").agg(F.count_distinct("file").alias("n_parents")).where("n_parents > 1").select(hex_of("chunk").alias("chunk"), "n_parents")


@query("g_dir_nodes", w1("SELECT DISTINCT hash, n_children, data FROM body WHERE kind = 'dir'"))
def g_dir_nodes(spark, sf):
    return g1(spark, sf).body.where("kind = 'dir'").select(hex_of("hash").alias("hash"), F.size("children").cast("long").alias("n_children"), hex_of("data").alias("data"))


@query("g_root_hash", w1("SELECT instance, version, root_hash FROM root"))
def g_root_hash(spark, sf):
    return g1(spark, sf).root.select("instance", "version", hex_of("root_hash").alias("root_hash"))


@query("g_roots", w1("SELECT hash FROM body EXCEPT SELECT child FROM edge"))
def g_roots(spark, sf):
    return graph.roots(g1(spark, sf).body, edge(spark, sf)).select(hex_of("hash").alias("hash"))


@query("g_missing", w1("SELECT DISTINCT child AS hash FROM edge WHERE child NOT IN (SELECT hash FROM body WHERE NOT (kind = 'chunk' AND hash LIKE '%00')) ORDER BY 1"))
def g_missing(spark, sf):
    """After losing the chunks whose hash ends in a zero byte."""
    body = g1(spark, sf).body.where(~((F.col("kind") == "chunk") & (F.substring(F.hex("hash"), -2, 2) == "00")))
    return graph.missing(body, edge(spark, sf)).select(hex_of("hash").alias("hash"))


@query("g_same_by_root", w1("SELECT a.instance, a.version AS version_a, b.version AS version_b, a.root_hash = b.root_hash AS same FROM root a JOIN root b ON a.instance = b.instance"))
def g_same_by_root(spark, sf):
    r = g1(spark, sf).root
    return graph.same(r, r)


@query("g_assemble", w1("SELECT parent, CAST(ordinal AS INTEGER) AS ordinal, child FROM edge"))
def g_assemble(spark, sf):
    """Edges rebuilt from serialized nodes alone, in no order."""
    bag = graph.serialized(g1(spark, sf).body).select("bytes").repartition(7)
    return graph.assemble(bag).select(hex_of("parent").alias("parent"), "ordinal", hex_of("child").alias("child"))


DIFF_SQL = w1("""SELECT coalesce(a.instance, b.instance) AS instance, coalesce(a.version + 1, b.version) AS version, coalesce(a.kind, b.kind) AS kind,
  CASE WHEN a.hash IS NULL THEN 'new' WHEN b.hash IS NULL THEN 'old' ELSE 'shared' END AS status, count(*) AS n, CAST(sum(coalesce(a.n_bytes, b.n_bytes)) AS BIGINT) AS bytes
  FROM (SELECT * FROM held h WHERE (h.instance, h.version + 1) IN (SELECT (instance, version) FROM root)) a FULL JOIN (SELECT * FROM held WHERE version > 1) b ON a.instance = b.instance AND a.version + 1 = b.version AND a.hash = b.hash GROUP BY ALL""")


@query("g_share_diff", DIFF_SQL)
def g_share_diff(spark, sf):
    """Every version against the one before."""
    g = g1(spark, sf)
    nxt = g.root.select("instance", F.col("version").alias("_v"))
    old = g.node.withColumn("version", F.col("version") + 1).join(nxt.withColumnRenamed("_v", "version"), KEYS, "left_semi")
    return graph.diff(old, g.node.where("version > 1"), KEYS)


ANCESTOR_SQL = """, start AS (SELECT DISTINCT hash FROM body WHERE kind = 'chunk' AND hash LIKE '%0'), e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge),
up AS (SELECT hash FROM start UNION SELECT e.parent FROM up JOIN e ON e.child = up.hash) SELECT hash FROM up"""


def w1_more(ctes: str, select: str) -> str:
    return sql.query(*sql.W1, ctes, select=select)


@query("g_ancestors", w1_more("start AS (SELECT DISTINCT hash FROM body WHERE kind = 'chunk' AND hash LIKE '%00'), e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge), up AS (SELECT hash FROM start UNION SELECT e.parent FROM up JOIN e ON e.child = up.hash)", "SELECT hash FROM up"))
def g_ancestors(spark, sf):
    """Everything that changes when the chunks change whose hash ends in a zero byte."""
    start = g1(spark, sf).body.where("kind = 'chunk'").where(F.substring(F.hex("hash"), -2, 2) == "00").select("hash")
    return graph.ancestors(edge(spark, sf), start, Scratch(spark)).select(hex_of("hash").alias("hash"))


REACH = "e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge), under AS (SELECT root_hash AS root, root_hash AS hash FROM (SELECT DISTINCT root_hash FROM root) UNION SELECT u.root, e.child FROM under u JOIN e ON e.parent = u.hash)"


def tops(spark, sf) -> DataFrame:
    return g1(spark, sf).root.select(F.col("root_hash").alias("root")).distinct()


def reached(spark, sf) -> DataFrame:
    return remembered(spark, (sf, "reach"), lambda: Scratch(spark).save(graph.reach(edge(spark, sf), tops(spark, sf), Scratch(spark)), "reach"))


@query("g_reach", w1_more(REACH, "SELECT root, count(*) AS n, max(hash) AS greatest FROM under GROUP BY root"))
def g_reach(spark, sf):
    return reached(spark, sf).groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.max(hex_of("hash")).alias("greatest")).select(hex_of("root").alias("root"), "n", "greatest")


SIZED = "b AS (SELECT hash, 5 + 17 * n_children + length(data) // 2 AS n_bytes FROM body)"


@query("g_size", w1_more(REACH + ", " + SIZED, "SELECT root, count(*) AS n_nodes, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM under JOIN b USING (hash) GROUP BY root"))
def g_size(spark, sf):
    from ..functions.serde import n_bytes

    sized = g1(spark, sf).body.select("hash", n_bytes(F.col("children"), F.col("data")).alias("b"))
    return reached(spark, sf).join(sized, "hash").groupBy("root").agg(F.count(F.lit(1)).alias("n_nodes"), long(F.sum("b"), "n_bytes")).select(hex_of("root").alias("root"), "n_nodes", "n_bytes")


@query("g_sanitize", w1_more("pick AS (SELECT min(root_hash) AS hash FROM root), e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge), under AS (SELECT hash FROM pick UNION SELECT e.child FROM under u JOIN e ON e.parent = u.hash)", "SELECT hash FROM under"))
def g_sanitize(spark, sf):
    """The graph of one root, from all nodes and some corrupt ones."""
    g = g1(spark, sf)
    bad = g.body.where("kind = 'chunk'").limit(5).withColumn("hash", F.concat(F.lit(b"\x01"), F.unhex(F.md5("hash"))))
    root = g.root.agg(F.min(hex_of("root_hash")).alias("h")).select(F.unhex("h").alias("hash"))
    return graph.sanitize(g.body.unionByName(bad), root, Scratch(spark)).select(hex_of("hash").alias("hash"))


@query("g_fan_in", w1("SELECT n_parents, count(*) AS n_nodes FROM (SELECT child, count(DISTINCT parent) AS n_parents FROM edge GROUP BY child) GROUP BY n_parents"))
def g_fan_in(spark, sf):
    return graph.fan_in(edge(spark, sf))


# ---------------------------------------------------------------- chunking


@query("c_whole", f"SELECT doc_id AS file_id, 0 AS ordinal, length(h) // 2 AS length, '01' || md5(unhex('0100000000' || h)) AS hash FROM ({DOC_HEX}) WHERE h <> ''")
def c_whole(spark, sf):
    return chunk(contents(spark, sf), WholeFile()).select("file_id", "ordinal", long(F.col("length"), "length"), hex_of(node_hash("chunk", None, F.col("data"))).alias("hash"))


def fixed_sql(size: int) -> str:
    return f"SELECT doc_id AS file_id, CAST(i AS INTEGER) AS ordinal, substr(h, CAST(i * {2 * size} + 1 AS BIGINT), {2 * size}) AS d FROM (SELECT doc_id, h, unnest(range(0, CAST(ceil(length(h) / {2.0 * size}) AS BIGINT))) AS i FROM ({DOC_HEX}))"


@query("c_fixed", f"SELECT file_id, ordinal, CAST(ordinal * 256 AS BIGINT) AS offset, length(d) // 2 AS length, '01' || md5(unhex('0100000000' || d)) AS hash FROM ({fixed_sql(256)})")
def c_fixed(spark, sf):
    return chunk(contents(spark, sf), FixedBlocks(256)).select("file_id", "ordinal", "offset", long(F.col("length"), "length"), hex_of(node_hash("chunk", None, F.col("data"))).alias("hash"))


LINES_SQL = """WITH p AS (SELECT doc_id, string_split(text, chr(10)) AS p FROM documents WHERE text <> ''), n AS (SELECT doc_id, p, unnest(range(0, len(p))) AS i FROM p),
x AS (SELECT doc_id, i, lower(hex(encode(CASE WHEN i < len(p) - 1 THEN p[i + 1] || chr(10) ELSE p[i + 1] END))) AS d FROM n WHERE i < len(p) - 1 OR p[i + 1] <> '')
SELECT doc_id AS file_id, CAST(i AS INTEGER) AS ordinal, length(d) // 2 AS length, '01' || md5(unhex('0100000000' || d)) AS hash FROM x"""


@query("c_lines", LINES_SQL)
def c_lines(spark, sf):
    return chunk(contents(spark, sf), Lines()).select("file_id", "ordinal", long(F.col("length"), "length"), hex_of(node_hash("chunk", None, F.col("data"))).alias("hash"))


def spread(spark: SparkSession, df: DataFrame) -> DataFrame:
    """df over all cores where its table has fewer files than there are cores, and so less than a task's worth of data for each."""
    return df.repartition(spark.sparkContext.defaultParallelism) if len(df.inputFiles()) < spark.sparkContext.defaultParallelism else df


def cdc(how):
    def run(spark, sf):
        c = chunk(spread(spark, contents(spark, sf)), how)
        return c.select("file_id", "ordinal", "offset", long(F.col("length"), "length"), hex_of(node_hash("chunk", None, F.col("data"))).alias("hash"))

    return run


DOC_CONTENT = f"content AS (SELECT doc_id AS cid, h FROM ({DOC_HEX}))"
CUTTERS = {"c_window": chunking.ONE_DIVISOR["lab"], "c_window_minmax": chunking.window_minmax(16, 115, 700, 135), "c_ttd": PROFILES["lab"], "c_ttd_mid": PROFILES["mid"], "c_ttd_paper": PROFILES["paper"]}
for _name, _how in CUTTERS.items():
    query(_name, sql.query(sql.cdc_chunks(_how, DOC_CONTENT), select="SELECT cid AS file_id, CAST(ordinal AS INTEGER) AS ordinal, lo AS offset, length, hash FROM chunk_node"))(cdc(_how))

STAT = "count(*) AS n, round(avg(length), 6) AS mean, round(var_pop(length), 6) AS variance, round(avg(length) + var_pop(length) / avg(length), 6) AS expected_change"


@query("c_stats", f"SELECT 'fixed' AS profile, {STAT} FROM (SELECT length(d) // 2 AS length FROM ({fixed_sql(256)})) UNION ALL SELECT 'lines', {STAT} FROM ({LINES_SQL})")
def c_stats(spark, sf):
    f = contents(spark, sf)
    parts = chunk(f, FixedBlocks(256)).select(F.lit("fixed").alias("profile"), "length").unionByName(chunk(f, Lines()).select(F.lit("lines").alias("profile"), "length"))
    return measures.chunk_stats(parts, ["profile"]).select("profile", "n", *(r6(F.col(c), c) for c in ("mean", "variance", "expected_change")))


PROFILE_CUTS = {**{f"two thresholds {p}": c for p, c in PROFILES.items()}, **{f"one divisor {p}": c for p, c in chunking.ONE_DIVISOR.items()}}


def either(parts) -> str:
    """The rows of several complete statements."""
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


@query("c_stats_profiles", either(sql.query(sql.cdc_chunks(c, DOC_CONTENT), select=f"SELECT '{n}' AS profile, {STAT} FROM chunk_node") for n, c in PROFILE_CUTS.items()))
def c_stats_profiles(spark, sf):
    """The content-defined profiles against one divisor of a similar mean."""
    f, out = contents(spark, sf), None
    for name, how in PROFILE_CUTS.items():
        part = chunk(f, how).select(F.lit(name).alias("profile"), "length")
        out = part if out is None else out.unionByName(part)
    return measures.chunk_stats(out, ["profile"]).select("profile", "n", *(r6(F.col(c), c) for c in ("mean", "variance", "expected_change")))


def locality(chunked: dict[str, DataFrame]) -> DataFrame:
    """chunker -> (doc_id, version, hash): chunks that one edit of each document changes."""
    out = None
    for name, c in chunked.items():
        n = c.groupBy("doc_id", "hash").agg(F.sum(F.when(F.col("version") == 2, 1).otherwise(0)).alias("new"), F.sum(F.when(F.col("version") == 1, 1).otherwise(0)).alias("old"))
        n = n.agg(F.sum(F.greatest(F.col("new") - F.col("old"), F.lit(0))).cast("long").alias("changed"), F.sum("new").cast("long").alias("n_chunks")).select(F.lit(name).alias("chunker"), "changed", "n_chunks")
        out = n if out is None else out.unionByName(n)
    return out


def w12_chunks(spark, sf, hows: dict) -> dict[str, DataFrame]:
    f = files(spark, sf, "w12").select(F.concat_ws("/", F.col("version").cast("string"), F.col("doc_id").cast("string")).alias("file_id"), F.col("content").cast("binary").alias("content"))
    split = lambda c: c.select(F.split_part("file_id", F.lit("/"), F.lit(2)).cast("long").alias("doc_id"), F.split_part("file_id", F.lit("/"), F.lit(1)).cast("int").alias("version"), F.md5("data").alias("hash"))
    return {n: split(chunk(f, h)) for n, h in hows.items()}


EDIT_SQL = "(SELECT doc_id, hash, count(*) FILTER (version = 2) AS new, count(*) FILTER (version = 1) AS old FROM (SELECT f.doc_id, f.version, c.hash FROM files f JOIN chunk_node c USING (cid) WHERE f.version <= 2) GROUP BY doc_id, hash)"


@query("c_edit_locality", sql.query(sql.versions(always=True), sql.fixed_chunks(256), select=f"SELECT 'fixed' AS chunker, CAST(sum(greatest(new - old, 0)) AS BIGINT) AS changed, CAST(sum(new) AS BIGINT) AS n_chunks FROM {EDIT_SQL}"))
def c_edit_locality(spark, sf):
    return locality(w12_chunks(spark, sf, {"fixed": FixedBlocks(256)}))


@query("c_edit_locality_lines", sql.query(sql.versions(always=True), sql.line_chunks(), select=f"SELECT 'lines' AS chunker, CAST(sum(greatest(new - old, 0)) AS BIGINT) AS changed, CAST(sum(new) AS BIGINT) AS n_chunks FROM {EDIT_SQL}"))
def c_edit_locality_lines(spark, sf):
    return locality(w12_chunks(spark, sf, {"lines": Lines()}))


W12_CUTS = {"one divisor": chunking.ONE_DIVISOR["lab"], "min max": chunking.window_minmax(16, 115, 700, 135), "two thresholds": PROFILES["lab"]}
W12_SQL = {"whole": "chunk_node AS (SELECT DISTINCT cid, cid AS hash FROM files WHERE text <> '')", "fixed": sql.fixed_chunks(256), "lines": sql.line_chunks(), **{n: sql.cdc_chunks(c) for n, c in W12_CUTS.items()}}


@query("w12_locality", either(sql.query(sql.versions(always=True), c, select=f"SELECT '{n}' AS chunker, CAST(sum(greatest(new - old, 0)) AS BIGINT) AS changed, CAST(sum(new) AS BIGINT) AS n_chunks FROM {EDIT_SQL}") for n, c in W12_SQL.items()))
def w12_locality(spark, sf):
    return locality(w12_chunks(spark, sf, {"whole": WholeFile(), "fixed": FixedBlocks(256), "lines": Lines(), **W12_CUTS}))


# ---------------------------------------------------------------- chunk lists

LEVEL0 = f"SELECT file_id, ordinal, '01' || md5(unhex('0100000000' || d)) AS hash FROM ({fixed_sql(64)})"


def level0(spark, sf) -> DataFrame:
    c = chunk(contents(spark, sf), FixedBlocks(64))
    return c.select("file_id", "ordinal", node_hash("chunk", None, F.col("data")).alias("hash"))


group_sql = sql.group
LONG0 = f"SELECT * FROM ({LEVEL0}) WHERE file_id IN (SELECT file_id FROM ({LEVEL0}) GROUP BY file_id HAVING count(*) >= 2)"


def lists_out(df: DataFrame) -> DataFrame:
    return df.select("file_id", "ordinal", hex_of("hash").alias("hash"), F.size("children").cast("long").alias("n_children"))


@query("h_flat", f"SELECT file_id, count(*) AS n_children, md5(string_agg(hash, '' ORDER BY ordinal)) AS list FROM ({LEVEL0}) GROUP BY file_id")
def h_flat(spark, sf):
    _, top = build_lists(level0(spark, sf), Flat(), Scratch(spark))
    return top.select("file_id", F.size("children").cast("long").alias("n_children"), F.md5(F.array_join(F.transform("children", hex_of), "").cast("binary")).alias("list"))


@query("h_every_n", group_sql(LONG0, None, 8))
def h_every_n(spark, sf):
    lists, _ = build_lists(level0(spark, sf), EveryN(8), Scratch(spark))
    return lists_out(lists.where("level = 1"))


@query("h_level1", group_sql(LONG0, 8))
def h_level1(spark, sf):
    lists, _ = build_lists(level0(spark, sf), Landmark(8), Scratch(spark))
    return lists_out(lists.where("level = 1"))


def still_long(src: str) -> str:
    return f"SELECT * FROM ({src}) WHERE file_id IN (SELECT file_id FROM ({src}) GROUP BY file_id HAVING count(*) >= 2)"


_L1 = "l1 AS (" + group_sql("SELECT * FROM l0", 8) + ")"
_LEVELS = ", ".join(f"l{k} AS (" + group_sql(f"SELECT file_id, ordinal, hash FROM l{k - 1} WHERE file_id IN (SELECT file_id FROM l{k - 1} GROUP BY file_id HAVING count(*) >= 2)", 8) + ")" for k in range(1, 9))


@query("h_levels", f"WITH l0 AS MATERIALIZED ({LEVEL0}), {_LEVELS.replace(' AS (SELECT file_id', ' AS MATERIALIZED (SELECT file_id')} " + " UNION ALL ".join(f"SELECT {k} AS level, count(*) AS n, count(DISTINCT file_id) AS n_files, max(n_children) AS most FROM l{k} HAVING count(*) > 0" for k in range(1, 9)))
def h_levels(spark, sf):
    lists, _ = build_lists(level0(spark, sf), Landmark(8), Scratch(spark))
    return lists.groupBy("level").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("file_id").alias("n_files"), F.max(F.size("children")).cast("long").alias("most"))


@query("h_small_files", f"SELECT file_id, hash AS child FROM ({LEVEL0}) WHERE file_id IN (SELECT file_id FROM ({LEVEL0}) GROUP BY file_id HAVING count(*) < 2)")
def h_small_files(spark, sf):
    """Files of one chunk point to it directly."""
    c = level0(spark, sf)
    lists, top = build_lists(c, Landmark(8), Scratch(spark))
    return top.join(lists.select("file_id").distinct(), "file_id", "left_anti").select("file_id", hex_of(F.col("children")[0]).alias("child"))


@query("h_overhead", """WITH s AS (SELECT doc_id, octet_length(encode(coalesce(text, ''))) * 1000 AS b FROM documents UNION ALL SELECT -1, 10000000), n AS (SELECT doc_id, b, CAST(ceil(b / 4000.0) AS BIGINT) AS n FROM s),
l AS (SELECT *, CASE WHEN n >= 2 THEN CAST(ceil(n / 241.0) AS BIGINT) ELSE 0 END AS l1 FROM n), m AS (SELECT *, CASE WHEN l1 >= 2 THEN CAST(ceil(l1 / 241.0) AS BIGINT) ELSE 0 END AS l2 FROM l)
SELECT doc_id, n AS n_chunks, l1 AS level1, l2 AS level2, n * 17 AS flat_list, 4000 + n * 17 AS flat_change, 4000 + CASE WHEN l1 > 0 THEN least(n, 241) * 17 ELSE 0 END + CASE WHEN l2 > 0 THEN least(l1, 241) * 17 ELSE 0 END AS tree_change FROM m""")
def h_overhead(spark, sf):
    """Documents a thousand times as long, and the ten-megabyte example (doc_id -1)."""
    s = snapshots.corpus(spark, sf).select("doc_id", (F.octet_length(F.col("text").cast("binary")).cast("long") * 1000).alias("file_bytes"))
    s = s.unionByName(spark.createDataFrame([(-1, 10_000_000)], "doc_id long, file_bytes long"))
    o = measures.change_overhead(s.select("file_bytes").distinct())
    return s.join(o, "file_bytes").select("doc_id", "n_chunks", "level1", "level2", "flat_list", "flat_change", "tree_change")


def shift_sql() -> str:
    later = f"SELECT file_id, CAST(ordinal - 10 AS INTEGER) AS ordinal, hash FROM ({LEVEL0}) WHERE ordinal >= 10"
    both = lambda src, k, n: f"SELECT file_id, hash FROM ({group_sql(still_long(src), k, n)})"
    one = lambda name, k, n: f"SELECT '{name}' AS lists, count(*) AS n_after, count(*) FILTER (b.hash IS NOT NULL) AS unchanged FROM ({both(later, k, n)}) a LEFT JOIN (SELECT DISTINCT file_id, hash FROM ({both(LEVEL0, k, n)})) b USING (file_id, hash)"
    return one("every_n", None, 8) + " UNION ALL " + one("landmark", 8, None)


@query("h_shift", shift_sql())
def h_shift(spark, sf):
    """List nodes that stay when the ten leading chunks of every file go."""
    c, out = level0(spark, sf), None
    later = c.where("ordinal >= 10").withColumn("ordinal", F.col("ordinal") - 10)
    long_only = lambda d: d.join(d.groupBy("file_id").count().where("count >= 2").select("file_id"), "file_id", "left_semi")
    for name, how in (("every_n", EveryN(8)), ("landmark", Landmark(8))):
        a, b = one_level(long_only(later), how), one_level(long_only(c), how).select("file_id", "hash").distinct().withColumn("kept", F.lit(1))
        n = a.join(b, ["file_id", "hash"], "left").agg(F.count(F.lit(1)).alias("n_after"), F.count("kept").alias("unchanged")).select(F.lit(name).alias("lists"), "n_after", "unchanged")
        out = n if out is None else out.unionByName(n)
    return out


# ---------------------------------------------------------------- snapshots


@query("s_versions", sql.query(sql.versions(), select="SELECT instance, version, path, CAST(stamp AS BIGINT) AS stamp, md5(text) AS content FROM files"))
def s_versions(spark, sf):
    f = files(spark, sf)
    return f.select("instance", "version", "path", ((F.unix_seconds("mtime") - 1704067200) / 86400).cast("long").alias("stamp"), F.md5("content").alias("content"))


@query("s_tree", sql.query(sql.versions(), select="SELECT instance, version, count(*) AS n_files, CAST(sum(size) AS BIGINT) AS bytes FROM files GROUP BY ALL"))
def s_tree(spark, sf):
    return files(spark, sf).groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_files"), long(F.sum(F.octet_length("content")), "bytes"))


@query("s_dirs", sql.query(sql.versions(), select="SELECT DISTINCT instance, version, '/' || lang || '/' || source AS path, 2 AS depth FROM files UNION SELECT DISTINCT instance, version, '/' || lang, 1 FROM files UNION SELECT DISTINCT instance, version, '', 0 FROM files"))
def s_dirs(spark, sf):
    return snapshots.with_dirs(files(spark, sf), KEYS).select(*KEYS, "path", "depth")


@query("s_filter", sql.query(sql.versions(), select="SELECT instance, version, path FROM files WHERE (path LIKE '/en/%' OR path LIKE '/fr/%') AND path NOT LIKE '%7.txt'"))
def s_filter(spark, sf):
    return snapshots.from_tree(files(spark, sf), ["/en/%", "/fr/%"], ["%7.txt"]).select(*KEYS, "path")


@query("s_subversion", w1("SELECT instance, version, hash FROM lang_dir_node WHERE lang = 'en'"))
def s_subversion(spark, sf):
    """The directory /en of each version as the root of a version of its own."""
    body = g1(spark, sf).body
    named = body.where("kind = 'dir'").select(F.col("hash").alias("child"), F.split_part(F.col("data").cast("string"), F.lit("|"), F.lit(1)).alias("name"))
    e = edge(spark, sf).select("parent", "child").join(named.where("name = 'en'"), "child")
    return g1(spark, sf).root.join(e, F.col("root_hash") == F.col("parent")).select(*KEYS, hex_of("child").alias("hash"))


@query("s_reroot", sql.query(sql.versions(), select="SELECT instance, version, '/' || source || '/' || name AS path, CAST(size AS BIGINT) AS size FROM files WHERE lang = 'de'"))
def s_reroot(spark, sf):
    return snapshots.reroot(files(spark, sf), "/de").select(*KEYS, "path", long(F.octet_length("content"), "size"))


# ---------------------------------------------------------------- incremental upload


@query("u_none", w1("SELECT instance, version, snapshot_bytes AS sent FROM root"))
def u_none(spark, sf):
    return protocol.sent_whole(g1(spark, sf).file_root)


@query("u_by_hash", w1("SELECT instance, version, kind, count(*) AS n, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM sent GROUP BY ALL"))
def u_by_hash(spark, sf):
    return sent(spark, sf).groupBy(*KEYS, "kind").agg(F.count(F.lit(1)).alias("n"), long(F.sum("n_bytes"), "bytes"))


BY_ROOT = """later AS (SELECT r.instance, r.version, r.root_hash AS hash FROM root r WHERE r.version > (SELECT min(x.version) FROM root x WHERE x.instance = r.instance)),
have AS MATERIALIZED (SELECT instance, hash, min(version) AS first FROM held GROUP BY ALL), e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge),
walk AS (SELECT instance, version, hash FROM later UNION SELECT w.instance, w.version, e.child FROM walk w JOIN have h ON h.instance = w.instance AND h.hash = w.hash AND h.first >= w.version JOIN e ON e.parent = w.hash)"""


def later_uploads(spark, sf):
    """Roots of all uploads but each instance's first, and what its store holds before each."""
    g = g1(spark, sf)
    root = g.root.withColumn("_f", F.min("version").over(Window.partitionBy("instance"))).where("version > _f").select(*KEYS, F.col("root_hash").alias("hash"))
    first = g.node.groupBy("instance", "hash").agg(F.min("version").alias("first"))
    index = first.join(root.select(*KEYS), "instance").where("first < version").select(*KEYS, "hash", F.lit(True).alias("complete"))
    return root, index


@query("u_by_root", w1_more(BY_ROOT, "SELECT w.instance, w.version, w.hash, h.first >= w.version AS sent FROM walk w JOIN have h USING (instance, hash)"))
def u_by_root(spark, sf):
    """Every upload against the store that earlier ones left: what is asked and what of it is sent."""
    root, index = later_uploads(spark, sf)
    asked, out = protocol.absent_by_root(edge(spark, sf), root, index, Scratch(spark), label=KEYS)
    return asked.drop("level").join(out.withColumn("_s", F.lit(True)), [*KEYS, "hash"], "left").select(*KEYS, hex_of("hash").alias("hash"), F.coalesce("_s", F.lit(False)).alias("sent"))


@query("u_by_root3", w1_more(BY_ROOT + ", kinds AS (SELECT DISTINCT hash, kind FROM held)", "SELECT w.instance, w.version, w.hash FROM walk w JOIN have h USING (instance, hash) JOIN kinds k USING (hash) WHERE h.first >= w.version AND k.kind <> 'dir'"))
def u_by_root3(spark, sf):
    """The same after interrupted uploads left the directories: a three-way reply sends only what is absent."""
    root, index = later_uploads(spark, sf)
    dirs = g1(spark, sf).node.where("kind = 'dir'").select(*KEYS, "hash").distinct().join(root.select(*KEYS), KEYS, "left_semi").withColumn("complete", F.lit(False))
    index = index.unionByName(dirs.join(index.select(*KEYS, "hash"), [*KEYS, "hash"], "left_anti"))
    _, out = protocol.absent_by_root(edge(spark, sf), root, index, Scratch(spark), three_way=True, label=KEYS)
    return out.select(*KEYS, hex_of("hash").alias("hash"))


@query("u_hybrid", w1("SELECT instance, version, CAST(count(*) FILTER (hit) AS BIGINT) AS root_queries, CAST(coalesce(sum(size) FILTER (NOT hit), 0) AS BIGINT) AS bytes_scanned, any_value(node_queries) AS node_queries FROM hit JOIN nq USING (instance, version) GROUP BY ALL"))
def u_hybrid(spark, sf):
    g = g1(spark, sf)
    return protocol.hybrid(g.node, g.file_root, g.below)


@query("u_cache", w1("SELECT instance, version, count(*) AS n_files, count(*) FILTER (hit) AS n_hits FROM hit GROUP BY ALL"))
def u_cache(spark, sf):
    f = g1(spark, sf).file_root
    c = protocol.with_cache(f, protocol.path_cache(f))
    return c.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_files"), F.count("cached").alias("n_hits"))


@query("u_bytes_scanned", w1("SELECT instance, CAST(sum(size) FILTER (NOT hit) AS BIGINT) AS scanned, CAST(sum(size) AS BIGINT) AS whole FROM hit GROUP BY instance"))
def u_bytes_scanned(spark, sf):
    f = g1(spark, sf).file_root
    c = protocol.with_cache(f, protocol.path_cache(f))
    return c.groupBy("instance").agg(long(F.sum(F.when(F.col("cached").isNull(), F.col("size"))), "scanned"), long(F.sum("size"), "whole"))


@query("u_batches", w1("SELECT instance, version, CAST(batch AS INTEGER) AS batch, count(*) AS n, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM (SELECT *, (row_number() OVER (PARTITION BY instance, version ORDER BY hash) - 1) // 50 AS batch FROM sent) GROUP BY ALL"))
def u_batches(spark, sf):
    b = protocol.batches(sent(spark, sf), [F.col("hash")])
    return b.groupBy(*KEYS, "batch").agg(F.count(F.lit(1)).alias("n"), long(F.sum("n_bytes"), "bytes"))


def zipped(spark, sf, name: str = "w1", chunker: str = "fixed") -> DataFrame:
    """(instance, version, batch, raw, zipped) of chunk batches in path order."""
    g = workload(spark, sf, name, chunker)
    s = sent(spark, sf, name, chunker).where("kind = 'chunk'").join(g.body.where("kind = 'chunk'").select("hash", "data"), "hash")
    first = g.file_root.join(encode.edges(g.body.where("kind = 'file'")).select(F.col("parent").alias("hash"), "child"), "hash").groupBy(*KEYS, F.col("child").alias("hash")).agg(F.min("path").alias("path")) if chunker in ("fixed", "lines") else None
    s = s.join(first, [*KEYS, "hash"], "left") if first is not None else s.withColumn("path", F.lit(""))
    b = protocol.batches(s, [F.col("path"), F.col("hash")]).withColumn("seq", F.concat(F.coalesce("path", F.lit("")), F.hex("hash")))
    return protocol.zipped(b.select(*KEYS, "batch", "seq", "data"))


@query("u_zipped")
def u_zipped(spark, sf):
    return zipped(spark, sf)


@query("u_retransmit", w1("SELECT instance, version, hash FROM sent WHERE hash LIKE '%f'"))
def u_retransmit(spark, sf):
    """First round when the nodes whose hash ends in f were corrupted on the way: their returned hashes differ."""
    s = sent(spark, sf)
    back = F.when(F.substring(F.hex("hash"), -1, 1) == "F", F.concat(F.lit(b"\x01"), F.unhex(F.md5("hash")))).otherwise(F.col("hash"))
    return protocol.retransmit(s, s.select(*KEYS, back.alias("hash")), KEYS).select(*KEYS, hex_of("hash").alias("hash"))


@query("u_restart", w1("""SELECT instance, version, CASE WHEN r <= floor(n * 0.7) THEN 'before' ELSE 'after' END AS part, count(*) AS n, CAST(sum(n_bytes) AS BIGINT) AS bytes
  FROM (SELECT *, row_number() OVER (PARTITION BY instance, version ORDER BY hash) AS r, count(*) OVER (PARTITION BY instance, version) AS n FROM sent) GROUP BY ALL"""))
def u_restart(spark, sf):
    return protocol.restart(sent(spark, sf), [F.col("hash")], 0.7)


def occurrences(spark, sf) -> DataFrame:
    """Chunks in traversal order, one row for each place they occur."""
    g = g1(spark, sf)
    e = encode.edges(g.body.where("kind = 'file'")).select(F.col("parent").alias("file"), "ordinal", F.col("child").alias("hash"))
    size = g.body.where("kind = 'chunk'").select("hash", (F.octet_length("data") + 5).cast("long").alias("n_bytes"))
    return g.file_root.select(*KEYS, "path", F.col("hash").alias("file")).join(e, "file").join(size, "hash").select(*KEYS, "path", "ordinal", "hash", "n_bytes")


OCC = "occ AS (SELECT f.instance, f.version, f.path, c.ordinal, c.hash, c.length + 5 AS n_bytes FROM files f JOIN chunk_node c USING (cid))"


@query("u_dup_bug", w1_more(OCC, """SELECT instance, version, CAST(sum(CASE WHEN i < f + 50 THEN 1 ELSE 0 END) AS BIGINT) AS n_bug, CAST(sum(CASE WHEN i < f + 50 THEN n_bytes END) AS BIGINT) AS bytes_bug,
  CAST(sum(CASE WHEN i = f THEN 1 ELSE 0 END) AS BIGINT) AS n_fixed, CAST(sum(CASE WHEN i = f THEN n_bytes END) AS BIGINT) AS bytes_fixed
  FROM (SELECT *, min(i) OVER (PARTITION BY instance, version, hash) AS f FROM (SELECT *, row_number() OVER (PARTITION BY instance, version ORDER BY path, ordinal) AS i FROM occ)) GROUP BY ALL"""))
def u_dup_bug(spark, sf):
    return protocol.duplicate_sends(occurrences(spark, sf), [F.col("path"), F.col("ordinal")], 50)


def queries() -> dict:
    from . import catalog_more  # noqa: F401

    return QUERIES


def oracle_sql() -> dict[str, str]:
    from . import catalog_more  # noqa: F401

    return ORACLES


__all__ = ["DataFrame", "baselines", "predict", "store", "with_times"]
