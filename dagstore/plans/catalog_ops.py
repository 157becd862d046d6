"""Relational operators and functions around the methods, each with a SQL twin, and streaming queries."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import linkmodel
from ..functions.chunking import PROFILES
from ..scratch import Scratch
from ..sources import snapshots
from ..streaming import streams
from . import sql
from .catalog import DOC_CONTENT, KEYS, g1, log, long, query, r6, w1
from .workloads import files


def table(spark, sf, name):
    return snapshots.table(spark, sf, name)


# ---------------------------------------------------------------- sources


@query("src_parquet", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 45 GROUP BY l_returnflag")
def src_parquet(spark, sf):
    return table(spark, sf, "lineitem").where("l_quantity > 45").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("src_csv", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def src_csv(spark, sf):
    """A table written as CSV and read back."""
    path = f"{Scratch(spark).root}/nation"
    n = table(spark, sf, "nation")
    n.write.option("header", True).csv(path)
    return spark.read.schema(n.schema).option("header", True).csv(path)


@query("src_json", "SELECT r_regionkey, r_name FROM region")
def src_json(spark, sf):
    path = f"{Scratch(spark).root}/region"
    r = table(spark, sf, "region")
    r.write.json(path)
    return spark.read.schema(r.schema).json(path)


@query("src_directory", "SELECT CAST(r_regionkey AS VARCHAR) AS name, CAST(octet_length(encode(r_name)) + 1 AS BIGINT) AS size FROM region")
def src_directory(spark, sf):
    """A real directory of files scanned as a tree."""
    path = f"{Scratch(spark).root}/tree"
    r = table(spark, sf, "region").select(F.col("r_regionkey").cast("string").alias("k"), F.col("r_name").alias("value"))
    r.repartition("k").write.partitionBy("k").text(path)
    d = snapshots.read_directory(spark, path, "*.txt")
    return d.select(F.regexp_extract("path", "/k=([^/]+)/", 1).alias("name"), "size").groupBy("name").agg(long(F.sum("size"), "size"))


@query("src_connector", sql.query(sql.versions(), select="SELECT instance, version, path, cid AS content FROM files WHERE instance = 3"))
def src_connector(spark, sf):
    """Snapshots read through the data source of the engine, the filter pushed to it where the session allows that."""
    from ..sources import datasource

    path = f"{Scratch(spark).root}/files"
    files(spark, sf).select(*KEYS, "path", F.col("content").cast("binary").alias("content")).write.partitionBy("instance").parquet(path)
    return datasource.read(spark, path).where("instance = 3").select("instance", "version", "path", F.md5("content").alias("content"))


@query("src_views", w1("SELECT h.instance, b.kind, count(DISTINCT e.parent) AS n_parents FROM root r JOIN held h USING (instance, version) JOIN body b ON b.hash = h.hash JOIN edge e ON e.child = b.hash WHERE r.version = 1 GROUP BY ALL"))
def src_views(spark, sf):
    """The graph's tables as views, asked in SQL: distinct parents of the nodes in first versions."""
    from .workloads import register_views

    register_views(spark, sf)
    return spark.sql("""SELECT h.instance, b.kind, count(DISTINCT e.parent) AS n_parents FROM dag_version_root r JOIN dag_held h USING (instance, version)
      JOIN dag_node b ON b.hash = h.hash JOIN dag_edge e ON e.child = b.hash WHERE r.version = 1 GROUP BY h.instance, b.kind""")


# ---------------------------------------------------------------- operators


@query("op_filter", sql.query(sql.versions(), select="SELECT instance, version, path FROM files WHERE regexp_matches(path, '/src1?[05]/') AND size BETWEEN 500 AND 2000 AND instance IN (1, 6)"))
def op_filter(spark, sf):
    f = files(spark, sf)
    return f.where(F.col("path").rlike("/src1?[05]/") & F.octet_length("content").between(500, 2000) & F.col("instance").isin(1, 6)).select(*KEYS, "path")


@query("op_join_inner", w1("SELECT f.path, f.version, c.hash FROM file_node f JOIN chunk_node c USING (cid) WHERE f.instance = 2"))
def op_join_inner(spark, sf):
    g = g1(spark, sf)
    e = g.body.where("kind = 'file'").select(F.col("hash"), F.explode("children").alias("child"))
    return g.file_root.where("instance = 2").hint("merge").join(e, "hash").select("path", "version", F.lower(F.hex("child")).alias("hash"))


@query("op_join_broadcast", sql.query(*sql.W1, sql.links(), select="SELECT instance, version, kbit_s FROM log JOIN link USING (instance)"))
def op_join_broadcast(spark, sf):
    return log(spark, sf).join(F.broadcast(linkmodel.links(spark)), "instance").select(*KEYS, "kbit_s")


@query("op_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def op_semi(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels").where("toxic = 1"), "doc_id", "left_semi")


@query("op_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL)")
def op_anti(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels"), "doc_id", "left_anti")


@query("op_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS left_n, b.n AS right_n FROM (SELECT lang AS k, count(*) AS n FROM documents GROUP BY lang) a FULL JOIN (SELECT role AS k, count(*) AS n FROM conversations GROUP BY role) b ON a.k = b.k")
def op_full_outer(spark, sf):
    a = table(spark, sf, "documents").groupBy(F.col("lang").alias("a")).agg(F.count(F.lit(1)).alias("left_n"))
    b = table(spark, sf, "conversations").groupBy(F.col("role").alias("b")).agg(F.count(F.lit(1)).alias("right_n"))
    return a.join(b, F.col("a") == F.col("b"), "full_outer").select(F.coalesce("a", "b").alias("k"), "left_n", "right_n")


@query("op_theta", "WITH v AS (SELECT unnest(range(1, 11)) AS v) SELECT v, count(*) AS n FROM v JOIN supplier ON s_nationkey BETWEEN v AND v + 2 GROUP BY v")
def op_theta(spark, sf):
    v = spark.range(1, 11).toDF("v")
    return table(spark, sf, "supplier").join(F.broadcast(v), F.col("s_nationkey").between(F.col("v"), F.col("v") + 2)).groupBy("v").agg(F.count(F.lit(1)).alias("n"))


@query("op_range_join", """WITH c AS (SELECT doc_id, i, i * 512 AS lo, least(i * 512 + 512, n) AS hi FROM (SELECT doc_id, n, unnest(range(0, CAST(ceil(n / 512.0) AS BIGINT))) AS i FROM (SELECT doc_id, octet_length(encode(coalesce(text, ''))) AS n FROM documents))),
e AS (SELECT doc_id, (doc_id * 7 + 13) % octet_length(encode(coalesce(text, ''))) AS at FROM documents WHERE text <> '') SELECT e.doc_id, c.i AS chunk FROM e JOIN c ON c.doc_id = e.doc_id AND e.at >= c.lo AND e.at < c.hi""")
def op_range_join(spark, sf):
    """The chunk that an edit offset falls in: offsets are binned, so the join is on (document, bin)."""
    n = F.octet_length(F.coalesce("text", F.lit("")).cast("binary")).cast("long")
    d = table(spark, sf, "documents").select("doc_id", n.alias("n")).where("n > 0")
    c = d.select("doc_id", F.explode(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / 512))).alias("i"), "n").select("doc_id", "i", (F.col("i") * 512).alias("lo"), F.least(F.col("i") * 512 + 512, "n").alias("hi"))
    c = c.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / 1024), F.floor((F.col("hi") - 1) / 1024))))
    e = d.select("doc_id", ((F.col("doc_id") * 7 + 13) % F.col("n")).alias("at")).withColumn("bin", F.floor(F.col("at") / 1024))
    return e.join(c, ["doc_id", "bin"]).where((F.col("at") >= F.col("lo")) & (F.col("at") < F.col("hi"))).select("doc_id", F.col("i").alias("chunk"))


@query("op_asof", """SELECT e.event_id, (SELECT p.event_id FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts, p.event_id) <= (e.ts, e.event_id) ORDER BY p.ts DESC, p.event_id DESC LIMIT 1) AS last_purchase FROM events e""")
def op_asof(spark, sf):
    """The latest purchase of the same user at each event: one window, no nested loop."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf, "events").select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(by).alias("last_purchase"))


@query("op_agg", "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, min(user_id) AS least FROM events GROUP BY event_type")
def op_agg(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"), r6(F.avg("value"), "mean"), F.min("user_id").alias("least"))


@query("op_distinct", w1("SELECT kind, count(DISTINCT hash) AS n, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM (SELECT DISTINCT kind, hash, n_bytes FROM held) GROUP BY kind"))
def op_distinct(spark, sf):
    return g1(spark, sf).node.select("kind", "hash", "n_bytes").distinct().groupBy("kind").agg(F.count(F.lit(1)).alias("n"), long(F.sum("n_bytes"), "bytes"))


GROUPS = "SELECT lang, source, CAST(grouping(lang) AS INTEGER) AS g1, CAST(grouping(source) AS INTEGER) AS g2, count(*) AS n FROM documents GROUP BY "


def grouped(df):
    return df.agg(F.grouping("lang").cast("int").alias("g1"), F.grouping("source").cast("int").alias("g2"), F.count(F.lit(1)).alias("n"))


@query("op_rollup", GROUPS + "ROLLUP (lang, source)")
def op_rollup(spark, sf):
    return grouped(table(spark, sf, "documents").rollup("lang", "source"))


@query("op_cube", GROUPS + "CUBE (lang, source)")
def op_cube(spark, sf):
    return grouped(table(spark, sf, "documents").cube("lang", "source"))


@query("op_grouping_sets", GROUPS + "GROUPING SETS ((lang), (source))")
def op_grouping_sets(spark, sf):
    return grouped(table(spark, sf, "documents").groupingSets([[F.col("lang")], [F.col("source")]], "lang", "source"))


@query("op_pivot", "SELECT user_id % 10 AS u, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def op_pivot(spark, sf):
    e = table(spark, sf, "events").withColumn("u", F.col("user_id") % 10)
    return e.groupBy("u").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_unpivot", w1("SELECT instance, version, 'n_nodes' AS what, n_nodes AS n FROM log UNION ALL SELECT instance, version, 'n_sent', n_sent FROM log"))
def op_unpivot(spark, sf):
    return log(spark, sf).unpivot(KEYS, ["n_nodes", "n_sent"], "what", "n")


@query("op_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def op_rank(spark, sf):
    by = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return table(spark, sf, "customer").select("c_custkey", *(f.over(by).cast("long").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "q"))))


@query("op_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_id) OVER w AS first, last_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_lag(spark, sf):
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = by.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.lag("event_type").over(by).alias("before"), F.lead("event_type").over(by).alias("after"), F.first("event_id").over(whole).alias("first"), F.last("event_id").over(whole).alias("last"))


@query("op_frames", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 4) AS rows_sum, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day_count FROM events")
def op_frames(spark, sf):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    time = Window.partitionBy("user_id").orderBy("_s").rangeBetween(-86400, 0)
    e = table(spark, sf, "events").withColumn("_s", F.unix_seconds(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.round(F.sum("value").over(rows), 4).alias("rows_sum"), F.count(F.lit(1)).over(time).alias("day_count"))


@query("op_topk", w1("SELECT hash, n_bytes FROM (SELECT DISTINCT hash, n_bytes FROM held) ORDER BY n_bytes DESC, hash LIMIT 20"))
def op_topk(spark, sf):
    return g1(spark, sf).node.select(F.lower(F.hex("hash")).alias("hash"), "n_bytes").distinct().orderBy(F.desc("n_bytes"), "hash").limit(20)


@query("op_topk_group", "SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3")
def op_topk_group(spark, sf):
    by = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return table(spark, sf, "documents").withColumn("r", F.row_number().over(by)).where("r <= 3").select("lang", "doc_id")


SETS = "WITH a AS (SELECT l_suppkey % 7 AS k FROM lineitem WHERE l_returnflag = 'A'), b AS (SELECT l_suppkey % 9 AS k FROM lineitem WHERE l_returnflag = 'R') "


@query("op_setops", SETS + "SELECT 'union' AS op, count(*) AS n FROM (SELECT k FROM a UNION SELECT k FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT k FROM a INTERSECT SELECT k FROM b) UNION ALL SELECT 'intersect all', count(*) FROM (SELECT k FROM a INTERSECT ALL SELECT k FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT k FROM b EXCEPT SELECT k FROM a) UNION ALL SELECT 'except all', count(*) FROM (SELECT k FROM b EXCEPT ALL SELECT k FROM a)")
def op_setops(spark, sf):
    li = table(spark, sf, "lineitem")
    a, b = li.where("l_returnflag = 'A'").select((F.col("l_suppkey") % 7).alias("k")), li.where("l_returnflag = 'R'").select((F.col("l_suppkey") % 9).alias("k"))
    made = {"union": a.union(b).distinct(), "intersect": a.intersect(b), "intersect all": a.intersectAll(b), "except": b.subtract(a), "except all": b.exceptAll(a)}
    out = None
    for name, d in made.items():
        part = d.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("op"), "n")
        out = part if out is None else out.unionByName(part)
    return out


SUB = "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 40) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)"


@query("op_subquery", SUB)
def op_subquery(spark, sf):
    for t in ("orders", "lineitem", "customer"):
        table(spark, sf, t).createOrReplaceTempView(f"dag_{t}")
    return spark.sql(SUB.replace("FROM orders", "FROM dag_orders").replace("FROM lineitem", "FROM dag_lineitem").replace("FROM customer", "FROM dag_customer"))


@query("op_recursive", "WITH RECURSIVE d AS (SELECT doc_id, doc_id AS x, 0 AS k FROM documents UNION ALL SELECT doc_id, x // 2, k + 1 FROM d WHERE x > 0) SELECT doc_id, CAST(max(k) AS INTEGER) AS steps FROM d GROUP BY doc_id")
def op_recursive(spark, sf):
    """Steps of halving until nothing is left. The recursion gives the least number that takes k steps: 63 rows for whatever table, since Spark ends a recursion at a million rows."""
    least = spark.sql("WITH RECURSIVE p(k, least) AS (SELECT 1, 1L UNION ALL SELECT k + 1, least * 2 FROM p WHERE k < 63) SELECT k, least FROM p")
    d = table(spark, sf, "documents").select("doc_id")
    d = d.join(F.broadcast(least), F.expr("doc_id >= least AND doc_id div 2 < least"), "left")
    return d.groupBy("doc_id").agg(F.coalesce(F.max("k"), F.lit(0)).alias("steps"))


@query("op_hash_sample", w1("SELECT kind, count(*) AS n, CAST(sum(n_bytes) * 16 AS BIGINT) AS estimate FROM (SELECT DISTINCT kind, hash, n_bytes FROM held) WHERE substr(hash, 3, 1) = '5' GROUP BY kind"))
def op_hash_sample(spark, sf):
    """Bytes of distinct nodes estimated from a sixteenth, chosen by the nodes' own hashes."""
    n = g1(spark, sf).node.select("kind", "hash", "n_bytes").distinct().where(F.substring(F.hex("hash"), 3, 1) == "5")
    return n.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), long(F.sum("n_bytes") * 16, "estimate"))


@query("op_approx", w1("SELECT instance, count(DISTINCT hash) AS nodes, true AS counted_well, true AS sketched_well, true AS median_well FROM held GROUP BY instance"))
def op_approx(spark, sf):
    """Approximate against exact: distinct nodes by two kinds of sketch within 10 %, a median that at most 51 % of the nodes lie on either side of."""
    n = g1(spark, sf).node
    near = lambda c: F.abs(c - F.col("nodes")) <= 0.1 * F.col("nodes")
    per = n.groupBy("instance").agg(F.approx_count_distinct("hash", 0.02).alias("a"), F.count_distinct("hash").alias("nodes"), F.hll_sketch_estimate(F.hll_sketch_agg("hash")).alias("s"), F.percentile_approx("n_bytes", 0.5, 1000).alias("m"))
    side = n.join(F.broadcast(per.select("instance", "m")), "instance").groupBy("instance").agg(F.avg((F.col("n_bytes") < F.col("m")).cast("int")).alias("lo"), F.avg((F.col("n_bytes") > F.col("m")).cast("int")).alias("hi"))
    return per.join(side, "instance").select("instance", "nodes", near(F.col("a")).alias("counted_well"), near(F.col("s")).alias("sketched_well"), ((F.col("lo") <= 0.51) & (F.col("hi") <= 0.51)).alias("median_well"))


@query("op_lateral", sql.query(sql.cdc_chunks(PROFILES["lab"], DOC_CONTENT), select="SELECT cid AS doc_id, CAST(ordinal AS INTEGER) AS ordinal, CAST(length AS INTEGER) AS length FROM chunk_node"))
def op_lateral(spark, sf):
    """Files to their content-defined chunks by a lateral call of a table function."""
    from ..functions import sqlfuncs

    sqlfuncs.register(spark)
    table(spark, sf, "documents").createOrReplaceTempView("dag_documents")
    return spark.sql("SELECT doc_id, c.ordinal, c.length FROM dag_documents, LATERAL chunk_bytes(CAST(text AS BINARY), 'lab') c WHERE text IS NOT NULL")


@query("fn_udf_cuts")
def fn_udf_cuts(spark, sf):
    """Cut points, compressed size and delta size as functions."""
    from ..functions import sqlfuncs

    sqlfuncs.register(spark)
    table(spark, sf, "documents").createOrReplaceTempView("dag_documents")
    return spark.sql("SELECT doc_id, cut_points(CAST(text AS BINARY), 'lab') AS cuts, gzip_size(CAST(text AS BINARY)) AS zipped, delta_size(CAST(text AS BINARY), CAST(upper(text) AS BINARY), 64) AS delta FROM dag_documents")


# ---------------------------------------------------------------- functions


@query("fn_string", """SELECT page_id, split_part(url, '/', 3) AS host, substring(url, 1, 10) AS head, position('/' IN url) AS slash, regexp_extract(url, '([a-z]+)\\.example', 1) AS name, regexp_replace(url, '[0-9]+', '#', 'g') AS masked,
lower(url) AS low, lpad(CAST(page_id AS VARCHAR), 8, '0') AS padded, length(url) AS chars, octet_length(encode(html)) AS bytes, concat_ws('-', 'a', CAST(page_id AS VARCHAR)) AS joined FROM pages""")
def fn_string(spark, sf):
    u = F.col("url")
    return table(spark, sf, "pages").select(
        "page_id", F.split_part(u, F.lit("/"), F.lit(3)).alias("host"), F.substring(u, 1, 10).alias("head"), long(F.instr(u, "/"), "slash"), F.regexp_extract(u, "([a-z]+)\\.example", 1).alias("name"),
        F.regexp_replace(u, "[0-9]+", "#").alias("masked"), F.lower(u).alias("low"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"), long(F.length(u), "chars"), long(F.octet_length("html"), "bytes"),
        F.concat_ws("-", F.lit("a"), F.col("page_id").cast("string")).alias("joined"),
    )


@query("fn_hash", "SELECT doc_id, md5(text) AS m, sha1(text) AS s1, sha256(text) AS s2, hex(encode(source)) AS h, base64(encode(source)) AS b, decode(unhex(hex(encode(lang)))) AS back FROM documents WHERE text IS NOT NULL")
def fn_hash(spark, sf):
    d = table(spark, sf, "documents").where("text is not null")
    return d.select("doc_id", F.md5("text").alias("m"), F.sha1("text").alias("s1"), F.sha2("text", 256).alias("s2"), F.hex(F.col("source").cast("binary")).alias("h"), F.base64(F.col("source").cast("binary")).alias("b"), F.unhex(F.hex(F.col("lang").cast("binary"))).cast("string").alias("back"))


@query("fn_math", "SELECT event_id, ((user_id - 50) % 7 + 7) % 7 AS pm, CAST(floor(value) AS BIGINT) AS fl, CAST(ceil(value) AS BIGINT) AS ce, round(ln(value + 1), 6) AS lg, round(pow(value, 2), 4) AS sq, least(user_id, 20) AS le, greatest(user_id, 20) AS gr, user_id & 6 AS band, xor(user_id, 5) AS bx FROM events WHERE value IS NOT NULL")
def fn_math(spark, sf):
    e, u, v = table(spark, sf, "events").where("value is not null"), F.col("user_id"), F.col("value")
    return e.select("event_id", F.pmod(u - 50, F.lit(7)).alias("pm"), long(F.floor(v), "fl"), long(F.ceil(v), "ce"), r6(F.log(v + 1), "lg"), F.round(F.pow(v, F.lit(2)), 4).alias("sq"), F.least(u, F.lit(20)).alias("le"), F.greatest(u, F.lit(20)).alias("gr"), u.bitwiseAND(6).alias("band"), u.bitwiseXOR(5).alias("bx"))


@query("fn_date", "SELECT event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days, epoch_us(ts) AS micros, strftime(ts + INTERVAL 90 MINUTE, '%Y-%m-%d %H:%M') AS later FROM events")
def fn_date(spark, sf):
    t = F.col("ts").cast("timestamp")
    later = t + F.make_interval(hours=F.lit(1), mins=F.lit(30))
    return table(spark, sf, "events").select("event_id", F.date_format(F.date_trunc("hour", t), "yyyy-MM-dd HH:mm:ss").alias("hour"), long(F.datediff(t, F.lit("2024-01-01").cast("date")), "days"), F.unix_micros(t).alias("micros"), F.date_format(later, "yyyy-MM-dd HH:mm").alias("later"))


@query("fn_array", """SELECT vec_id, CAST(list_sum([CAST(round(x * 1000) AS BIGINT) FOR x IN embedding[1:4]]) AS BIGINT) AS s, len([x FOR x IN embedding IF x > 0]) AS positive, CAST(round(embedding[1] * 1000) AS BIGINT) AS first, len(embedding) AS n FROM embeddings""")
def fn_array(spark, sf):
    milli = lambda x: F.round(x * 1000).cast("long")
    e = F.col("embedding")
    total = F.aggregate(F.transform(F.slice(e, 1, 4), milli), F.lit(0).cast("long"), lambda a, x: a + x)
    return table(spark, sf, "embeddings").select("vec_id", total.alias("s"), long(F.size(F.filter(e, lambda x: x > 0)), "positive"), milli(F.element_at(e, 1)).alias("first"), long(F.size(e), "n"))


@query("fn_map", "SELECT lang, CAST(count(*) FILTER (source = 'src0') AS BIGINT) AS src0, count(DISTINCT source) AS n_sources FROM documents GROUP BY lang")
def fn_map(spark, sf):
    d = table(spark, sf, "documents").groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n")).where("source is not null")
    m = d.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    one = F.coalesce(F.element_at(F.map_filter("m", lambda k, v: v > 0), "src0"), F.lit(0))
    return m.select("lang", long(one, "src0"), long(F.size(F.map_keys(F.transform_values("m", lambda k, v: v + 1))), "n_sources"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, sf):
    e = table(spark, sf, "events")
    parsed = F.from_json("props", "k bigint")["k"]
    return e.select("event_id", F.coalesce(parsed, F.get_json_object("props", "$.k").cast("long")).alias("k"))


@query("fn_cond", "SELECT doc_id, CASE WHEN n_chars > 5000 THEN 'long' WHEN n_chars > 1000 THEN 'middle' ELSE 'short' END AS size, coalesce(nullif(lang, 'en'), 'other') AS l, CASE WHEN doc_id % 3 = 0 THEN NULL ELSE n_chars // (doc_id % 3) END AS q, TRY_CAST(substr(source, 4) AS BIGINT) AS s FROM documents")
def fn_cond(spark, sf):
    d, n, k = table(spark, sf, "documents"), F.col("n_chars"), F.col("doc_id") % 3
    size = F.when(n > 5000, "long").when(n > 1000, "middle").otherwise("short")
    return d.select("doc_id", size.alias("size"), F.coalesce(F.nullif(F.col("lang"), F.lit("en")), F.lit("other")).alias("l"), long(F.floor(F.try_divide(n, k)), "q"), F.substring("source", 4, 9).try_cast("long").alias("s"))


# ---------------------------------------------------------------- streams


@query("st_tumbling", "SELECT epoch_us(time_bucket(INTERVAL '1 day', ts)) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def st_tumbling(spark, sf):
    d = streams.run_to_end(spark, streams.windowed(streams.events(spark, sf), "1 day"), Scratch(spark))
    return d.select(F.unix_micros("window.start").alias("start"), "event_type", "n")


@query("st_sliding", "SELECT start, event_type, count(*) AS n FROM (SELECT event_type, epoch_us(time_bucket(INTERVAL '12 hours', ts)) - unnest([0, 43200000000]) AS start FROM events) GROUP BY ALL")
def st_sliding(spark, sf):
    d = streams.run_to_end(spark, streams.windowed(streams.events(spark, sf), "1 day", "12 hours"), Scratch(spark))
    return d.select(F.unix_micros("window.start").alias("start"), "event_type", "n")


@query("st_session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events),
h AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM h GROUP BY user_id, k""")
def st_session(spark, sf):
    d = streams.run_to_end(spark, streams.sessions(streams.events(spark, sf), "6 hours"), Scratch(spark))
    return d.select("user_id", F.unix_micros("session.start").alias("start"), "n")


@query("st_dedup", "SELECT DISTINCT '01' || md5(unhex('0100000000' || hex(encode(concat_ws('|', CAST(user_id AS VARCHAR), event_type))))) AS hash FROM events")
def st_dedup(spark, sf):
    """Chunks of a feed, each let through once within the watermark; here the whole feed is one batch."""
    return streams.run_to_end(spark, streams.deduplicated(streams.events(spark, sf)), Scratch(spark), "append").select("hash")


@query("st_trickle", """WITH l AS (SELECT event_id % 4 AS batch, user_id, CAST(ts AS DATE) AS d, concat_ws('|', CAST(event_id AS VARCHAR), strftime(ts, '%Y-%m-%d %H:%M:%S'), event_type) AS line FROM events),
n AS (SELECT batch, string_agg(line, chr(10) ORDER BY line) AS data FROM l GROUP BY batch, user_id, d), f AS (SELECT data, min(batch) AS batch FROM n GROUP BY data)
SELECT b.batch, count(f.data) AS added, CAST(0 AS BIGINT) AS again FROM (SELECT DISTINCT batch FROM l) b LEFT JOIN f USING (batch) GROUP BY b.batch""")
def st_trickle(spark, sf):
    """The change feed uploaded batch by batch: what each batch added to the store."""
    return streams.trickle(spark, sf, Scratch(spark))


@query("st_lifecycle", """SELECT event_id, user_id, CAST(errors AS INTEGER) AS restarts, coalesce(last = 'click', false) AS refused FROM (
  SELECT *, count(*) FILTER (event_type = 'error') OVER w AS errors, last_value(CASE WHEN event_type IN ('click', 'purchase', 'error') THEN event_type END IGNORE NULLS) OVER w AS last
  FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) WHERE event_type = 'click'""")
def st_lifecycle(spark, sf):
    """Restart counters and the one-upload lock as keyed state."""
    return streams.run_to_end(spark, streams.lifecycle(streams.events(spark, sf)), Scratch(spark), "append")


@query("st_join", "SELECT a.user_id, a.event_id AS start_id, b.event_id AS end_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def st_join(spark, sf):
    """Starts and ends of uploads matched within an hour of each other."""
    return streams.run_to_end(spark, streams.matched(streams.events(spark, sf), streams.events(spark, sf)), Scratch(spark), "append")


@query("st_static", "SELECT event_id, user_id % 2 = 0 AS held FROM events")
def st_static(spark, sf):
    """A feed against the index of a store that holds the nodes of even users."""
    from ..functions.serde import node_hash
    from ..operators.store import GraphStore

    scratch = Scratch(spark)
    st = GraphStore(spark, f"{scratch.root}/store")
    data = F.concat_ws("|", F.col("user_id").cast("string"), "event_type").cast("binary")
    even = table(spark, sf, "events").where("user_id % 2 = 0").select(data.alias("data")).distinct()
    st.put(even.select(node_hash("chunk", None, F.col("data")).alias("hash"), F.lit("chunk").alias("kind"), F.array().cast("array<binary>").alias("children"), "data"))
    return streams.run_to_end(spark, streams.with_index(streams.events(spark, sf), st.index), scratch, "append")


@query("st_late", """WITH b AS (SELECT date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS day, event_id % 4 AS batch FROM events), m AS (SELECT batch, max(day) AS last FROM b GROUP BY batch),
s AS (SELECT b.*, (SELECT max(last) FROM m WHERE m.batch < b.batch) AS seen FROM b), v AS (SELECT CASE WHEN seen IS NOT NULL AND day < seen - 2 THEN seen ELSE day END AS version, seen IS NOT NULL AND day < seen - 2 AS late FROM s)
SELECT CAST(version AS INTEGER) AS version, count(*) AS n, count(*) FILTER (late) AS n_late FROM v GROUP BY version""")
def st_late(spark, sf):
    """Edits that arrive after their version was closed go to the next open one."""
    scratch = Scratch(spark)
    return streams.daily_versions(streams.arriving(spark, sf, scratch, F.col("event_id") % 4), scratch)
