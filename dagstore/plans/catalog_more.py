"""Queries of the store, baselines, measures, workloads, relational operators and functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import linkmodel, measures
from ..functions.chunking import PROFILES
from ..functions.serde import hex_of
from ..operators import baselines, encode, graph, lifecycle, protocol, store
from ..scratch import Scratch
from ..sources import snapshots
from . import sql
from .catalog import KEYS, OCC, ORACLES, QUERIES, REACH, SIZED, edge, flagship, g1, log, long, occurrences, query, r6, ratios, reached, sent, tops, w1, w1_more, zipped
from .workloads import files
from .workloads import graph as workload

# ---------------------------------------------------------------- store

E_CTE = "e AS MATERIALIZED (SELECT DISTINCT parent, child FROM edge)"


@query("k_put", w1("SELECT kind, count(DISTINCT hash) AS n FROM held GROUP BY kind"))
def k_put(spark, sf):
    """Every node of all versions put twice into a store on disk: each is kept once."""
    st = store.GraphStore(spark, Scratch(spark).root)
    st.put(g1(spark, sf).body)
    st.put(g1(spark, sf).body)
    return st.index.groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


@query("k_get", w1("SELECT DISTINCT hash, kind, data FROM body WHERE hash LIKE '017%'"))
def k_get(spark, sf):
    st = store.GraphStore(spark, Scratch(spark).root)
    st.put(g1(spark, sf).body)
    asked = g1(spark, sf).body.where(F.hex("hash").startswith("017")).select("hash")
    return st.get(asked).select(hex_of("hash").alias("hash"), "kind", hex_of("data").alias("data"))


@query("k_has", w1("SELECT DISTINCT hash, hash LIKE '%0' OR hash LIKE '%1' AS held FROM body"))
def k_has(spark, sf):
    """Asked for every node, a store that holds only those whose hash ends in 0 or 1."""
    st = store.GraphStore(spark, Scratch(spark).root)
    st.put(g1(spark, sf).body.where(F.substring(F.hex("hash"), -1, 1).isin("0", "1")))
    return st.has(g1(spark, sf).body.select("hash")).select(hex_of("hash").alias("hash"), "held")


def filled(spark, sf, nodes=None, versions=True) -> store.GraphStore:
    """A store on disk with all nodes of the evolving tree (or the given ones) and its versions recorded."""
    st = store.GraphStore(spark, Scratch(spark).root)
    st.put(g1(spark, sf).body if nodes is None else nodes)
    if versions:
        st.record(recorded(spark, sf))
    return st


def recorded(spark, sf):
    owner = F.when(F.col("instance") <= 5, "first").otherwise("second")
    return g1(spark, sf).root.select(*KEYS, F.concat(F.lit("v"), "version").alias("name"), "root_hash", owner.alias("owner"))


@query("k_has_graph", w1_more(E_CTE + ", lost AS (SELECT hash FROM body WHERE kind = 'chunk' AND hash LIKE '%00'), bad AS (SELECT hash FROM lost UNION SELECT e.parent FROM bad JOIN e ON e.child = bad.hash)", "SELECT instance, version, root_hash NOT IN (SELECT hash FROM bad) AS complete FROM root"))
def k_has_graph(spark, sf):
    """Roots whose graph is whole in a store that never got the chunks ending in a zero byte."""
    body = g1(spark, sf).body
    st = filled(spark, sf, body.where(~((F.col("kind") == "chunk") & (F.substring(F.hex("hash"), -2, 2) == "00"))), versions=False)
    roots = g1(spark, sf).root.select(*KEYS, F.col("root_hash").alias("root"))
    return roots.join(st.has_graph(roots), "root").select(*KEYS, "complete")


@query("k_size", w1_more(REACH + ", " + SIZED, "SELECT root, count(*) AS n_nodes, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM under JOIN b USING (hash) GROUP BY root"))
def k_size(spark, sf):
    """The store's own answer to the size of the graph under each root."""
    out = filled(spark, sf, versions=False).size(g1(spark, sf).root.select(F.col("root_hash").alias("root")))
    return out.select(hex_of("root").alias("root"), "n_nodes", "n_bytes")


@query("k_versions", w1("SELECT instance, count(*) AS n, max(version) AS last FROM root GROUP BY instance"))
def k_versions(spark, sf):
    return filled(spark, sf).versions().groupBy("instance").agg(F.count(F.lit(1)).alias("n"), F.max("version").alias("last"))


@query("k_refcounts", w1("SELECT hash, count(*) AS refs FROM (SELECT child AS hash FROM edge UNION ALL SELECT root_hash FROM root) GROUP BY hash"))
def k_refcounts(spark, sf):
    """Reference counts that the store kept while nodes were put and versions recorded."""
    return filled(spark, sf).refs.select(hex_of("hash").alias("hash"), "refs")


KEPT = E_CTE + ", keep AS (SELECT root_hash AS hash FROM root WHERE version > 1), alive AS (SELECT hash FROM keep UNION SELECT e.child FROM alive a JOIN e ON e.parent = a.hash)"


@query("k_release", w1_more(KEPT, "SELECT hash FROM body EXCEPT SELECT hash FROM alive"))
def k_release(spark, sf):
    """Nodes that go by reference counts when every first version is deleted."""
    st = filled(spark, sf)
    every = Scratch(spark).save(st.index.select("hash"), "before")
    st.delete("version = 1")
    return every.join(st.index.select("hash"), "hash", "left_anti").select(hex_of("hash").alias("hash"))


@query("k_delete", w1("SELECT instance, count(*) AS n_left FROM root WHERE version > 1 GROUP BY instance"))
def k_delete(spark, sf):
    """Versions that a store lists after every first one was deleted."""
    st = filled(spark, sf)
    st.delete("version = 1")
    return st.versions().groupBy("instance").agg(F.count(F.lit(1)).alias("n_left"))


@query("k_live", w1_more(KEPT, "SELECT hash FROM alive"))
def k_live(spark, sf):
    keep = g1(spark, sf).root.where("version > 1").select(F.col("root_hash").alias("hash"))
    return store.live(edge(spark, sf), keep, Scratch(spark)).select(hex_of("hash").alias("hash"))


@query("k_compact", w1_more(KEPT, "SELECT count(*) AS n_left, count(*) AS n_payloads FROM alive WHERE hash IN (SELECT hash FROM body)"))
def k_compact(spark, sf):
    """What a store on disk holds after first versions are deleted and space is reclaimed."""
    st = filled(spark, sf)
    st.delete("version = 1")
    st.compact()
    return st.index.agg(F.count(F.lit(1)).alias("n_left")).join(st.data.agg(F.count(F.lit(1)).alias("n_payloads")))


@query("k_partial", w1("SELECT instance, version, count(*) AS n_roots FROM lang_dir_node GROUP BY ALL"))
def k_partial(spark, sf):
    """Versions recorded with the language directories for roots: as many roots as there are languages."""
    g = g1(spark, sf)
    st = filled(spark, sf, g.body.join(g.root.select(F.col("root_hash").alias("hash")), "hash", "left_anti"), versions=False)
    parts = recorded(spark, sf).join(edge(spark, sf), F.col("root_hash") == F.col("parent")).select(*KEYS, "name", F.col("child").alias("root_hash"), "owner")
    st.record(parts)
    return st.versions().groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_roots"))


@query("k_extract", sql.query(sql.versions(), select="SELECT instance, version, path, md5(text) AS content FROM files"))
def k_extract(spark, sf):
    """Every version of every instance rebuilt from its root."""
    g = g1(spark, sf)
    roots = g.root.select(F.concat_ws(".", "instance", "version").alias("version"), F.col("root_hash").alias("hash"))
    out = store.extract(g.body, roots, Scratch(spark))
    part = lambda k: F.split_part("version", F.lit("."), F.lit(k)).cast("int")
    return out.select(part(1).alias("instance"), part(2).alias("version"), "path", F.md5("content").alias("content"))


@query("k_lazy", sql.query(sql.versions(), select="SELECT version, path, md5(text) AS content FROM files WHERE path LIKE '/en/src4/%'"))
def k_lazy(spark, sf):
    """One directory of every version of every instance, without entering the others."""
    g = g1(spark, sf)
    roots = g.root.select(F.concat_ws(".", "instance", "version").alias("version"), F.col("root_hash").alias("hash"))
    out = store.extract(g.body, roots, Scratch(spark), "/en/src4/")
    return out.select(F.split_part("version", F.lit("."), F.lit(2)).cast("int").alias("version"), "path", F.md5("content").alias("content"))


USES = "uses AS (SELECT instance, version, max(stamp) * 10 + version AS last_used, CAST(sum(size) AS BIGINT) AS bytes FROM files GROUP BY instance, version)"


def uses(spark, sf):
    f = files(spark, sf).groupBy(*KEYS).agg(((F.unix_seconds(F.max("mtime")) - 1704067200) / 86400).cast("long").alias("_s"), long(F.sum(F.octet_length("content")), "bytes"))
    return f.select(*KEYS, (F.col("_s") * 10 + F.col("version")).alias("last_used"), "bytes")


@query("k_cache", sql.query(sql.versions(), USES, select="SELECT instance, version, CAST(sum(bytes) OVER w AS BIGINT) AS running, sum(bytes) OVER w <= 500000 AS keep FROM uses WINDOW w AS (PARTITION BY instance ORDER BY last_used DESC, version DESC ROWS UNBOUNDED PRECEDING)"))
def k_cache(spark, sf):
    return lifecycle.cache_plan(uses(spark, sf), F.lit(500000)).select(*KEYS, long(F.col("running"), "running"), "keep")


@query("k_quota", sql.query(sql.versions(), USES, select="SELECT instance, CAST(sum(bytes) AS BIGINT) AS used, CAST(greatest(sum(bytes) - 1000000, 0) AS BIGINT) AS over FROM uses GROUP BY instance"))
def k_quota(spark, sf):
    return lifecycle.over_quota(uses(spark, sf), F.lit(1000000))


LIFE = "ev AS (SELECT user_id % 10 + 1 AS instance, user_id AS version, ts, event_id, CASE event_type WHEN 'signup' THEN 'created' WHEN 'click' THEN 'transferred' WHEN 'view' THEN 'archived' WHEN 'purchase' THEN 'restored' ELSE 'dropped' END AS event FROM events)"


def life(spark, sf):
    e = snapshots.table(spark, sf, "events")
    names = {"signup": "created", "click": "transferred", "view": "archived", "purchase": "restored"}
    event = F.lit("dropped")
    for k, v in names.items():
        event = F.when(F.col("event_type") == k, v).otherwise(event)
    return e.select((F.col("user_id") % 10 + 1).alias("instance"), F.col("user_id").alias("version"), "ts", "event_id", event.alias("event"))


@query("k_lifecycle", "WITH " + LIFE + """, s AS (SELECT *, lag(event) OVER (PARTITION BY instance, version ORDER BY ts, event_id) AS before FROM ev)
SELECT instance, version, max_by(event, (ts, event_id)) AS state, CAST(count(*) FILTER (NOT CASE WHEN before IS NULL THEN event = 'created' ELSE before || '>' || event IN ('created>transferred', 'transferred>archived', 'archived>restored', 'restored>dropped', 'dropped>removed') END) AS BIGINT) AS n_illegal, count(*) AS n_events FROM s GROUP BY ALL""")
def k_lifecycle(spark, sf):
    return lifecycle.state(life(spark, sf), KEYS, ["ts", "event_id"])


@query("k_concurrent", """WITH j AS (SELECT event_id % 7 AS version, epoch_us(ts) AS a, epoch_us(ts) + CAST(floor(value * 60000000) AS BIGINT) AS b FROM events WHERE value IS NOT NULL),
s AS (SELECT version, t, d, sum(d) AS s FROM (SELECT version, a AS t, 1 AS d FROM j UNION ALL SELECT version, b, -1 FROM j) GROUP BY ALL), r AS (SELECT version, sum(s) OVER (PARTITION BY version ORDER BY t, d ROWS UNBOUNDED PRECEDING) AS n FROM s) SELECT version, CAST(max(n) AS BIGINT) AS most FROM r GROUP BY version""")
def k_concurrent(spark, sf):
    e = snapshots.table(spark, sf, "events").where("value is not null")
    a = F.unix_micros(F.col("ts").cast("timestamp"))
    return lifecycle.max_concurrent(e.select((F.col("event_id") % 7).alias("version"), a.alias("started"), (a + F.floor(F.col("value") * 60000000).cast("long")).alias("ended")), ["version"])


@query("k_multiuser", w1_more(E_CTE + """, start AS (SELECT CASE WHEN instance <= 5 THEN 'first' ELSE 'second' END AS owner, root_hash AS hash FROM root),
under AS (SELECT owner, hash FROM start UNION SELECT u.owner, e.child FROM under u JOIN e ON e.parent = u.hash), b AS (SELECT hash, 5 + 17 * n_children + length(data) // 2 AS n_bytes FROM body)""",
    "SELECT owner, count(*) AS n_nodes, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM under JOIN b USING (hash) GROUP BY owner"))
def k_multiuser(spark, sf):
    """One store shared by two owners: what each one's versions hold."""
    return filled(spark, sf).usage_by_owner()


@query("u_finalize", w1("SELECT instance, version, root_hash, true AS complete FROM root"))
def u_finalize(spark, sf):
    """Versions are recorded only when complete: first without a chunk of each file, which the store refuses, then with all."""
    g = g1(spark, sf)
    st = filled(spark, sf, g.body.where("kind <> 'chunk'"), versions=False)
    try:
        st.record(recorded(spark, sf))
        refused = False
    except ValueError:
        refused = True
    st.put(g.body)
    st.record(recorded(spark, sf))
    return st.versions().select(*KEYS, hex_of("root_hash").alias("root_hash"), F.lit(refused).alias("complete"))


@query("u_staging", w1("SELECT i.instance, count(*) AS n FROM (SELECT DISTINCT instance, hash FROM held WHERE instance IN (4, 5)) i WHERE NOT (hash LIKE '%0') AND NOT (hash IN (SELECT hash FROM held WHERE instance = 4 AND i.instance = 5)) GROUP BY i.instance"))
def u_staging(spark, sf):
    """What is left to send of two instances whose uploads broke off after the nodes whose hash ends in 0: these are staged and count as stored."""
    g = g1(spark, sf)
    st, out = store.GraphStore(spark, Scratch(spark).root), []
    for instance in (4, 5):
        nodes = Scratch(spark).save(g.body.join(g.node.where(F.col("instance") == instance).select("hash").distinct(), "hash", "left_semi"), "nodes")
        st.begin(instance)
        st.put(nodes.where(F.substring(F.hex("hash"), -1, 1) == "0"), instance)
        st.end(instance)
        st.collect()  # spares what is staged
        st.begin(instance)
        out.append((instance, st.put(nodes, instance)))
        st.end(instance)
    return spark.createDataFrame(out, "instance int, n long")


@query("u_multi_source", w1("SELECT instance, version, count(DISTINCT hash) AS n FROM held GROUP BY ALL"))
def u_multi_source(spark, sf):
    """Versions assembled in a store from two overlapping sources, children before or after their parents: the nodes under each root."""
    g = g1(spark, sf)
    last = F.substring(F.hex("hash"), -1, 1)
    st = filled(spark, sf, g.body.where(last > "5"), versions=False)
    st.put(g.body.where(last < "A"))
    st.record(recorded(spark, sf))
    root = st.versions().select(*KEYS, F.col("root_hash").alias("root"))
    return root.join(st.size(root), "root").select(*KEYS, F.col("n_nodes").alias("n"))


ORDERS = {"parents first": "CASE kind WHEN 'dir' THEN 0 WHEN 'file' THEN 1 WHEN 'list' THEN 2 ELSE 3 END, hash", "children first": "CASE kind WHEN 'dir' THEN 3 WHEN 'file' THEN 2 WHEN 'list' THEN 1 ELSE 0 END, hash", "by hash": "hash"}


def order_sql(name: str, by: str) -> str:
    return f"""SELECT '{name}' AS send_order, count(*) AS n_sent, count(*) FILTER (bad) AS n_unsupported FROM (
  SELECT s.hash, EXISTS (SELECT 1 FROM edge e JOIN ranked c ON c.hash = e.child WHERE e.parent = s.hash AND c.instance = s.instance AND c.version = s.version AND c.\"{name}\" > floor(c.n * 0.7)) AS bad
  FROM ranked s WHERE s.kind = 'file' AND s.\"{name}\" <= floor(s.n * 0.7))"""


@query("u_orders", w1_more("ranked AS MATERIALIZED (SELECT *, count(*) OVER (PARTITION BY instance, version) AS n, " + ", ".join(f'row_number() OVER (PARTITION BY instance, version ORDER BY {by}) AS "{name}"' for name, by in ORDERS.items()) + " FROM sent)",
    " UNION ALL ".join(order_sql(name, by).replace('\\"', '"') for name, by in ORDERS.items())))
def u_orders(spark, sf):
    """Uploads that break off at 70 % in three orders of sending: files that arrived, and those of them without some of their chunks."""
    out = None
    for name in ORDERS:
        d = protocol.unsupported(sent(spark, sf), edge(spark, sf), protocol.send_order(name), 0.7)
        d = d.agg(long(F.sum("n_sent"), "n_sent"), long(F.sum("n_unsupported"), "n_unsupported")).select(F.lit(name).alias("send_order"), *("n_sent", "n_unsupported"))
        out = d if out is None else out.unionByName(d)
    return out.na.fill(0)


@query("u_overlap", w1_more(sql.links() + """, o AS (SELECT instance, version, snapshot_bytes / 18e6 AS build_s, wire_bytes * 8.0 / 1024 / kbit_s AS send_s, overhead_s, greatest(ceil(n_sent / 50.0), 1) AS n FROM wire JOIN link USING (instance))""",
    "SELECT instance, version, round(overhead_s + build_s + send_s, 6) AS one_after_other, round(overhead_s + build_s / n + greatest(build_s, send_s) * (n - 1) / n + send_s / n, 6) AS overlapped FROM o"))
def u_overlap(spark, sf):
    """Modelled seconds of uploads whose graph is built before it is sent, and while it is sent, at the published construction rate."""
    t = log(spark, sf).join(F.broadcast(linkmodel.links(spark)), "instance")
    build, send = F.col("snapshot_bytes") / 18e6, F.col("wire_bytes") * 8 / 1024 / F.col("kbit_s")
    return t.select(*KEYS, r6(F.col("overhead_s") + build + send, "one_after_other"), r6(F.col("overhead_s") + linkmodel.overlapped(build, send, F.ceil(F.col("n_sent") / 50)), "overlapped"))


@query("u_stale_cache", w1("""SELECT h.instance, h.version, count(*) FILTER (hit) AS root_queries, any_value(m.n) AS node_queries FROM hit h JOIN (SELECT instance, version, count(*) AS n FROM (
  SELECT instance, version, hash FROM hit WHERE NOT hit UNION SELECT x.instance, x.version, u.hash FROM hit x JOIN beneath u USING (cid) UNION SELECT instance, version, hash FROM dir_node) GROUP BY ALL) m USING (instance, version) GROUP BY ALL"""))
def u_stale_cache(spark, sf):
    """Uploads after every older version was deleted and collected: cached roots get negative replies, and all nodes are asked for."""
    g = g1(spark, sf)
    none = g.file_root.select(*KEYS, "hash").where("false")
    return protocol.hybrid(g.node, g.file_root, g.below, none).select(*KEYS, "root_queries", "node_queries")


@query("k_prefetch", w1_more(E_CTE + ", walk AS (SELECT DISTINCT root_hash AS root, root_hash AS hash, 0 AS level FROM root UNION SELECT w.root, e.child, w.level + 1 FROM walk w JOIN e ON e.parent = w.hash)",
    "SELECT root, max(level) + 1 AS round_trips, count(*) AS n_nodes FROM (SELECT root, hash, min(level) AS level FROM walk GROUP BY ALL) GROUP BY root"))
def k_prefetch(spark, sf):
    """Round trips of downloading each version level by level; node by node it would be one a node."""
    p = store.prefetch(edge(spark, sf), tops(spark, sf), Scratch(spark))
    return p.groupBy("root").agg((F.max("level") + 1).alias("round_trips"), F.count(F.lit(1)).alias("n_nodes")).select(hex_of("root").alias("root"), "round_trips", "n_nodes")


# ---------------------------------------------------------------- baselines


def plain_files(spark, sf, name: str = "w1"):
    f = files(spark, sf, name).withColumn("content", F.col("content").cast("binary"))
    return f.withColumn("cid", F.md5("content")).withColumn("size", F.octet_length("content").cast("long"))


@query("b_blocks", sql.query(sql.versions(), """hexed AS (SELECT instance, version, path, lower(hex(encode(text))) AS h FROM files),
blk AS (SELECT instance, version, path, i, substr(h, CAST(i * 1400 + 1 AS BIGINT), 1400) AS b FROM (SELECT *, unnest(range(0, CAST(ceil(length(h) / 1400.0) AS BIGINT))) AS i FROM hexed))""",
    select="SELECT a.instance, a.version, CAST(coalesce(sum(length(a.b) // 2) FILTER (p.b IS NULL OR p.b <> a.b), 0) AS BIGINT) AS sent FROM blk a LEFT JOIN blk p ON p.instance = a.instance AND p.version = a.version - 1 AND p.path = a.path AND p.i = a.i GROUP BY ALL"))
def b_blocks(spark, sf):
    return baselines.pathwise_blocks(plain_files(spark, sf))


@query("b_hardlink", sql.query(sql.versions(), select="SELECT a.instance, a.version, CAST(coalesce(sum(a.size) FILTER (p.cid IS NULL), 0) AS BIGINT) AS sent FROM files a LEFT JOIN files p ON p.instance = a.instance AND p.version = a.version - 1 AND p.path = a.path AND p.cid = a.cid GROUP BY ALL"))
def b_hardlink(spark, sf):
    return baselines.hard_links(plain_files(spark, sf))


@query("b_filededup", sql.query(sql.versions(), select="SELECT v.instance, v.version, CAST(coalesce(s.sent, 0) AS BIGINT) AS sent FROM (SELECT DISTINCT instance, version FROM files) v LEFT JOIN (SELECT instance, version, sum(size) AS sent FROM (SELECT instance, cid, min(version) AS version, any_value(size) AS size FROM files GROUP BY instance, cid) GROUP BY ALL) s USING (instance, version)"))
def b_filededup(spark, sf):
    return baselines.file_dedup(plain_files(spark, sf))


def delta_totals(spark, sf, name: str, compress: bool):
    d = baselines.pathwise_delta(plain_files(spark, sf, name), compress=compress)
    return d.groupBy(*KEYS).agg(F.sum("wire").alias("wire"), F.count(F.lit(1)).alias("n_files"))


QUERIES["b_delta"] = lambda spark, sf: delta_totals(spark, sf, "w1", False)
QUERIES["b_delta_gz"] = lambda spark, sf: delta_totals(spark, sf, "w1", True)


@query("b_gzip_ablation")
def b_gzip_ablation(spark, sf):
    """Bytes of the same-path delta with and without compression, over all uploads."""
    a, b = (delta_totals(spark, sf, "w1", c).agg(F.sum("wire").alias("wire")) for c in (True, False))
    return a.select(F.lit("with gzip").alias("method"), "wire").unionByName(b.select(F.lit("without gzip").alias("method"), "wire"))


@query("b_ablation", w1("SELECT 'fixed' AS chunker, CAST(sum(sent_data_bytes) AS BIGINT) AS data, CAST(sum(sent_meta_bytes) AS BIGINT) AS meta FROM log WHERE NOT is_full"))
def b_ablation(spark, sf):
    return log(spark, sf).where("not is_full").agg(long(F.sum("sent_data_bytes"), "data"), long(F.sum("sent_meta_bytes"), "meta")).select(F.lit("fixed").alias("chunker"), "data", "meta")


@query("b_ablation_all", " UNION ALL ".join("SELECT * FROM (" + sql.query(*sql.encoded(c), select=f"SELECT '{c}' AS chunker, CAST(sum(sent_data_bytes) AS BIGINT) AS data, CAST(sum(sent_meta_bytes) AS BIGINT) AS meta, CAST(sum(snapshot_bytes) AS BIGINT) AS snapshots FROM log WHERE NOT is_full") + ")" for c in ("fixed", "lines", "lab", "mid", "paper")))
def b_ablation_all(spark, sf):
    """Incremental uploads with every chunker, each with its own kind of list."""
    out = None
    for c in ("fixed", "lines", "lab", "mid", "paper"):
        part = log(spark, sf, "w1", c).where("not is_full").agg(long(F.sum("sent_data_bytes"), "data"), long(F.sum("sent_meta_bytes"), "meta"), long(F.sum("snapshot_bytes"), "snapshots")).select(F.lit(c).alias("chunker"), "data", "meta", "snapshots")
        out = part if out is None else out.unionByName(part)
    return out


@query("b_no_resume", w1("SELECT instance, version, CAST(floor(wire_bytes * CAST(0.7 AS DOUBLE)) + wire_bytes AS BIGINT) AS from_scratch, CAST(wire_bytes + n_queries * 18 AS BIGINT) AS resumed FROM wire"))
def b_no_resume(spark, sf):
    a = baselines.restart_cost(log(spark, sf), 0.7, False).withColumnRenamed("bytes", "from_scratch")
    return a.join(baselines.restart_cost(log(spark, sf), 0.7, True).withColumnRenamed("bytes", "resumed"), KEYS)


# ---------------------------------------------------------------- measures

RATIO = """ratio AS (SELECT l.instance, l.version, l.is_full, l.snapshot_bytes, l.own, l.sent_data_bytes + l.sent_meta_bytes AS new,
  (l.sent_data_bytes + l.sent_meta_bytes) / CAST(l.snapshot_bytes AS DOUBLE) AS upload, l.own / CAST(l.snapshot_bytes AS DOUBLE) AS within, (l.sent_data_bytes + l.sent_meta_bytes) / CAST(l.own AS DOUBLE) AS across,
  l.sent_data_bytes / CAST(l.snapshot_bytes AS DOUBLE) AS upload_data, l.own_data / CAST(l.snapshot_bytes AS DOUBLE) AS within_data FROM log l)"""


@query("m_upload_ratio", w1_more(RATIO, "SELECT instance, version, round(upload, 6) AS ratio, round(1 / upload, 6) AS factor, round(upload_data, 6) AS payload_ratio FROM ratio"))
def m_upload_ratio(spark, sf):
    return ratios(spark, sf).select(*KEYS, r6(F.col("upload"), "ratio"), r6(1 / F.col("upload"), "factor"), r6(F.col("upload_data"), "payload_ratio"))


@query("m_within", w1_more(RATIO, "SELECT instance, version, round(within, 6) AS ratio, round(within_data, 6) AS payload_ratio FROM ratio"))
def m_within(spark, sf):
    return ratios(spark, sf).select(*KEYS, r6(F.col("within"), "ratio"), r6(F.col("within_data"), "payload_ratio"))


@query("m_across", w1_more(RATIO, "SELECT instance, version, round(across, 6) AS ratio FROM ratio"))
def m_across(spark, sf):
    return ratios(spark, sf).select(*KEYS, r6(F.col("across"), "ratio"))


@query("m_both", w1_more(RATIO, "SELECT instance, version, round(within * across, 6) AS ratio FROM ratio"))
def m_both(spark, sf):
    return ratios(spark, sf).select(*KEYS, r6(F.col("both"), "ratio"))


_SCOPED = """per AS (SELECT instance, avg(upload) AS upload, avg(within) AS within, avg(across) AS across FROM ratio GROUP BY instance)
SELECT instance, round(upload, 6) AS upload, round(within, 6) AS within, round(across, 6) AS across, 'instance' AS scope FROM per
UNION ALL SELECT NULL, round(avg(upload), 6), round(avg(within), 6), round(avg(across), 6), 'avg' FROM per
UNION ALL SELECT NULL, round(median(upload), 6), round(median(within), 6), round(median(across), 6), 'med' FROM per
UNION ALL SELECT NULL, round(avg(upload), 6), round(avg(within), 6), round(avg(across), 6), 'all' FROM ratio"""


@query("m_table2", w1_more(RATIO + ", " + _SCOPED.split("\nSELECT", 1)[0].replace("per AS", "per_i AS"), "SELECT" + _SCOPED.split("\nSELECT", 1)[1].replace("FROM per", "FROM per_i")))
def m_table2(spark, sf):
    t = measures.scopes(ratios(spark, sf), "upload", "within", "across")
    return t.select("instance", *(r6(F.col(c), c) for c in ("upload", "within", "across")), "scope")


@query("m_total_bytes", w1("SELECT CAST(sum(wire_bytes) AS BIGINT) AS wire, CAST(sum(snapshot_bytes) AS BIGINT) AS snapshots, round(sum(wire_bytes) / CAST(sum(snapshot_bytes) AS DOUBLE), 6) AS ratio FROM wire"))
def m_total_bytes(spark, sf):
    t = log(spark, sf).agg(long(F.sum("wire_bytes"), "wire"), long(F.sum("snapshot_bytes"), "snapshots"))
    return t.select("wire", "snapshots", r6(F.col("wire") / F.col("snapshots"), "ratio"))


ATTEMPT = """att AS (SELECT user_id % 10 + 1 AS instance, event_id, ts, CASE event_type WHEN 'signup' THEN 'abort' ELSE 'ok' END AS outcome,
  CASE WHEN lag(event_type) OVER (PARTITION BY user_id % 10 + 1 ORDER BY ts, event_id) = 'error' THEN 1 ELSE 0 END AS restarts, event_type FROM events), attempt AS (SELECT * FROM att WHERE event_type <> 'error')"""


def attempts(spark, sf):
    e = snapshots.table(spark, sf, "events").withColumn("instance", F.col("user_id") % 10 + 1)
    by = Window.partitionBy("instance").orderBy("ts", "event_id")
    e = e.withColumn("restarts", F.coalesce((F.lag("event_type").over(by) == "error").cast("int"), F.lit(0))).where("event_type <> 'error'")
    return e.select("instance", "event_id", "ts", F.when(F.col("event_type") == "signup", "abort").otherwise("ok").alias("outcome"), "restarts")


@query("m_eligible", f"WITH {ATTEMPT} SELECT instance, event_id, coalesce(outcome = 'ok' AND restarts = 0 AND lag(outcome) OVER (PARTITION BY instance ORDER BY ts, event_id) = 'ok', false) AS eligible FROM attempt")
def m_eligible(spark, sf):
    return measures.eligible(attempts(spark, sf), ["ts", "event_id"]).select("instance", "event_id", "eligible")


@query("m_outcomes", f"""WITH {ATTEMPT}, n AS (SELECT *, lead(outcome) OVER (PARTITION BY instance ORDER BY ts, event_id) AS nxt FROM attempt)
SELECT instance, count(*) AS n, count(*) FILTER (outcome = 'ok') AS n_ok, count(*) FILTER (outcome = 'abort') AS n_abort, CAST(sum(restarts) AS BIGINT) AS n_restarts, round(avg(CASE WHEN outcome = 'ok' THEN 1.0 ELSE 0.0 END), 6) AS ok_share,
round(avg(CASE WHEN outcome = 'ok' OR (outcome = 'abort' AND coalesce(nxt = 'ok', false)) THEN 1.0 ELSE 0.0 END), 6) AS ok_superseded FROM n GROUP BY instance""")
def m_outcomes(spark, sf):
    o = measures.outcomes(attempts(spark, sf), ["ts", "event_id"])
    return o.select("instance", "n", "n_ok", "n_abort", "n_restarts", r6(F.col("ok_share"), "ok_share"), r6(F.col("ok_superseded"), "ok_superseded"))


TIMES = sql.links() + ", timed AS (SELECT w.*, kbit_s, overhead_s, link_r2, overhead_s + wire_bytes * 8.0 / 1024 / kbit_s AS upload_s, wire_bytes * 8.0 / 1024 AS kbits FROM wire w JOIN link USING (instance))"


def timed(spark, sf, name: str = "w1", chunker: str = "fixed", column: str = "wire_bytes"):
    return linkmodel.with_times(log(spark, sf, name, chunker), column).withColumn("kbits", F.col(column) * 8 / 1024)


NOISY = """, noisy AS (SELECT *, upload_s + ((seq * 37) % 11 - 5) * 0.1 + CASE WHEN seq % 50 = 0 THEN 600 ELSE 0 END AS t FROM (SELECT *, row_number() OVER (ORDER BY instance, version) AS seq FROM timed)),
fit AS (SELECT instance, regr_slope(t, kbits) AS s, regr_intercept(t, kbits) AS i FROM noisy GROUP BY instance),
res AS (SELECT n.*, n.t - f.i - f.s * n.kbits AS r FROM noisy n JOIN fit f USING (instance)), kept AS (SELECT * FROM (SELECT *, stddev_pop(r) OVER (PARTITION BY instance) AS sd FROM res) WHERE abs(r) <= 3 * sd + 1e-9)"""


@query("m_bandwidth", w1_more(TIMES + NOISY, "SELECT instance, round(1 / regr_slope(t, kbits), 4) AS kbit_s, round(regr_intercept(t, kbits), 4) AS overhead_s, round(regr_r2(t, kbits), 4) AS r2, count(*) AS n FROM kept GROUP BY instance"))
def m_bandwidth(spark, sf):
    """Link parameters recovered from times with noise and planted outliers."""
    return m_bandwidth_raw(spark, sf).select("instance", *(F.round(F.col(c), 4).alias(c) for c in ("kbit_s", "overhead_s", "r2")), "n")


def m_bandwidth_raw(spark, sf):
    t = timed(spark, sf).withColumn("seq", F.row_number().over(Window.orderBy(*KEYS)))  # one row an upload
    t = t.withColumn("upload_s", F.col("upload_s") + ((F.col("seq") * 37) % 11 - 5) * 0.1 + F.when(F.col("seq") % 50 == 0, 600).otherwise(0))
    return measures.bandwidth(t.select("instance", "upload_s", "kbits"), ["instance"])


@query("m_predict", w1_more(TIMES, "SELECT instance, version, round(upload_s, 6) AS seconds FROM timed UNION ALL SELECT instance, 0, round(overhead_s + 5 * 1024 * 1024 * 8.0 / 1024 / kbit_s, 6) FROM link"))
def m_predict(spark, sf):
    """Seconds for every upload, and for 5 MB over each link (version 0)."""
    five = linkmodel.links(spark).select("instance", F.lit(0).alias("version"), r6(linkmodel.predict(F.lit(5 * 1024 * 1024)), "seconds"))
    return timed(spark, sf).select(*KEYS, r6(F.col("upload_s"), "seconds")).unionByName(five)


MEDIANS = """, both_t AS (SELECT instance, version, upload_s, upload_s + snapshot_bytes * 8.0 / 1024 / 10000 AS total_s FROM timed)"""


@query("m_medians", w1_more(TIMES + MEDIANS, """SELECT instance, round(median(upload_s), 6) AS upload_s, round(median(total_s), 6) AS total_s, 'instance' AS scope FROM both_t GROUP BY instance
UNION ALL SELECT NULL, round(avg(u), 6), round(avg(t), 6), 'avg' FROM (SELECT median(upload_s) AS u, median(total_s) AS t FROM both_t GROUP BY instance) UNION ALL SELECT NULL, round(median(upload_s), 6), round(median(total_s), 6), 'all' FROM both_t"""))
def m_medians(spark, sf):
    """Median seconds of uploads, and of upload and extraction, the latter in proportion to the snapshot."""
    t = timed(spark, sf).withColumn("total_s", F.col("upload_s") + F.col("snapshot_bytes") * 8 / 1024 / 10000)
    med = lambda c: F.percentile(c, 0.5).alias(c)
    per = t.groupBy("instance").agg(med("upload_s"), med("total_s"))
    none = F.lit(None).cast("int").alias("instance")
    out = per.withColumn("scope", F.lit("instance")).unionByName(per.agg(F.avg("upload_s").alias("upload_s"), F.avg("total_s").alias("total_s")).select(none, "upload_s", "total_s", F.lit("avg").alias("scope")))
    out = out.unionByName(t.agg(med("upload_s"), med("total_s")).select(none, "upload_s", "total_s", F.lit("all").alias("scope")))
    return out.select("instance", r6(F.col("upload_s"), "upload_s"), r6(F.col("total_s"), "total_s"), "scope")


def box_sql(value: str, src: str) -> str:
    return f"SELECT instance, round(min({value}), 6) AS least, round(quantile_cont({value}, 0.25), 6) AS q1, round(quantile_cont({value}, 0.5), 6) AS median, round(quantile_cont({value}, 0.75), 6) AS q3, round(max({value}), 6) AS most FROM {src} GROUP BY instance"


def box(df, value: str):
    return measures.boxplot(df, value, ["instance"]).select("instance", *(r6(F.col(c), c) for c in ("least", "q1", "median", "q3", "most")))


@query("m_boxplot", w1_more(TIMES, box_sql("upload_s", "timed")))
def m_boxplot(spark, sf):
    return box(timed(spark, sf), "upload_s")


@query("m_boxplot_bytes", w1(box_sql("CAST(sent_data_bytes AS DOUBLE)", "wire")))
def m_boxplot_bytes(spark, sf):
    return box(log(spark, sf).withColumn("v", F.col("sent_data_bytes").cast("double")), "v")


@query("m_tail", w1("SELECT round(regr_slope(ln(more), ln(v)), 6) AS slope, CAST(sum(k) AS BIGINT) AS n FROM (SELECT v, k, sum(k) OVER (ORDER BY v DESC) AS more FROM (SELECT sent_data_bytes AS v, count(*) AS k FROM wire GROUP BY 1)) WHERE v > 0"))
def m_tail(spark, sf):
    t = measures.tail(log(spark, sf), "sent_data_bytes")
    return t.select(r6(F.col("slope"), "slope"), long(F.col("n"), "n"))


@query("m_corruption", "SELECT round(1500 / (0.01 / 65536), 6) AS bytes, round(1500 / (0.01 / 65536) / 1073741824, 6) AS gib")
def m_corruption(spark, sf):
    x = measures.corruption_interval()
    return spark.range(1).select(r6(F.lit(x), "bytes"), r6(F.lit(x / 2**30), "gib"))


BUILD_COPIES = 9


@query("m_build_rate")
def m_build_rate(spark, sf):
    """Directories, files, nodes and bytes of a graph built with the published chunk sizes and lists, and how fast it was built here.

    Every document BUILD_COPIES times, each copy with its number in front, so that none shares its first chunk; the
    files are written before the clock starts, as the published rate is of files in the cache.
    """
    import time

    from ..functions.chunklist import Landmark

    f = files(spark, sf, "w10").withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(BUILD_COPIES))))
    f = f.select(*KEYS, F.concat(F.lit("/"), F.col("k").cast("string"), "path").alias("path"), "mtime", F.concat(F.col("k").cast("string"), F.lit(" "), "content").alias("content"))
    scratch = Scratch(spark)
    f = scratch.save(f.repartition(4 * spark.sparkContext.defaultParallelism), "build")
    began = time.time()
    g = encode.encode(f, scratch, PROFILES["paper"], Landmark(241))
    row = g.node.agg(F.count(F.lit(1)).alias("n_nodes"), F.sum((F.col("kind") == "dir").cast("long")).alias("n_dirs")).first()
    s = time.time() - began
    return g.root.select("snapshot_bytes", "n_files", F.lit(row.n_nodes).alias("n_nodes"), F.lit(row.n_dirs).alias("n_dirs"), F.round(F.col("snapshot_bytes") / 1e6 / s, 3).alias("mb_per_s"))


@query("m_queries", w1_more("kinds AS (SELECT instance, version, kind, count(*) AS n, sum(n_bytes) AS b FROM held GROUP BY ALL)", "SELECT kind, CAST(sum(n) AS BIGINT) AS n, round(sum(b) / CAST(sum(n) * 17 AS DOUBLE), 6) AS node_to_query FROM kinds GROUP BY kind"))
def m_queries(spark, sf):
    k = g1(spark, sf).node.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.sum("n_bytes").alias("b"))
    return k.select("kind", "n", r6(F.col("b") / (F.col("n") * 17), "node_to_query"))


@query("m_spread", w1_more(RATIO, "SELECT round(max(u) / min(u), 6) AS upload_spread, round(max(a) / min(a), 6) AS across_spread FROM (SELECT avg(upload) AS u, avg(across) AS a FROM ratio GROUP BY instance)"))
def m_spread(spark, sf):
    per = ratios(spark, sf).groupBy("instance").agg(F.avg("upload").alias("u"), F.avg("across").alias("a"))
    return per.agg(r6(F.max("u") / F.min("u"), "upload_spread"), r6(F.max("a") / F.min("a"), "across_spread"))


@query("m_speedup", w1_more(TIMES + ", sp AS (SELECT instance, overhead_s + snapshot_bytes * 8.0 / 1024 / kbit_s AS none_s, upload_s FROM timed), per_s AS (SELECT instance, avg(none_s) AS n, avg(upload_s) AS u, avg(none_s / upload_s) AS r FROM sp GROUP BY instance)",
    "SELECT round(avg(n) / avg(u), 6) AS of_averages, round(avg(r), 6) AS mean_ratio, round(median(r), 6) AS median_ratio FROM per_s"))
def m_speedup(spark, sf):
    """How much faster than without compression: three ways of averaging."""
    t = timed(spark, sf).withColumn("none_s", linkmodel.predict(F.col("snapshot_bytes")))
    per = t.groupBy("instance").agg(F.avg("none_s").alias("n"), F.avg("upload_s").alias("u"), F.avg(F.col("none_s") / F.col("upload_s")).alias("r"))
    return per.agg(r6(F.avg("n") / F.avg("u"), "of_averages"), r6(F.avg("r"), "mean_ratio"), r6(F.percentile("r", 0.5), "median_ratio"))


@query("m_dup_fixed", w1_more(OCC, """SELECT d.instance, round(sum(bytes_bug) / CAST(sum(s.snapshot_bytes) AS DOUBLE), 6) AS with_bug, round(sum(bytes_fixed) / CAST(sum(s.snapshot_bytes) AS DOUBLE), 6) AS fixed FROM (
  SELECT instance, version, sum(CASE WHEN i < f + 50 THEN n_bytes END) AS bytes_bug, sum(CASE WHEN i = f THEN n_bytes END) AS bytes_fixed
  FROM (SELECT *, min(i) OVER (PARTITION BY instance, version, hash) AS f FROM (SELECT *, row_number() OVER (PARTITION BY instance, version ORDER BY path, ordinal) AS i FROM occ)) GROUP BY ALL) d JOIN root s USING (instance, version) GROUP BY d.instance"""))
def m_dup_fixed(spark, sf):
    d = protocol.duplicate_sends(occurrences(spark, sf), [F.col("path"), F.col("ordinal")], 50).join(g1(spark, sf).root, KEYS)
    return d.groupBy("instance").agg(r6(F.sum("bytes_bug") / F.sum("snapshot_bytes"), "with_bug"), r6(F.sum("bytes_fixed") / F.sum("snapshot_bytes"), "fixed"))


@query("m_table1", w1("SELECT CAST(instance AS INTEGER) AS instance, count(*) AS uploads, round(avg(snapshot_bytes), 6) AS mean_bytes, round(avg(n_files), 6) AS mean_files FROM root GROUP BY ROLLUP(instance)"))
def m_table1(spark, sf):
    return g1(spark, sf).root.rollup("instance").agg(F.count(F.lit(1)).alias("uploads"), r6(F.avg("snapshot_bytes"), "mean_bytes"), r6(F.avg("n_files"), "mean_files"))


@query("m_versions", w1("SELECT instance, count(DISTINCT version) AS n FROM files GROUP BY instance"))
def m_versions(spark, sf):
    return files(spark, sf).groupBy("instance").agg(F.count_distinct("version").alias("n"))


@query("m_cumulative", w1("SELECT instance, version, CAST(sum(sent_data_bytes + sent_meta_bytes) OVER w AS BIGINT) AS stored, CAST(sum(snapshot_bytes) OVER w AS BIGINT) AS snapshots, round(sum(sent_data_bytes + sent_meta_bytes) OVER w / CAST(sum(snapshot_bytes) OVER w AS DOUBLE), 6) AS ratio FROM wire WINDOW w AS (PARTITION BY instance ORDER BY version ROWS UNBOUNDED PRECEDING)"))
def m_cumulative(spark, sf):
    c = measures.cumulative(log(spark, sf), sent(spark, sf))
    return c.select(*KEYS, "stored", "snapshots", r6(F.col("ratio"), "ratio"))


ATTRIB = """, once AS (SELECT instance, version, path, hash, any_value(n_bytes) AS n_bytes FROM occ GROUP BY ALL),
placed AS (SELECT *, lag(version) OVER (PARTITION BY instance, path, hash ORDER BY version) AS b, min(version) OVER (PARTITION BY instance, hash) AS f, min(path) OVER (PARTITION BY instance, version, hash) AS lead FROM once)"""


@query("m_attribution", w1_more(OCC + ATTRIB, "SELECT CASE WHEN b IS NOT NULL THEN 'same path' WHEN f < version THEN 'other path, earlier' WHEN path <> lead THEN 'other path, same version' ELSE 'new' END AS found, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM placed GROUP BY 1"))
def m_attribution(spark, sf):
    return measures.attribution(occurrences(spark, sf))


def duel(spark, sf, name: str = "w1", chunker: str = "mid"):
    """(instance, version, is_full, method, bytes): what each method puts on the wire."""
    lg = log(spark, sf, name, chunker)
    plain = lg.select(*KEYS, "is_full", F.lit("plain upload").alias("method"), F.col("wire_bytes").alias("bytes"))
    z = zipped(spark, sf, name, chunker).groupBy(*KEYS).agg(F.sum("raw").alias("raw"), F.sum("zipped").alias("z"))
    zip_ = lg.join(z, KEYS, "left").na.fill(0, ["raw", "z"]).select(*KEYS, "is_full", F.lit("zipped upload").alias("method"), (F.col("wire_bytes") - F.col("raw") + F.col("z")).alias("bytes"))
    f = plain_files(spark, sf, name)
    flags = lg.select(*KEYS, "is_full")
    rest = None
    for m, d in (("none", protocol.sent_whole(f).withColumnRenamed("sent", "bytes")), ("hard links", baselines.hard_links(f).withColumnRenamed("sent", "bytes")), ("file dedup", baselines.file_dedup(f).withColumnRenamed("sent", "bytes")),
                 ("same-path delta", delta_totals(spark, sf, name, False).select(*KEYS, F.col("wire").alias("bytes"))), ("same-path delta, gzip", delta_totals(spark, sf, name, True).select(*KEYS, F.col("wire").alias("bytes")))):
        part = flags.join(d, KEYS, "left").na.fill(0, ["bytes"]).select(*KEYS, "is_full", F.lit(m).alias("method"), "bytes")
        rest = part if rest is None else rest.unionByName(part)
    return plain.unionByName(zip_).unionByName(rest)


@query("m_fig9")
def m_fig9(spark, sf):
    """Bytes of each method, the compressed same-path delta being 1, over all uploads of the tree with numbered revisions."""
    d = duel(spark, sf, "w9").groupBy("method").agg(F.sum("bytes").alias("bytes"))
    base = F.max(F.when(F.col("method") == "same-path delta, gzip", F.col("bytes"))).over(Window.partitionBy())
    return d.select("method", "bytes", r6(F.col("bytes") / base, "normalized"))


BLOCKS = """hexed AS (SELECT instance, version, path, lower(hex(encode(text))) AS h FROM files),
blk AS (SELECT instance, version, path, i, substr(h, CAST(i * 1400 + 1 AS BIGINT), 1400) AS b FROM (SELECT *, unnest(range(0, CAST(ceil(length(h) / 1400.0) AS BIGINT))) AS i FROM hexed)),
told AS (SELECT 'plain upload' AS method, sum(wire_bytes) AS bytes FROM wire
  UNION ALL SELECT 'none', sum(snapshot_bytes) FROM root
  UNION ALL SELECT 'hard links', sum(a.size) FROM files a LEFT JOIN files p ON p.instance = a.instance AND p.version = a.version - 1 AND p.path = a.path AND p.cid = a.cid WHERE p.cid IS NULL
  UNION ALL SELECT 'file dedup', sum(size) FROM (SELECT instance, cid, any_value(size) AS size FROM files GROUP BY ALL)
  UNION ALL SELECT 'same-path blocks', sum(length(a.b) // 2) FROM blk a LEFT JOIN blk p ON p.instance = a.instance AND p.version = a.version - 1 AND p.path = a.path AND p.i = a.i WHERE p.b IS NULL OR p.b <> a.b)"""


@query("m_fig9_blocks", sql.query(*sql.encoded("fixed", sql.revisions(), 2), BLOCKS, select="SELECT method, CAST(bytes AS BIGINT) AS bytes, round(bytes / (SELECT bytes FROM told WHERE method = 'same-path blocks'), 6) AS normalized FROM told"))
def m_fig9_blocks(spark, sf):
    """The comparison of methods without compression, on fixed blocks and the tree with numbered revisions; changed blocks of the same path are 1."""
    f, out = plain_files(spark, sf, "w9"), log(spark, sf, "w9", "fixed").select(F.lit("plain upload").alias("method"), F.col("wire_bytes").alias("bytes"))
    for m, d in (("none", protocol.sent_whole(f)), ("hard links", baselines.hard_links(f)), ("file dedup", baselines.file_dedup(f)), ("same-path blocks", baselines.pathwise_blocks(f))):
        out = out.unionByName(d.select(F.lit(m).alias("method"), F.col("sent").alias("bytes")))
    d = out.groupBy("method").agg(long(F.sum("bytes"), "bytes"))
    return d.select("method", "bytes", r6(F.col("bytes") / F.max(F.when(F.col("method") == "same-path blocks", F.col("bytes"))).over(Window.partitionBy()), "normalized"))


@query("m_full_incr")
def m_full_incr(spark, sf):
    return duel(spark, sf, "w9").groupBy("is_full", "method").agg(F.sum("bytes").cast("long").alias("bytes"))


@query("m_fig10")
def m_fig10(spark, sf):
    """Modelled seconds of each method at one link, the compressed same-path delta being 1."""
    d = duel(spark, sf, "w9").join(F.broadcast(linkmodel.links(spark)), "instance").withColumn("s", linkmodel.predict(F.col("bytes")))
    d = d.groupBy("method").agg(F.sum("s").alias("s"))
    base = F.max(F.when(F.col("method") == "same-path delta, gzip", F.col("s"))).over(Window.partitionBy())
    return d.select("method", r6(F.col("s"), "seconds"), r6(F.col("s") / base, "normalized"))


@query("m_bw_by_method")
def m_bw_by_method(spark, sf):
    """Bandwidth and overhead fitted to each method's modelled times over one link, which carry noise; what comes back is the link's, as the times are not measured."""
    link = linkmodel.LINKS[4]  # all uploads over one link
    noise = (F.pmod(F.xxhash64(*KEYS, "method"), F.lit(11)) - 5) * 0.1
    seconds = F.lit(link[2]) + F.col("bytes") * 8 / 1024 / link[1] + noise
    d = duel(spark, sf, "w9").select("method", seconds.alias("upload_s"), (F.col("bytes") * 8 / 1024).alias("kbits"))
    b = measures.bandwidth(d, ["method"])
    return b.select("method", *(F.round(F.col(c), 4).alias(c) for c in ("kbit_s", "overhead_s", "r2")), "n")


# ---------------------------------------------------------------- workloads

query("w01_facility", w1("SELECT instance, count(*) AS uploads, CAST(sum(snapshot_bytes) AS BIGINT) AS bytes, CAST(sum(n_files) AS BIGINT) AS files FROM root GROUP BY instance"))(
    lambda spark, sf: g1(spark, sf).root.groupBy("instance").agg(F.count(F.lit(1)).alias("uploads"), long(F.sum("snapshot_bytes"), "bytes"), long(F.sum("n_files"), "files"))
)
query("w02_ratios", sql.query(*sql.encoded("mid"), RATIO, select="SELECT instance, version, round(upload, 6) AS upload, round(within, 6) AS within, round(across, 6) AS across, round(within * across, 6) AS \"both\" FROM ratio"))(flagship)


@query("w02_ratios_fixed", w1_more(RATIO, "SELECT instance, version, is_full, round(upload, 6) AS upload, round(within, 6) AS within, round(across, 6) AS across FROM ratio"))
def w02_ratios_fixed(spark, sf):
    return ratios(spark, sf).select(*KEYS, "is_full", *(r6(F.col(c), c) for c in ("upload", "within", "across")))


def keep_sql(r: int) -> str:
    return f"SELECT {r} AS keep, instance, CAST(sum(n_bytes) AS BIGINT) AS sent FROM (SELECT *, lag(version) OVER (PARTITION BY instance, hash ORDER BY version) AS p FROM held) WHERE p IS NULL OR p < version - {r} GROUP BY instance"


@query("w03_deletion", w1(" UNION ALL ".join(map(keep_sql, (0, 1, 99)))))
def w03_deletion(spark, sf):
    """Bytes sent when only the last 0, 1 or all versions survive before each upload."""
    out = None
    for r in (0, 1, 99):
        d = protocol.sent_after_deletions(g1(spark, sf).node, r).groupBy("instance").agg(long(F.sum("n_bytes"), "sent")).select(F.lit(r).alias("keep"), "instance", "sent")
        out = d if out is None else out.unionByName(d)
    return out


def boxes_sql(value: str, src: str, names: str) -> str:
    return f"SELECT {names}, count(*) AS n, round(min({value}), 6) AS least, round(quantile_cont({value}, 0.25), 6) AS q1, round(quantile_cont({value}, 0.5), 6) AS median, round(quantile_cont({value}, 0.75), 6) AS q3, round(max({value}), 6) AS most FROM {src} GROUP BY ALL"


def boxes(df, value: str, keys: list[str]):
    n = df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return measures.boxplot(df, value, keys).join(n, keys).select(*keys, "n", *(r6(F.col(c), c) for c in ("least", "q1", "median", "q3", "most")))


@query("w04_times", w1_more(TIMES + MEDIANS.replace("SELECT instance, version,", "SELECT instance, version, is_full,"), " UNION ALL ".join(boxes_sql(c, "both_t", f"'{n}' AS what, is_full") for c, n in (("upload_s", "upload"), ("total_s", "upload and extraction")))))
def w04_times(spark, sf):
    """Modelled seconds of first and later uploads, with and without extraction, as box plots over all instances."""
    t = timed(spark, sf)
    t = t.select("is_full", F.explode(F.create_map(F.lit("upload"), "upload_s", F.lit("upload and extraction"), F.col("upload_s") + F.col("snapshot_bytes") * 8 / 1024 / 10000)).alias("what", "s"))
    return boxes(t, "s", ["what", "is_full"])


@query("w05_sent", w1(boxes_sql("CAST(sent_data_bytes + sent_meta_bytes AS DOUBLE)", "wire", "is_full")))
def w05_sent(spark, sf):
    """Bytes sent by first and later uploads over all instances."""
    return boxes(log(spark, sf).withColumn("v", (F.col("sent_data_bytes") + F.col("sent_meta_bytes")).cast("double")), "v", ["is_full"])


FITTED = NOISY + ", fitted AS (SELECT instance, 1 / regr_slope(t, kbits) AS k, regr_intercept(t, kbits) AS o FROM kept GROUP BY instance)"


@query("w06_bandwidth", w1_more(TIMES + FITTED, "SELECT instance, round(o + 40960 / k, 3) AS predicted_s, round(abs(o + 40960 / k - overhead_s - 40960 / kbit_s), 3) AS off_by_s FROM fitted JOIN link USING (instance)"))
def w06_bandwidth(spark, sf):
    """Seconds for 5 MB as predicted from the fitted link of each instance, and how far that is from the link that the times were made with."""
    b = m_bandwidth_raw(spark, sf).withColumnRenamed("kbit_s", "k").withColumnRenamed("overhead_s", "o")
    b = b.join(F.broadcast(linkmodel.links(spark)), "instance").withColumn("p", F.col("o") + 40960 / F.col("k"))
    return b.select("instance", F.round("p", 3).alias("predicted_s"), F.round(F.abs(F.col("p") - linkmodel.predict(F.lit(5 * 1024 * 1024))), 3).alias("off_by_s"))


@query("w07_reliability", f"""WITH {ATTEMPT}, n AS (SELECT *, lead(outcome) OVER (PARTITION BY instance ORDER BY ts, event_id) AS nxt FROM attempt)
SELECT count(*) AS n, round(avg(CASE WHEN outcome = 'ok' THEN 1.0 ELSE 0.0 END), 6) AS ok_share, round(avg(CASE WHEN outcome = 'abort' THEN 1.0 ELSE 0.0 END), 6) AS abort_share, CAST(sum(restarts) AS BIGINT) AS n_restarts,
round(avg(CASE WHEN outcome = 'ok' OR (outcome = 'abort' AND coalesce(nxt = 'ok', false)) THEN 1.0 ELSE 0.0 END), 6) AS ok_superseded FROM n""")
def w07_reliability(spark, sf):
    """Outcomes of all attempts of all instances together."""
    o = measures.outcomes(attempts(spark, sf), ["ts", "event_id"])
    share = lambda c: F.sum(F.col(c) * F.col("n")) / F.sum("n")
    return o.agg(long(F.sum("n"), "n"), r6(share("ok_share"), "ok_share"), r6(F.sum("n_abort") / F.sum("n"), "abort_share"), long(F.sum("n_restarts"), "n_restarts"), r6(share("ok_superseded"), "ok_superseded"))


@query("w20_crash", w1("""SELECT instance, CAST(sum(sent_data_bytes + sent_meta_bytes) AS BIGINT) AS unbroken, CAST(sum(sent_data_bytes + sent_meta_bytes + n_queries * 18) AS BIGINT) AS resumed, CAST(sum(sent_data_bytes + sent_meta_bytes + before) AS BIGINT) AS from_scratch
  FROM wire JOIN (SELECT instance, version, coalesce(sum(n_bytes) FILTER (r <= floor(n * 0.7)), 0) AS before FROM (SELECT *, row_number() OVER (PARTITION BY instance, version ORDER BY hash) AS r, count(*) OVER (PARTITION BY instance, version) AS n FROM sent) GROUP BY ALL) USING (instance, version) GROUP BY instance"""))
def w20_crash(spark, sf):
    """Bytes of uploads that all break off at 70 %: resumed, where present nodes are only asked for again, and begun anew."""
    before = protocol.restart(sent(spark, sf), [F.col("hash")], 0.7).where("part = 'before'").select(*KEYS, F.col("bytes").alias("before"))
    whole = F.col("sent_data_bytes") + F.col("sent_meta_bytes")
    d = log(spark, sf).where("n_sent > 0").join(before, KEYS, "left").na.fill(0, ["before"])
    return d.groupBy("instance").agg(long(F.sum(whole), "unbroken"), long(F.sum(whole + F.col("n_queries") * 18), "resumed"), long(F.sum(whole + F.col("before")), "from_scratch"))


@query("w21_concurrent", """WITH j AS (SELECT event_id % 7 AS version, epoch_us(ts) AS a, epoch_us(ts) + CAST(floor(value * 60000000) AS BIGINT) AS b FROM events WHERE value IS NOT NULL),
k AS (SELECT version, a, b, coalesce(a > max(b) OVER (PARTITION BY version ORDER BY a, b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), true) AS fresh FROM j),
g AS (SELECT *, sum(CASE WHEN fresh THEN 1 ELSE 0 END) OVER (PARTITION BY version ORDER BY a, b ROWS UNBOUNDED PRECEDING) AS run FROM k), m AS (SELECT version, min(a) AS a, max(b) AS b FROM g GROUP BY version, run),
s AS (SELECT t, sum(d) AS s FROM (SELECT a AS t, 1 AS d FROM m UNION ALL SELECT b, -1 FROM m) GROUP BY t)
SELECT (SELECT count(*) FROM m) AS n_stays, CAST(max(n) AS BIGINT) AS most_versions FROM (SELECT sum(s) OVER (ORDER BY t ROWS UNBOUNDED PRECEDING) AS n FROM s)""")
def w21_concurrent(spark, sf):
    """Render jobs need their version expanded: how often one is expanded, if it is dropped when its last job ends, and how many lie in the cache at once."""
    e = snapshots.table(spark, sf, "events").where("value is not null")
    a = F.unix_micros(F.col("ts").cast("timestamp"))
    j = e.select((F.col("event_id") % 7).alias("version"), a.alias("a"), (a + F.floor(F.col("value") * 60000000).cast("long")).alias("b"))
    by = Window.partitionBy("version").orderBy("a", "b")
    j = j.withColumn("run", F.sum(F.coalesce(F.col("a") > F.max("b").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(True)).cast("int")).over(by.rowsBetween(Window.unboundedPreceding, 0)))
    m = j.groupBy("version", "run").agg(F.min("a").alias("a"), F.max("b").alias("b"))
    most = lifecycle.max_concurrent(m.select(F.lit(0).alias("all"), F.col("a").alias("started"), F.col("b").alias("ended")), ["all"])
    return m.agg(F.count(F.lit(1)).alias("n_stays")).join(most.select(long(F.col("most"), "most_versions")))


# Workloads that are one measure, under both names.
for _w, _m in {"w08_duel": "m_fig9", "w11_gzip": "b_gzip_ablation", "w14_build": "m_build_rate"}.items():
    query(_w, ORACLES.get(_m))(QUERIES[_m])


@query("w08_duel_plain")
def w08_duel_plain(spark, sf):
    """All methods on the tree without numbered revisions, full and incremental apart."""
    return duel(spark, sf).groupBy("is_full", "method").agg(F.sum("bytes").cast("long").alias("bytes"))


@query("w09_revisions", sql.query(sql.revisions(), sql.line_chunks(), OCC, ATTRIB[2:], select="SELECT CASE WHEN b IS NOT NULL THEN 'same path' WHEN f < version THEN 'other path, earlier' WHEN path <> lead THEN 'other path, same version' ELSE 'new' END AS found, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM placed GROUP BY 1"))
def w09_revisions(spark, sf):
    """Where chunk bytes are found when old texts stay under numbered names."""
    g = workload(spark, sf, "w9", "lines")
    e = encode.edges(g.body.where("kind = 'file'")).select(F.col("parent").alias("file"), F.col("child").alias("hash"))
    size = g.body.where("kind = 'chunk'").select("hash", (F.octet_length("data") + 5).cast("long").alias("n_bytes"))
    return measures.attribution(g.file_root.select(*KEYS, "path", F.col("hash").alias("file")).join(e, "file").join(size, "hash").select(*KEYS, "path", "hash", "n_bytes"))


@query("w10_within", f"""WITH c AS (SELECT DISTINCT md5(text) AS cid, lower(hex(encode(text))) AS h FROM documents WHERE text <> ''), k AS (SELECT cid, substr(h, CAST(i * 2048 + 1 AS BIGINT), 2048) AS d FROM (SELECT *, unnest(range(0, CAST(ceil(length(h) / 2048.0) AS BIGINT))) AS i FROM c))
SELECT (SELECT CAST(sum(length(d) // 2) AS BIGINT) FROM (SELECT DISTINCT d FROM k)) AS chunk_bytes, (SELECT CAST(sum(octet_length(encode(text))) AS BIGINT) FROM documents) AS snapshot_bytes, (SELECT CAST(sum(length(h) // 2) AS BIGINT) FROM c) AS file_bytes""")
def w10_within(spark, sf):
    """All documents as one version: bytes of distinct chunks and of distinct files."""
    g = workload(spark, sf, "w10")
    f = g.file_root.select("cid", "size").distinct().agg(long(F.sum("size"), "file_bytes"))
    c = g.node.where("kind = 'chunk'").agg(long(F.sum("data_bytes"), "chunk_bytes"))
    return g.root.agg(long(F.sum("snapshot_bytes"), "snapshot_bytes")).join(c).join(f)


YEARS = "content AS (SELECT '/' || g || '.txt' AS cid, lower(hex(encode(text))) AS h FROM (" + sql.dump("lineitem", "CAST(year(l_shipdate) AS VARCHAR)") + "))"


@query("w13_large_file", sql.query(sql.cdc_chunks(PROFILES["lab"], YEARS), sql.lists(8), select=" UNION ALL ".join(f"SELECT file_id, {n} AS level, count(*) AS n FROM l{n} GROUP BY file_id" for n in range(11))))
def w13_large_file(spark, sf):
    """lineitem as one file a year, the profile's chunks and levels of its list."""
    from ..functions.chunking import chunk
    from ..functions.chunklist import Landmark, build_lists
    from ..functions.serde import node_hash

    li = snapshots.table(spark, sf, "lineitem")
    f = snapshots.from_dump(li, F.year("l_shipdate")).select(F.col("path").alias("file_id"), F.col("content").cast("binary").alias("content"))
    s = Scratch(spark)
    c = s.save(chunk(f, PROFILES["lab"]).select("file_id", "ordinal", "length", node_hash("chunk", None, F.col("data")).alias("hash")), "chunks")
    lists, _ = build_lists(c.select("file_id", "ordinal", "hash"), Landmark(8), s)
    top = c.groupBy("file_id").agg(F.lit(0).alias("level"), F.count(F.lit(1)).alias("n"))
    return top.unionByName(lists.groupBy("file_id", "level").agg(F.count(F.lit(1)).alias("n")))


@query("w15_moved", sql.query(sql.pages(), sql.fixed_chunks(), sql.tree(16), select="""SELECT coalesce(a.instance, b.instance) AS instance, coalesce(a.kind, b.kind) AS kind, CASE WHEN a.hash IS NULL THEN 'new' WHEN b.hash IS NULL THEN 'old' ELSE 'shared' END AS status, count(*) AS n, CAST(sum(coalesce(a.n_bytes, b.n_bytes)) AS BIGINT) AS bytes
  FROM (SELECT * FROM held WHERE version = 1) a FULL JOIN (SELECT * FROM held WHERE version = 2) b ON a.instance = b.instance AND a.hash = b.hash AND a.kind = b.kind AND a.n_bytes = b.n_bytes GROUP BY ALL"""))
def w15_moved(spark, sf):
    """A host's pages move to another directory: their subtree is shared, only directories above change."""
    g = workload(spark, sf, "w15")
    old = g.node.where("version = 1").withColumn("version", F.lit(2))
    return graph.diff(old, g.node.where("version = 2"), KEYS).drop("version")


@query("w16_append", sql.query(*sql.encoded("lines", sql.conversations(), 2), RATIO, select="SELECT instance, version, round(upload, 6) AS upload, round(across, 6) AS across FROM ratio"))
def w16_append(spark, sf):
    """Growing conversations: new bytes of each version against the whole."""
    return ratios(spark, sf, "w16", "lines").select(*KEYS, r6(F.col("upload"), "upload"), r6(F.col("across"), "across"))


@query("w17_assets", sql.query(*sql.encoded("fixed", sql.assets(), 0), select="SELECT instance, version, snapshot_bytes, n_nodes, n_sent, sent_data_bytes FROM log"))
def w17_assets(spark, sf):
    """Rarely changing tables: what three uploads send."""
    return log(spark, sf, "w17", "fixed").select(*KEYS, "snapshot_bytes", "n_nodes", "n_sent", "sent_data_bytes")


@query("w18_binary")
def w18_binary(spark, sf):
    """Binary assets gain little from compression."""
    return zipped(spark, sf, "w18", "fixed").agg(F.sum("raw").alias("raw"), F.sum("zipped").alias("zipped"))


@query("w22_slices", sql.query(sql.versions(), select="SELECT l.quality, l.toxic, count(*) AS n, CAST(sum(f.size) AS BIGINT) AS bytes, CAST(sum(f.size) FILTER (f.version = 1) AS BIGINT) AS first_bytes FROM files f JOIN labels l USING (doc_id) GROUP BY ALL"))
def w22_slices(spark, sf):
    lab = snapshots.table(spark, sf, "labels")
    f = files(spark, sf).join(lab, "doc_id").withColumn("size", F.octet_length("content"))
    return f.groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("n"), long(F.sum("size"), "bytes"), long(F.sum(F.when(F.col("version") == 1, F.col("size"))), "first_bytes"))


from . import catalog_ops  # noqa: E402, F401

__all__ = ["reached", "tops"]
