"""Building blocks of the SQL twins: an independent formulation, with hashes as hex text.

Each function gives a list of common table expressions; `query` joins them to one statement.
"""

from __future__ import annotations

from ..functions.chunking import BASE, LIST_K, MODULUS, PROFILES, ContentDefined
from ..functions.linkmodel import LINKS
from ..sources.snapshots import LOWER, UPPER, VERSIONS


def query(*parts: str, select: str) -> str:
    return "WITH RECURSIVE\n" + ",\n".join(p.strip() for p in parts) + "\n" + select


def versions(always: bool = False) -> str:
    pairs = ", ".join(f"({k}, {v})" for k, v in VERSIONS.items())
    edited = "f.version + 1 = 2" if always else "(f.q * 31 + f.doc_id * 3 + (f.version + 1) * 17) % 20 = 0"
    return f"""
vmax(instance, v_max) AS (VALUES {pairs}),
corpus AS (SELECT d.doc_id, d.lang, d.source, CAST(substr(d.source, 4) AS INTEGER) % 10 + 1 AS instance, d.doc_id // 20 AS q, coalesce(d.text, '') AS text FROM documents d),
items AS (SELECT count(*) AS n FROM benchmark),
fold AS (
  SELECT c.doc_id, c.lang, c.source, c.instance, c.q, v.v_max, 1 AS version, c.text, c.text AS before, 0 AS last_edit, false AS now FROM corpus c JOIN vmax v USING (instance)
  UNION ALL
  SELECT e.doc_id, e.lang, e.source, e.instance, e.q, e.v_max, e.version, CASE
      WHEN NOT e.hit THEN e.text
      WHEN (e.q + e.version) % 3 = 0 THEN substr(e.text, 1, e.pos) || coalesce(b.text, '') || substr(e.text, e.pos + 1)
      WHEN (e.q + e.version) % 3 = 1 THEN substr(e.text, 1, e.pos) || substr(e.text, e.pos + 41)
      ELSE substr(e.text, 1, e.pos) || translate(substr(e.text, e.pos + 1, 40), '{LOWER}', '{UPPER}') || substr(e.text, e.pos + 41) END,
    e.text, CASE WHEN e.hit THEN e.version ELSE e.last_edit END, e.hit
  FROM (SELECT f.doc_id, f.lang, f.source, f.instance, f.q, f.v_max, f.version + 1 AS version, f.text, f.last_edit, {edited} AS hit,
      (f.doc_id * 7 + (f.version + 1) * 13) % (length(f.text) + 1) AS pos FROM fold f WHERE f.version < f.v_max) e
  LEFT JOIN benchmark b ON b.item_id = (e.doc_id + e.version) % (SELECT n FROM items)),
files AS (
  SELECT instance, version, '/' || lang || '/' || source || '/' || doc_id || '.txt' AS path, lang, source, doc_id || '.txt' AS name, doc_id,
    CASE WHEN last_edit > 0 THEN last_edit WHEN q % 4 = 3 THEN 1 + (doc_id // 80) % v_max ELSE 1 END AS stamp, text, octet_length(encode(text)) AS size, md5(text) AS cid
  FROM fold WHERE NOT (q % 4 = 3 AND version < 1 + (doc_id // 80) % v_max) AND NOT (q % 25 = 7 AND version > 1 + q % v_max))"""


def fixed_chunks(size: int = 1024) -> str:
    return f"""
content AS (SELECT DISTINCT cid, lower(hex(encode(text))) AS h FROM files),
chunk AS (
  SELECT cid, i AS ordinal, substr(h, i * {2 * size} + 1, {2 * size}) AS d FROM (SELECT cid, h, unnest(range(0, CAST(ceil(length(h) / {2.0 * size}) AS BIGINT))) AS i FROM content)),
chunk_node AS (SELECT cid, ordinal, d, length(d) // 2 AS length, '01' || md5(unhex('0100000000' || d)) AS hash FROM chunk)"""


def line_chunks() -> str:
    return """
content AS (SELECT DISTINCT cid, text FROM files WHERE text <> ''),
piece AS (SELECT cid, string_split(text, chr(10)) AS p FROM content),
numbered AS (SELECT cid, p, unnest(range(0, len(p))) AS i FROM piece),
chunk AS (SELECT cid, i AS ordinal, lower(hex(encode(CASE WHEN i < len(p) - 1 THEN p[i + 1] || chr(10) ELSE p[i + 1] END))) AS d FROM numbered WHERE i < len(p) - 1 OR p[i + 1] <> ''),
chunk_node AS (SELECT cid, ordinal, d, length(d) // 2 AS length, '01' || md5(unhex('0100000000' || d)) AS hash FROM chunk)"""


FILE_CONTENT = "content AS (SELECT DISTINCT cid, lower(hex(encode(text))) AS h FROM files WHERE text <> '')"


def cdc_chunks(c: ContentDefined, content: str = FILE_CONTENT) -> str:
    """Content-defined chunks of content(cid, h): a row for each byte, its fingerprint from the bytes before it, and a recursion that takes one chunk of every content a step."""
    power, terms = 1, ["b"]
    for k in range(1, c.window):
        power = power * BASE % MODULUS
        terms.append(f"coalesce(lag(b, {k}) OVER w, 0) * {power}")
    back = f"f % {c.backup} = {c.backup - 1}" if c.backup else "false"
    if c.most is None and c.least <= 1:
        ends = "cut AS (SELECT cid, n, lag(hi, 1, 0) OVER (PARTITION BY cid ORDER BY hi) AS lo, hi FROM (SELECT cid, n, n AS hi FROM total UNION SELECT cid, n, hi FROM mark JOIN total USING (cid) WHERE main))"
    else:
        last = f"least(cut.hi + {c.most}, cut.n)" if c.most else "cut.n"
        wide = c.most - c.least + 1 if c.most else 1 << 60  # a chunk's end lies in two neighbouring stretches of this width
        ends = f"""marks AS MATERIALIZED (SELECT cid, k, list(hi ORDER BY hi) FILTER (main) AS mains, list(hi ORDER BY hi) FILTER (back) AS backs FROM (SELECT *, unnest([hi // {wide}, hi // {wide} - 1]) AS k FROM mark) GROUP BY cid, k),
cut(cid, n, lo, hi) AS (
  SELECT cid, n, CAST(-1 AS BIGINT), CAST(0 AS BIGINT) FROM total
  UNION ALL
  SELECT cid, n, lo, CASE WHEN m IS NOT NULL THEN m WHEN last = n THEN n WHEN b IS NOT NULL THEN b ELSE last END FROM (
    SELECT cut.cid, cut.n, cut.hi AS lo, {last} AS last, [x FOR x IN k.mains IF x >= cut.hi + {c.least} AND x <= {last}][1] AS m, [x FOR x IN k.backs IF x >= cut.hi + {c.least} AND x <= {last}][-1] AS b
    FROM cut LEFT JOIN marks k ON k.cid = cut.cid AND k.k = (cut.hi + {c.least}) // {wide} WHERE cut.hi < cut.n))"""
    return f"""
{content},
total AS MATERIALIZED (SELECT cid, CAST(length(h) // 2 AS BIGINT) AS n FROM content WHERE h <> ''),
byte AS (SELECT cid, i, x, CAST('0x' || x AS BIGINT) AS b FROM (SELECT cid, unnest(regexp_extract_all(h, '..')) AS x, unnest(range(1, length(h) // 2 + 1)) AS i FROM content WHERE h <> '')),
print AS (SELECT cid, i AS hi, ({" + ".join(terms)}) % {MODULUS} AS f FROM byte WINDOW w AS (PARTITION BY cid ORDER BY i)),
mark AS MATERIALIZED (SELECT cid, hi, f % {c.divisor} = {c.divisor - 1} AS main, {back} AS back FROM print WHERE f % {c.divisor} = {c.divisor - 1} OR {back}),
{ends},
chunk AS MATERIALIZED (SELECT cid, row_number() OVER (PARTITION BY cid ORDER BY lo) - 1 AS ordinal, lo, d FROM (
  SELECT b.cid, c.lo, string_agg(b.x, '' ORDER BY b.i) AS d FROM byte b ASOF JOIN (SELECT cid, lo FROM cut WHERE lo >= 0) c ON b.cid = c.cid AND b.i > c.lo GROUP BY ALL)),
chunk_node AS MATERIALIZED (SELECT cid, ordinal, lo, d, length(d) // 2 AS length, '01' || md5(unhex('0100000000' || d)) AS hash FROM chunk)"""


def group(src: str, k: int | None, n: int | None = None) -> str:
    """Entries (file_id, ordinal, hash) of one list level to those of the level above: cut at landmarks modulo k, or every n."""
    if n:
        g = f"SELECT file_id, ordinal, hash, ordinal // {n} AS g FROM ({src})"
    else:
        closing = f"CAST(('0x' || substr(hash, -15)) AS BIGINT) % {k} = {(k or 0) - 1}"
        g = f"""SELECT file_id, ordinal, hash, CASE WHEN max(g) OVER (PARTITION BY file_id) + 1 < count(*) OVER (PARTITION BY file_id) THEN g ELSE ordinal // 2 END AS g FROM (
          SELECT *, coalesce(sum(c) OVER (PARTITION BY file_id ORDER BY ordinal ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS g FROM (SELECT *, CASE WHEN {closing} THEN 1 ELSE 0 END AS c FROM ({src})))"""
    return f"SELECT file_id, CAST(g AS INTEGER) AS ordinal, '01' || md5(unhex('02' || printf('%08x', count(*)) || string_agg(hash, '' ORDER BY ordinal))) AS hash, count(*) AS n_children FROM ({g}) GROUP BY file_id, g"


def lists(k: int, levels: int = 10) -> str:
    """Landmark lists above chunk_node, and what a file points to; enough levels for the given tables."""
    parts = ["l0 AS MATERIALIZED (SELECT cid AS file_id, ordinal, hash FROM chunk_node)"]
    for n in range(1, levels + 1):
        below = f"SELECT file_id, ordinal, hash FROM l{n - 1} WHERE file_id IN (SELECT file_id FROM l{n - 1} GROUP BY file_id HAVING count(*) >= 2)"
        parts.append(f"l{n} AS MATERIALIZED ({group(below, k)})")
    parts.append("list_node AS (" + " UNION ALL ".join(f"SELECT file_id AS cid, hash, n_children FROM l{n}" for n in range(1, levels + 1)) + ")")
    ends = " UNION ALL ".join(f"SELECT file_id AS cid, 1 AS n_children, min(hash) AS kids FROM l{n} GROUP BY file_id HAVING count(*) = 1" for n in range(levels + 1))
    return ",\n".join([*parts, f"top AS ({ends})", "beneath AS (SELECT cid, hash FROM chunk_node UNION SELECT cid, hash FROM list_node)"])


FLAT = """
top AS (SELECT cid, count(*) AS n_children, string_agg(hash, '' ORDER BY ordinal) AS kids FROM chunk_node GROUP BY cid),
list_node AS (SELECT cid, hash, 0 AS n_children FROM chunk_node WHERE false),
beneath AS (SELECT DISTINCT cid, hash FROM chunk_node)"""


def _tops(tops: str) -> str:
    return f"""{tops.strip()},
file_data AS (SELECT f.*, coalesce(t.n_children, 0) AS n_children, coalesce(t.kids, '') AS kids, f.name || '|file|' || (1704067200 + f.stamp * 86400) || '|' || f.size AS meta FROM files f LEFT JOIN top t USING (cid)),
file_node AS (SELECT *, octet_length(encode(meta)) AS data_bytes, '01' || md5(unhex('03' || printf('%08x', n_children) || kids || lower(hex(encode(meta))))) AS hash FROM file_data)"""


_HELD = """
occur AS (
  SELECT f.instance, f.version, c.hash, 'chunk' AS kind, 5 + c.length AS n_bytes FROM files f JOIN chunk_node c USING (cid)
  UNION ALL SELECT f.instance, f.version, l.hash, 'list', 5 + 17 * l.n_children FROM files f JOIN list_node l USING (cid)
  UNION ALL SELECT instance, version, hash, 'file', 5 + 17 * n_children + data_bytes FROM file_node
  UNION ALL SELECT instance, version, hash, 'dir', 5 + 17 * n_children + data_bytes FROM dir_node),
held AS (SELECT DISTINCT instance, version, hash, kind, n_bytes FROM occur),
root AS (SELECT r.instance, r.version, r.hash AS root_hash, t.snapshot_bytes, t.n_files FROM dir_node r JOIN (SELECT instance, version, CAST(sum(size) AS BIGINT) AS snapshot_bytes, count(*) AS n_files FROM files GROUP BY ALL) t USING (instance, version) WHERE r.path = ''),
sent AS (SELECT instance, min(version) AS version, hash, kind, n_bytes FROM held GROUP BY instance, hash, kind, n_bytes)"""


def graph(tops: str = FLAT) -> str:
    """Files and directories over chunk_node; the trees of files are three directories deep."""
    dirs = lambda out, src, group, name: f"""
{out} AS (SELECT {group}, count(*) AS n_children, length({name}) + 8 AS data_bytes, lower(hex(encode({name} || '|dir|0|0'))) AS data, string_agg(hash, '' ORDER BY name) AS kids FROM {src} GROUP BY {group}),
{out}_node AS (SELECT *, '01' || md5(unhex('04' || printf('%08x', n_children) || kids || data)) AS hash FROM {out})"""  # noqa: E731
    flat = """,
body AS (
  SELECT DISTINCT hash, 'chunk' AS kind, 0 AS n_children, '' AS kids, d AS data FROM chunk_node
  UNION SELECT DISTINCT hash, 'file', n_children, kids, lower(hex(encode(meta))) FROM file_node
  UNION SELECT DISTINCT hash, 'dir', n_children, kids, data FROM dir_node),
edge AS (SELECT hash AS parent, i AS ordinal, substr(kids, CAST(i * 34 + 1 AS BIGINT), 34) AS child FROM (SELECT hash, kids, unnest(range(0, n_children)) AS i FROM body))"""
    return f"""
{_tops(tops)},
{dirs("source_dir", "file_node", "instance, version, lang, source", "source")},
{dirs("lang_dir", "(SELECT instance, version, lang, source AS name, hash FROM source_dir_node)", "instance, version, lang", "lang")},
{dirs("root_dir", "(SELECT instance, version, lang AS name, hash FROM lang_dir_node)", "instance, version", "''")},
dir_node AS (
  SELECT instance, version, '/' || lang || '/' || source AS path, n_children, kids, data_bytes, data, hash FROM source_dir_node
  UNION ALL SELECT instance, version, '/' || lang, n_children, kids, data_bytes, data, hash FROM lang_dir_node
  UNION ALL SELECT instance, version, '', n_children, kids, data_bytes, data, hash FROM root_dir_node),
{_HELD.strip()}{flat if tops == FLAT else ""}"""


def tree(depth: int, tops: str = FLAT) -> str:
    """The same for files(instance, version, path, name, size, stamp, cid) in directories at most `depth` below the root."""
    out = [_tops(tops), "placed AS (SELECT instance, version, substr(path, 1, length(path) - length(name) - 1) AS path, name, hash FROM file_node)"]
    deeper = ""
    for d in range(depth, -1, -1):
        src = f"SELECT instance, version, path, name, hash FROM placed WHERE length(path) - length(replace(path, '/', '')) = {d}{deeper}"
        out.append(f"""d{d} AS (SELECT instance, version, path, regexp_extract(path, '[^/]*$') AS name, count(*) AS n_children, string_agg(hash, '' ORDER BY name) AS kids FROM ({src}) GROUP BY instance, version, path),
n{d} AS (SELECT *, octet_length(encode(name)) + 8 AS data_bytes, '01' || md5(unhex('04' || printf('%08x', n_children) || kids || lower(hex(encode(name || '|dir|0|0'))))) AS hash FROM d{d})""")
        deeper = f" UNION ALL SELECT instance, version, substr(path, 1, length(path) - length(name) - 1), name, hash FROM n{d}"
    out.append("dir_node AS (" + " UNION ALL ".join(f"SELECT instance, version, path, n_children, kids, data_bytes, hash FROM n{d}" for d in range(depth + 1)) + ")")
    return ",\n".join([*out, _HELD.strip()])


def log() -> str:
    return """
per AS (SELECT instance, version, count(*) AS n_nodes, CAST(sum(n_bytes) AS BIGINT) AS graph_bytes, sum(n_bytes) AS own, sum(n_bytes) FILTER (kind = 'chunk') AS own_data FROM held GROUP BY ALL),
per_sent AS (SELECT instance, version, count(*) AS n_sent, coalesce(sum(n_bytes) FILTER (kind = 'chunk'), 0) AS sent_data, coalesce(sum(n_bytes) FILTER (kind <> 'chunk'), 0) AS sent_meta FROM sent GROUP BY ALL),
hit AS (SELECT a.instance, a.version, a.path, a.size, a.hash, a.cid, b.path IS NOT NULL AS hit FROM file_node a LEFT JOIN file_node b ON b.instance = a.instance AND b.version = a.version - 1 AND b.path = a.path AND b.stamp = a.stamp),
asked AS (SELECT instance, version, hash FROM hit WHERE NOT hit UNION SELECT h.instance, h.version, u.hash FROM hit h JOIN beneath u USING (cid) WHERE NOT hit UNION SELECT instance, version, hash FROM dir_node),
nq AS (SELECT instance, version, count(*) AS node_queries FROM asked GROUP BY ALL),
rq AS (SELECT instance, version, count(*) FILTER (hit) AS root_queries FROM hit GROUP BY ALL),
log AS (SELECT r.instance, r.version, r.snapshot_bytes, r.n_files, p.n_nodes, p.graph_bytes, p.own, p.own_data, coalesce(s.n_sent, 0) AS n_sent, nq.node_queries + rq.root_queries AS n_queries,
  CAST(coalesce(s.sent_data, 0) AS BIGINT) AS sent_data_bytes, CAST(coalesce(s.sent_meta, 0) AS BIGINT) AS sent_meta_bytes,
  r.version = min(r.version) OVER (PARTITION BY r.instance) AS is_full
  FROM root r JOIN per p USING (instance, version) JOIN nq USING (instance, version) JOIN rq USING (instance, version) LEFT JOIN per_sent s USING (instance, version)),
wire AS (SELECT *, CAST(n_queries * 18 + n_sent * 17 + sent_data_bytes + sent_meta_bytes + (ceil(n_queries / 50.0) + ceil(n_sent / 50.0)) * 32 AS BIGINT) AS wire_bytes FROM log)"""


def _files(source: str) -> str:
    """files(instance, version, path, name, stamp, text, size, cid) from a select of instance, version, path, stamp and text."""
    return f"files AS (SELECT *, regexp_extract(path, '[^/]*$') AS name, octet_length(encode(text)) AS size, md5(text) AS cid FROM ({source}))"


def revisions() -> str:
    """The evolving tree with the texts before each edit of odd documents under numbered names."""
    base = versions().replace("files AS (", "current AS (", 1)
    kept = """SELECT f.instance, f.version, '/' || f.lang || '/' || f.source || '/' || f.doc_id || '.' || (e.version - 1) || '.txt' AS path, e.version AS stamp, e.before AS text
  FROM fold f JOIN fold e ON e.doc_id = f.doc_id AND e.now AND e.version <= f.version WHERE f.q % 2 = 1 AND NOT (f.q % 4 = 3 AND f.version < 1 + (f.doc_id // 80) % f.v_max) AND NOT (f.q % 25 = 7 AND f.version > 1 + f.q % f.v_max)"""
    return base + ",\n" + _files(f"SELECT instance, version, path, stamp, text FROM current UNION ALL {kept}")


def pages() -> str:
    """Pages under their host and path, the busiest host moved in version 2."""
    return """url AS (SELECT page_id, string_split(url, '://')[-1] AS rest, coalesce(html, '') AS text FROM pages WHERE contains(url, '://')),
place AS (SELECT page_id, regexp_extract(rest, '^([^/?#]*)', 1) AS host, rtrim(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '/') AS p, text FROM url),
busiest AS (SELECT host AS h FROM place GROUP BY host ORDER BY count(*) DESC, host LIMIT 1),
""" + _files("""SELECT CASE string_split(host, '.')[-1] WHEN 'com' THEN 1 WHEN 'net' THEN 2 ELSE 3 END AS instance, v.version, CASE WHEN v.version = 2 AND host = h THEN '/moved' ELSE '' END || '/' || host || p || '/' || page_id || '.html' AS path, 1 AS stamp, text
  FROM place, busiest, (VALUES (1), (2)) v(version)""")


def conversations() -> str:
    """Growing files of turns."""
    return """turns AS (SELECT conv_id, turn, coalesce(role, '') || ': ' || coalesce(text, '') || chr(10) AS line FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
""" + _files("""SELECT conv_id % 10 + 1 AS instance, v.version, '/conv/' || conv_id % 16 || '/' || conv_id || '.txt' AS path, max(turn) AS stamp, string_agg(line, '' ORDER BY turn, line) AS text
  FROM turns JOIN (SELECT unnest(range(1, 9)) AS version) v ON turn < v.version GROUP BY conv_id, v.version""")


def _line(columns: str) -> str:
    """Columns of a row as text: name, or name:d for two decimals, name:t for times."""
    kinds = {"d": "CAST(CAST({} AS DECIMAL(18,2)) AS VARCHAR)", "t": "strftime({}, '%Y-%m-%d %H:%M:%S')", "": "CAST({} AS VARCHAR)"}
    return " || '|' || ".join(f"coalesce({kinds[c.partition(':')[2]].format(c.partition(':')[0])}, '')" for c in columns.split())


# The columns of the given tables, :d two decimals, :t times.
COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "supplier": "s_suppkey s_name s_nationkey s_acctbal:d",
    "customer": "c_custkey c_name c_nationkey c_acctbal:d c_mktsegment", "part": "p_partkey p_name p_brand p_type p_size p_retailprice:d",
    "orders": "o_orderkey o_custkey o_orderstatus o_totalprice:d o_orderdate:t o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity:d l_extendedprice:d l_discount:d l_tax:d l_returnflag l_linestatus l_shipdate:t",
}


def dump(table: str, group: str) -> str:
    return f"SELECT g, string_agg(line, chr(10) ORDER BY line) AS text FROM (SELECT {group} AS g, {_line(COLUMNS[table])} AS line FROM {table}) GROUP BY g"


def assets() -> str:
    small = " UNION ALL ".join(f"SELECT '/' || g || '.txt' AS path, text, 1 AS since FROM ({dump(t, repr(t))})" for t in ("region", "nation", "customer", "supplier", "part"))
    months = dump("orders", "strftime(o_orderdate, '%Y-%m')")
    last = "(SELECT max(strftime(o_orderdate, '%Y-%m')) FROM orders)"
    return _files(f"SELECT 1 AS instance, v.version, path, since AS stamp, text FROM ({small} UNION ALL SELECT '/orders-' || g || '.txt', text, CASE WHEN g = {last} THEN 3 ELSE 1 END FROM ({months})) JOIN (SELECT unnest(range(1, 4)) AS version) v ON v.version >= since")


def links() -> str:
    return "link(instance, kbit_s, overhead_s, link_r2) AS (VALUES " + ", ".join(f"({a}, CAST({b} AS DOUBLE), CAST({c} AS DOUBLE), CAST({d} AS DOUBLE))" for a, b, c, d in LINKS) + ")"


W1 = (versions(), fixed_chunks(), graph(), log())


def encoded(chunker: str, files: str | None = None, tree_depth: int | None = None) -> tuple[str, ...]:
    """Parts that encode files (by default the evolving tree's) with a chunker of plans.workloads."""
    chunks = {"fixed": fixed_chunks, "lines": line_chunks}.get(chunker, lambda: cdc_chunks(PROFILES[chunker]))()
    tops = lists(LIST_K[chunker]) if chunker in LIST_K else FLAT
    return (files or versions(), chunks, graph(tops) if tree_depth is None else tree(tree_depth, tops), log())
