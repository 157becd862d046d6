"""Worked examples, exact baselines and properties of the hash-graph engine."""

import hashlib
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from dagstore.functions import chunking, linkmodel, measures
from dagstore.functions.chunking import PROFILES, ContentDefined, FixedBlocks, Lines, WholeFile, chunk, cut
from dagstore.functions.chunklist import EveryN, Flat, Landmark, build_lists
from dagstore.functions.serde import node_hash, serialize, unpack
from dagstore.operators import baselines, graph, lifecycle, protocol, store
from dagstore.operators.encode import edges, encode
from dagstore.scratch import Scratch
from dagstore.plans import catalog
from dagstore.sources import snapshots

DAY = 1704067200


@pytest.fixture
def scratch(spark):
    return Scratch(spark)


def tree(spark, versions):
    """{version: {path: content}} as files of instance 1."""
    rows = [(1, v, p, v, bytearray(c)) for v, fs in versions.items() for p, c in fs.items()]
    d = spark.createDataFrame(rows, "instance int, version int, path string, stamp int, content binary")
    return d.select("instance", "version", "path", snapshots.day(F.lit(1)).alias("mtime"), "content")


TINY = {"/a/x.txt": b"same", "/a/y.txt": b"other", "/b/z.txt": b"same", "/b/w.txt": b"last"}
NEXT = {**TINY, "/b/w.txt": b"changed"}


@pytest.fixture(scope="module")
def tiny(spark):
    return encode(tree(spark, {1: TINY, 2: NEXT}), Scratch(spark), FixedBlocks(1024))


def brute_hash(kind, children, data):
    return b"\x01" + hashlib.md5(bytes([kind]) + len(children).to_bytes(4, "big") + b"".join(children) + data).digest()


def brute_root(files):
    """Root hash of a tree by plain recursion."""
    def of(name, part):
        if isinstance(part, bytes):
            kids = [brute_hash(1, [], part)] if part else []
            return brute_hash(3, kids, f"{name}|file|{DAY + 86400}|{len(part)}".encode())
        return brute_hash(4, [of(n, part[n]) for n in sorted(part)], f"{name}|dir|0|0".encode())

    top: dict = {}
    for p, c in files.items():
        at = top
        *dirs, name = p[1:].split("/")
        for d in dirs:
            at = at.setdefault(d, {})
        at[name] = c
    return of("", top)


def test_root_hash_equals_recursion(tiny):
    got = {r.version: bytes(r.root_hash) for r in tiny.root.collect()}
    assert got == {1: brute_root(TINY), 2: brute_root(NEXT)}


def test_tiny_tree_shares_contents(spark, tiny):
    (shared,) = graph.shared_contents(tiny.body).collect()
    assert bytes(shared.child) == brute_hash(1, [], b"same") and shared.n_parents == 2


def test_one_change_changes_its_ancestors_only(tiny):
    got = {(r.kind, r.status): r.n for r in graph.diff(tiny.node.where("version = 1"), tiny.node.where("version = 2")).collect()}
    assert got == {("chunk", "shared"): 2, ("chunk", "old"): 1, ("chunk", "new"): 1, ("file", "shared"): 3, ("file", "old"): 1, ("file", "new"): 1, ("dir", "shared"): 1, ("dir", "old"): 2, ("dir", "new"): 2}


def test_assembly_from_shuffled_nodes(tiny):
    bag = graph.serialized(tiny.body).select("bytes").orderBy(F.rand(3))
    key = lambda df: Counter((bytes(r.parent), r.ordinal, bytes(r.child)) for r in df.collect())
    assert key(graph.assemble(bag)) == key(edges(tiny.body))


def test_sanitize_missing_roots(spark, tiny, scratch):
    root = tiny.root.where("version = 1").select(F.col("root_hash").alias("hash"))
    stray = tiny.body.limit(2).withColumn("hash", F.unhex(F.lit("01" + "00" * 16)))
    kept = graph.sanitize(tiny.body.unionByName(stray), root, scratch)
    one = tiny.node.where("version = 1")
    assert {bytes(r.hash) for r in kept.select("hash").collect()} == {bytes(r.hash) for r in one.select("hash").collect()}
    lost = tiny.body.where(F.col("hash") != bytearray(brute_hash(1, [], b"same")))
    assert [bytes(r.hash) for r in graph.missing(lost, edges(lost)).collect()] == [brute_hash(1, [], b"same")]
    assert graph.roots(tiny.body, edges(tiny.body)).count() == 2
    assert not graph.is_rooted(tiny.body, edges(tiny.body), scratch)
    v1 = tiny.body.join(one.select("hash"), "hash", "left_semi")
    assert graph.is_rooted(v1, edges(v1), scratch)
    assert graph.is_acyclic(edges(tiny.body), scratch)
    loop = spark.createDataFrame([(bytearray(b"a"), bytearray(b"b")), (bytearray(b"b"), bytearray(b"a"))], "parent binary, child binary")
    assert not graph.is_acyclic(loop, scratch)


def test_pack_and_unpack(spark):
    d = spark.createDataFrame([("list", [bytearray(b"\x01" + bytes(16)), bytearray(b"\x01" + b"\x07" * 16)], bytearray(b"")), ("chunk", [], bytearray(b"abc")), ("dir", None, None)], "kind string, children array<binary>, data binary")
    out = d.withColumn("n", unpack(serialize(F.col("kind"), F.col("children"), F.col("data")))).select("kind", F.coalesce("children", F.array().cast("array<binary>")).alias("c"), F.coalesce("data", F.lit(b"")).alias("d"), "n.*").collect()
    assert all(r.kind == r["kind"] and r.c == r.children and r.d == r.data for r in out)
    r = spark.range(1).select(node_hash("chunk", None, F.lit(b"x"), "sha256").alias("h")).first()
    assert bytes(r.h) == b"\x03" + hashlib.sha256(b"\x01\0\0\0\0x").digest()


# chunking


def brute_cut(content, c: ContentDefined):
    """The rule byte by byte."""
    ends, start, n = [], 0, len(content)
    fp = [sum(content[j] * pow(chunking.BASE, i - j, chunking.MODULUS) for j in range(max(0, i - c.window + 1), i + 1)) % chunking.MODULUS for i in range(n)]
    while start < n:
        backup, end = None, None
        for at in range(start + 1, n + 1):
            size = at - start
            if size >= c.least:
                if fp[at - 1] % c.divisor == c.divisor - 1:
                    end = at
                    break
                if c.backup and fp[at - 1] % c.backup == c.backup - 1:
                    backup = at
            if c.most is not None and size == c.most:
                end = backup or at
                if at == n:
                    end = n  # the file ends here anyway
                break
        end = end or n
        ends.append(end)
        start = end
    return ends


def test_cuts_equal_brute_force():
    r = random.Random(1)
    lab = PROFILES["lab"]
    cases = [b"", b"x", bytes(9000), r.randbytes(115), r.randbytes(700), r.randbytes(701), r.randbytes(20000), b"abc" * 3000, bytes(r.choices(b"ab", k=5000))]
    for how in (lab, chunking.ONE_DIVISOR["lab"], chunking.window_minmax(16, 115, 700, 135)):
        for c in cases:
            assert cut(c, how) == brute_cut(c, how)


def test_segments_do_not_change_cuts(monkeypatch):
    data = random.Random(2).randbytes(50000)
    whole = cut(data, PROFILES["mid"])
    monkeypatch.setattr(chunking, "SEGMENT", 777)
    assert cut(data, PROFILES["mid"]) == whole


def test_local_insert_keeps_far_chunks():
    data = random.Random(3).randbytes(60000)
    edited = data[:30000] + b"inserted" + data[30000:]
    pieces = lambda x: [x[a:b] for a, b in zip([0, *cut(x, PROFILES["lab"])], cut(x, PROFILES["lab"]))]
    old, new = pieces(data), pieces(edited)
    assert b"".join(new) == edited and len(set(new) - set(old)) <= 4
    assert all(115 <= len(p) <= 700 for p in new[:-1])


def test_two_thresholds_change_less_than_one_divisor():
    data = random.Random(4).randbytes(400_000)
    def change(how):
        ends = cut(data, how)
        size = [b - a for a, b in zip([0, *ends], ends)]
        return sum(x * x for x in size) / sum(size)

    assert change(PROFILES["lab"]) < change(chunking.ONE_DIVISOR["lab"])


def test_cutters_rebuild_contents(spark):
    rows = [(1, bytearray(b"a\nbb\n\nccc")), (2, bytearray(b"")), (3, None), (4, bytearray("ñ\né".encode() * 400)), (5, bytearray(b"\n"))]
    files = spark.createDataFrame(rows, "file_id long, content binary")
    for how in (WholeFile(), FixedBlocks(3), Lines(), PROFILES["lab"]):
        got = {}
        for r in chunk(files, how).orderBy("file_id", "ordinal").collect():
            got[r.file_id] = got.get(r.file_id, b"") + bytes(r.data)
            assert r.length == len(r.data)
        assert got == {k: bytes(c) for k, c in rows if c}


# lists


def test_lists_end_and_rebuild(spark, scratch):
    rows = [(f, i, bytearray(hashlib.md5(f"{f}.{i}".encode()).digest())) for f, n in ((1, 1), (2, 2), (3, 300), (4, 40)) for i in range(n)]
    rows += [(5, i, bytearray(b"\xff" * 16)) for i in range(6)]  # every hash a landmark, and all equal
    c = spark.createDataFrame(rows, "file_id long, ordinal int, hash binary")
    want = {}
    for f, _, h in sorted(rows, key=lambda x: x[:2]):
        want.setdefault(f, []).append(bytes(h))
    for how in (Flat(), EveryN(8), Landmark(8), Landmark(2)):
        lists, tops = build_lists(c, how, scratch)
        inner = {bytes(r.hash): [bytes(x) for x in r.children] for r in lists.collect()}
        leaf = lambda hs: [y for h in hs for y in (leaf(inner[h]) if h in inner else [h])]  # noqa: E731, B023
        got = {r.file_id: leaf([bytes(x) for x in r.children]) for r in tops.collect()}
        assert got == want
        if not isinstance(how, Flat):
            assert all(len(r.children) < 2 for r in tops.collect())
            assert lists.where("file_id = 1").count() == 0


def test_lists_of_many_levels_keep_every_file(spark, scratch):
    c = spark.range(5000).select(F.lit(1).alias("file_id"), F.col("id").cast("int").alias("ordinal"), node_hash("chunk", None, F.col("id").cast("string").cast("binary")).alias("hash"))
    c = c.unionByName(c.where("ordinal < 3000").withColumn("file_id", F.lit(2)))
    lists, tops = build_lists(c, EveryN(2), scratch)
    assert {r.file_id: len(r.children) for r in tops.collect()} == {1: 1, 2: 1}
    assert lists.agg(F.max("level")).first()[0] == 13


def test_ten_megabyte_example(spark):
    r = measures.change_overhead(spark.createDataFrame([(10_000_000,)], "file_bytes long")).first()
    assert (r.n_chunks, r.level1, r.level2, r.flat_list) == (2500, 11, 1, 42500)
    assert r.flat_change > 46000 and r.tree_change < 8500


# upload and store


def test_strategies_send_the_same(spark, tiny, scratch):
    e, one, two = edges(tiny.body), tiny.node.where("version = 1"), tiny.node.where("version = 2")
    root = tiny.root.where("version = 2").select(F.col("root_hash").alias("hash"))
    key = lambda df: {bytes(r.hash) for r in df.select("hash").collect()}
    by_hash = key(protocol.absent(two, one))
    asked, sent = protocol.absent_by_root(e, root, one.select("hash", F.lit(True).alias("complete")), scratch)
    assert key(sent) == by_hash == key(protocol.sent_by_hash(tiny.node).where("version = 2"))
    assert asked.count() == 1 + 2 + 2 + 1  # root, directories, members of the changed one, its new chunk
    # an interrupted upload left the new root without its children
    index = one.select("hash", F.lit(True).alias("complete")).unionByName(root.select("hash", F.lit(False).alias("complete")))
    _, again = protocol.absent_by_root(e, root, index, scratch)
    _, three = protocol.absent_by_root(e, root, index, scratch, three_way=True)
    assert key(again) == by_hash and key(three) == by_hash - key(root)


def test_restart_and_batches(spark, tiny):
    sent = protocol.sent_by_hash(tiny.node)
    parts = protocol.restart(sent, [F.col("hash")], 0.7).groupBy("version").agg(F.sum("n").alias("n")).collect()
    assert {r.version: r.n for r in parts} == {r.version: r["count"] for r in sent.groupBy("version").count().collect()}
    b = protocol.batches(sent, [F.col("hash")], 3)
    assert b.groupBy("version", "batch").count().agg(F.max("count")).first()[0] == 3


def test_store_round_trip_delete_compact(spark, tiny, scratch, tmp_path):
    st = store.GraphStore(spark, f"file://{tmp_path}/s")
    n = st.put(tiny.body)
    assert n == tiny.body.count() and st.put(tiny.body) == 0
    roots = {r.version: bytes(r.root_hash) for r in tiny.root.collect()}
    for v, h in roots.items():
        st.finalize(1, v, f"v{v}", h, "me")
    with pytest.raises(ValueError, match="not complete"):
        st.finalize(1, 9, "x", b"\x01" + bytes(16))
    out = store.extract(st.data, tiny.root.select("version", F.col("root_hash").alias("hash")), scratch)
    got = {}
    for r in out.collect():
        got.setdefault(r.version, {})[r.path] = bytes(r.content)
    assert got == {1: TINY, 2: NEXT}
    lazy = store.extract(st.data, tiny.root.select("version", F.col("root_hash").alias("hash")), scratch, "/a/")
    assert {r.path for r in lazy.collect()} == {"/a/x.txt", "/a/y.txt"}
    assert st.delete("instance = 1 and version = 1") == 4 and st.index.count() == n - 4
    assert [r.version for r in st.versions(1).collect()] == [2]
    assert st.compact() == 4  # old chunk, file and two directories
    again = store.extract(st.data, tiny.root.where("version = 2").select("version", F.col("root_hash").alias("hash")), scratch)
    assert {r.path: bytes(r.content) for r in again.collect()} == NEXT


def test_store_counts_stage_lock_and_revive(spark, tiny, tmp_path):
    st = store.GraphStore(spark, f"file://{tmp_path}/s")
    roots = {r.version: bytes(r.root_hash) for r in tiny.root.collect()}
    held = lambda v: tiny.body.join(tiny.node.where(F.col("version") == v).select("hash"), "hash", "left_semi")
    st.begin(1)
    with pytest.raises(store.Locked):
        store.GraphStore(spark, st.path).begin(1)
    st.put(held(1), 1)
    assert st.staged(1).count() == held(1).count() and st.collect() == 0  # nothing staged goes
    st.finalize(1, 1, "one", roots[1])
    assert not st.staged().head(1) and st.collect() == 0
    st.begin(1)  # an upload that is given up
    st.put(held(2), 1)
    st.end(1)
    r = tiny.root.select(F.col("root_hash").alias("root"))
    assert {x.complete for x in st.has_graph(r).collect()} == {True}
    want = store.refcounts(edges(tiny.body), tiny.root.where("version = 1").select(F.col("root_hash").alias("hash")))
    key = lambda df: {(bytes(x.hash), x.refs) for x in df.collect()}
    assert key(st.refs) == key(want)
    st.finalize(1, 2, "two", [roots[2], roots[1]])  # a version of two roots
    assert st.versions().where("version = 2").count() == 2
    assert st.delete("version = 1") == 0  # version 2 holds it as well
    assert st.delete("version = 2") == tiny.body.count() and st.index.count() == 0 and not st.refs.head(1)
    assert st.put(held(2)) == held(2).count()  # taken back from containers that were not compacted
    assert st.compact() == 4 and st.data.count() == held(2).count() == st.index.count()
    assert st.put(held(1)) == 4
    assert st.collect() == tiny.body.count() and st.compact() == tiny.body.count() and st.data.count() == 0


def test_compaction_that_breaks_off_loses_nothing(spark, tiny, tmp_path, monkeypatch):
    st = store.GraphStore(spark, f"file://{tmp_path}/s")
    st.put(tiny.body)
    st.record(tiny.root.select("instance", "version", F.lit("x").alias("name"), "root_hash", F.lit("").alias("owner")))
    st.delete("version = 1")
    left = st.index.count()

    def fail(*_):
        raise OSError("no manifest")

    with monkeypatch.context() as m:
        m.setattr(st, "_claim", fail)
        with pytest.raises(OSError, match="no manifest"):
            st.compact()
    (tmp_path / "s" / "manifest" / "000000000099").write_text('{"data": [')  # a writer that died within its manifest
    assert st.index.count() == left and st.data.count() == tiny.body.count()
    assert st.compact() == 4 and st.data.count() == left


def test_release_equals_mark_and_sweep(spark, tiny, scratch):
    e = edges(tiny.body)
    roots = tiny.root.select("version", F.col("root_hash").alias("hash"))
    gone = store.release(e, store.refcounts(e, roots), roots.where("version = 1").select("hash"), scratch)
    alive = store.live(e, roots.where("version = 2").select("hash"), scratch)
    key = lambda df: {bytes(r.hash) for r in df.select("hash").collect()}
    assert key(gone) == key(tiny.body) - key(alive)


def test_set_based_upload_equals_sequence(spark, sf):
    """One aggregate over all versions sends what a store fed version by version asks for."""
    from dagstore.plans.workloads import graph as workload

    g = workload(spark, sf)
    one = g.node.where("instance = 4").select("version", F.hex("hash").alias("h")).distinct().collect()
    by = {}
    for r in one:
        by.setdefault(r.version, set()).add(r.h)
    have, want = set(), {}
    for v in sorted(by):
        want[v] = by[v] - have
        have |= by[v]
    got = {}
    for r in protocol.sent_by_hash(g.node.where("instance = 4")).select("version", F.hex("hash").alias("h")).collect():
        got.setdefault(r.version, set()).add(r.h)
    assert {v: s for v, s in want.items() if s} == got


# baselines


def test_delta_rebuilds():
    r = random.Random(5)
    for _ in range(40):
        old = r.randbytes(r.randrange(3000))
        at = r.randrange(len(old) + 1)
        new = r.choice((old[:at] + b"zz" + old[at:], old[at:], old + old[:at], r.randbytes(500), b"", old[:at] + old[at + 40 :]))
        parts = baselines.delta(old, new, 64)
        assert baselines.rebuild(old, parts) == new
    old = r.randbytes(64 * 50)
    lits = sum(len(p) for p in baselines.delta(old, old[:1000] + b"x" + old[1000:], 64) if not isinstance(p, tuple))
    assert lits <= 66


# measures


def test_floats_have_their_bits(spark):
    import struct

    from dagstore.plans.workloads import float_hex

    r = random.Random(4)
    xs = [0.0, 1.0, -1.0, 0.1, -2.5, 2.0**-126, 2.0**-130, -(2.0**-149), 3.4e38, *(struct.unpack("<f", r.randbytes(4))[0] for _ in range(300))]
    xs = [x for x in xs if x == x and abs(x) != float("inf")]
    d = spark.createDataFrame([(x,) for x in xs], "x float").select("x", float_hex(F.col("x")).alias("h"))
    assert all(bytes.fromhex(row.h) == struct.pack("<f", row.x) for row in d.collect())


def test_predictor_and_corruption(spark):
    row = linkmodel.links(spark).where("instance = 1").select(linkmodel.predict(F.lit(5 * 1024 * 1024)).alias("s")).first()
    assert round(row.s) == 244
    assert round(measures.corruption_interval() / 2**30, 1) == 9.2


def test_bandwidth_drops_outliers(spark):
    rows = [("i", 3.0 + k / 200, float(k)) for k in range(100)] + [("i", 500.0, 50.0)]
    b = measures.bandwidth(spark.createDataFrame(rows, "instance string, upload_s double, kbits double"), ["instance"]).first()
    assert abs(b.kbit_s - 200) < 1e-6 and abs(b.overhead_s - 3) < 1e-6 and b.n == 100 and b.r2 > 0.999


def test_expected_shape(spark, sf):
    """On incremental uploads the graph sends less than whole-file methods, and these less than everything."""
    from dagstore.plans import catalog_more as c

    d = {(r.is_full, r.method): r.bytes for r in c.w08_duel_plain(spark, sf).collect()}
    assert d[(False, "file dedup")] <= d[(False, "hard links")] < d[(False, "none")]
    assert d[(False, "zipped upload")] < d[(False, "plain upload")]
    assert d[(False, "same-path delta, gzip")] < d[(False, "same-path delta")]
    r = c.flagship(spark, sf).where("version > 1").agg(F.max("upload")).first()[0]
    assert r < 1


def test_lifecycle_and_cache(spark):
    ev = spark.createDataFrame([(1, 1, 1, "created"), (1, 1, 2, "transferred"), (1, 1, 3, "restored")], "instance int, version int, ts int, event string")
    r = lifecycle.state(ev, ["instance", "version"], ["ts"]).first()
    assert (r.state, r.n_illegal) == ("restored", 1)
    jobs = spark.createDataFrame([(1, 0, 10), (1, 5, 8), (1, 10, 12)], "k int, started int, ended int")
    assert lifecycle.max_concurrent(jobs, ["k"]).first().most == 2


def test_empty_and_swapped_trees(spark, scratch):
    none = encode(tree(spark, {1: TINY}).limit(0), scratch)
    assert none.node.count() == 0 and none.body.count() == 0
    g = encode(tree(spark, {1: {"/a": b"file"}, 2: {"/a/b": b"file"}}), scratch)
    assert {r.version: bytes(r.root_hash) for r in g.root.collect()} == {1: brute_root({"/a": b"file"}), 2: brute_root({"/a/b": b"file"})}


def test_trickle_replay_adds_nothing(spark, sf):
    from dagstore.streaming import streams

    rows = streams.trickle(spark, sf, Scratch(spark)).collect()
    assert len(rows) > 1 and all(r.again == 0 for r in rows) and sum(r.added for r in rows) > 0


def test_plans(spark, sf):
    """Filters reach the scan, and anti-joins carry no payload."""
    d = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_quantity > 45").select("l_returnflag")
    plan = d._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in plan
    from dagstore.plans.workloads import graph as workload

    g = workload(spark, sf)
    absent = protocol.absent(g.node.where("version = 2").select("hash"), g.node.where("version = 1"))
    assert "data#" not in absent._jdf.queryExecution().executedPlan().toString()


def test_halving_takes_more_rows_than_a_recursion_may_have(spark, tmp_path):
    odd = [None, None, 0, -5, -(2**63), 2**62 - 1, 2**62, 2**63 - 1, 2**63 - 1]
    rows = spark.range(1, 80_000).withColumnRenamed("id", "doc_id").unionByName(spark.createDataFrame([(x,) for x in odd], "doc_id long"))
    rows.write.parquet(f"{tmp_path}/documents.parquet")
    got = catalog.queries()["op_recursive"](spark, str(tmp_path)).collect()
    assert {r.doc_id: r.steps for r in got} == {x: x.bit_length() if x and x > 0 else 0 for x in [*odd, *range(1, 80_000)]}
    assert len(got) == 79_999 + len(set(odd))


def test_a_node_of_many_children_unpacks_in_linear_time(spark, tmp_path):
    from time import monotonic

    def took(n):
        kids = F.transform(F.sequence(F.lit(1), F.lit(n)), lambda i: F.unhex(F.concat(F.lit("01"), F.md5(i.cast("string").cast("binary")))))
        spark.range(1).select(serialize("dir", kids, F.lit(b"payload")).alias("bytes")).write.parquet(f"{tmp_path}/{n}")
        start = monotonic()
        (r,) = spark.read.parquet(f"{tmp_path}/{n}").select(unpack(F.col("bytes")).alias("n")).select("n.*").collect()
        assert (r.kind, bytes(r.data), len(r.children)) == ("dir", b"payload", n)
        assert [bytes(r.children[k - 1]) for k in (1, 2, n)] == [b"\x01" + hashlib.md5(str(k).encode()).digest() for k in (1, 2, n)]
        return monotonic() - start

    took(10)
    assert took(200_000) < 30


def test_assembly_ignores_bytes_of_no_kind(spark, tiny):
    bag = graph.serialized(tiny.body).select("bytes")
    odd = spark.createDataFrame([(None,), (bytearray(b"\x09\0\0\0\0what"),)], "bytes binary")
    key = lambda df: Counter((bytes(r.parent), r.ordinal, bytes(r.child)) for r in df.collect())
    assert key(graph.assemble(bag.unionByName(odd).unionByName(bag))) == key(edges(tiny.body))
