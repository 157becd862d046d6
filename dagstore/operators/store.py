"""The graph store: containers of nodes, an index of hashes apart from payloads, reference counts and a registry of versions.

Every change writes a container, a folder c=<id> for each table that it adds to, and then a new
manifest, which lists the containers that count; what no manifest names does not exist. So a change
that breaks off leaves the store as it was, and compaction writes survivors before it forgets the old
containers. Tables:

data: hash, kind, children, data. index: hash, kind, n_bytes, children, no payload. refs: changes of
reference counts, by pointers from stored nodes and by version roots. life: -1 where a node was released,
+1 where a later put took it back before compaction. staging: nodes of uploads under way. registry:
version roots, and tombstones of deleted ones; a version may have several roots.

A put is an anti-join, so repeating one changes nothing. One upload of an instance runs at a time.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.serde import n_bytes
from ..scratch import Scratch, remove
from .graph import reach
from .loops import MOST_ROUNDS, walk

REGISTRY = "instance int, version int, name string, root_hash binary, state string, owner string"
TABLES = {
    "data": "hash binary, kind string, children array<binary>, data binary, c string",
    "index": "hash binary, kind string, n_bytes long, children array<binary>, c string",
    "refs": "hash binary, delta long, c string",
    "life": "hash binary, alive long, c string",
    "staging": "instance int, hash binary, at long, c string",
    "registry": REGISTRY + ", at long, c string",
}


class Locked(RuntimeError):
    """Another upload of the instance is under way, or another writer was faster."""


class GraphStore:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path, self.held = spark, path, set()

    # ------------------------------------------------------------ containers

    def _hadoop(self, name: str):
        sc = self.spark.sparkContext
        p = sc._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")  # noqa: SLF001
        return p, p.getFileSystem(sc._jsc.hadoopConfiguration())  # noqa: SLF001

    def _claim(self, name: str, content: str = "") -> None:
        """Create a file that must not be there yet; the file system lets one writer win."""
        p, system = self._hadoop(name)
        try:
            out = system.create(p, False)
        except Exception as e:  # noqa: BLE001
            if "exist" in str(e).lower():
                raise Locked(name) from None
            raise
        out.write(bytearray(content.encode()))
        out.close()

    def _manifest(self) -> tuple[int, dict[str, list[str]]]:
        """Number and content (table -> containers) of the newest manifest that was written to its end."""
        p, system = self._hadoop("manifest")
        found = sorted((f.getPath().getName() for f in system.listStatus(p)), reverse=True) if system.exists(p) else []
        for name in found:
            text = self.spark.read.text(f"{self.path}/manifest/{name}", wholetext=True).first()
            if text and text[0].endswith("\n"):
                return int(name), json.loads(text[0])
        return 0, {}

    def _table(self, name: str) -> DataFrame:
        ids = self._manifest()[1].get(name, [])
        if not ids:
            return self.spark.createDataFrame([], TABLES[name])
        return self.spark.read.schema(TABLES[name]).option("basePath", f"{self.path}/{name}").parquet(*(f"{self.path}/{name}/c={c}" for c in ids))

    def _commit(self, tables: dict[str, DataFrame], forget: dict[str, list[str]] | None = None) -> None:
        """Write tables as one container, then the manifest that names it and no longer names those to forget."""
        c = uuid.uuid4().hex
        for name, df in tables.items():
            df.write.parquet(f"{self.path}/{name}/c={c}")
        number, old = self._manifest()
        gone = {t: set(ids) for t, ids in (forget or {}).items()}
        now = {t: [x for x in old.get(t, []) if x not in gone.get(t, ())] + ([c] if t in tables else []) for t in TABLES}
        self._claim(f"manifest/{number + 1:012d}", json.dumps(now) + "\n")
        for t, ids in gone.items():
            for x in ids:
                remove(self.spark, f"{self.path}/{t}/c={x}")

    # ------------------------------------------------------------ nodes

    @property
    def data(self) -> DataFrame:
        return self._table("data").drop("c")

    @property
    def index(self) -> DataFrame:
        """Nodes that are stored: in a container and not released."""
        lost = self._table("life").groupBy("hash").agg(F.sum("alive").alias("_a")).where("_a < 0")
        every = self._table("index")
        return every.join(lost, "hash", "left_anti") if self._manifest()[1].get("life") else every

    @property
    def edge(self) -> DataFrame:
        """(parent, ordinal, child) of the stored nodes."""
        return self.index.select(F.col("hash").alias("parent"), F.posexplode("children").alias("ordinal", "child"))

    @property
    def refs(self) -> DataFrame:
        """(hash, refs): pointers from stored nodes, and one for each version root."""
        return self._table("refs").groupBy("hash").agg(F.sum("delta").alias("refs")).where("refs <> 0")

    def put(self, nodes: DataFrame, instance: int | None = None) -> int:
        """Add nodes (hash, kind, children, data) that are not stored; returns how many. With an instance they are staged until its upload ends."""
        scratch = Scratch(self.spark)
        new = nodes.select("hash", "kind", "children", "data").dropDuplicates(["hash"]).join(self.index.select("hash"), "hash", "left_anti")
        new = scratch.save(new, "put")
        n = new.count()
        if not n:
            return 0
        there = self._table("index").select("hash")  # released nodes may still lie in a container
        fresh = scratch.save(new.join(there, "hash", "left_anti"), "fresh")
        tables = {
            "data": fresh,
            "index": fresh.select("hash", "kind", n_bytes(F.col("children"), F.col("data")).alias("n_bytes"), "children"),
            "refs": new.select(F.explode("children").alias("hash")).groupBy("hash").agg(F.count(F.lit(1)).alias("delta")),
        }
        back = new.join(fresh.select("hash"), "hash", "left_anti").select("hash", F.lit(1).cast("long").alias("alive"))
        if back.head(1):
            tables["life"] = back
        if instance is not None:
            tables["staging"] = new.select(F.lit(instance).cast("int").alias("instance"), "hash", F.lit(self._manifest()[0]).cast("long").alias("at"))
        self._commit(tables)
        return n

    def has(self, hashes: DataFrame) -> DataFrame:
        return hashes.join(self.index.select("hash").withColumn("held", F.lit(True)), "hash", "left").na.fill(False, ["held"])

    def get(self, hashes: DataFrame) -> DataFrame:
        """Nodes by hash; the index tells which containers to open."""
        asked = Scratch(self.spark).save(self.index.join(hashes.select("hash").distinct(), "hash", "left_semi").select("hash", "c"), "asked")
        where = [r.c for r in asked.select("c").distinct().toLocalIterator()]  # names of containers, not nodes
        return self._table("data").where(F.col("c").isin(where)).join(asked.select("hash"), "hash", "left_semi").drop("c")

    def has_graph(self, roots: DataFrame) -> DataFrame:
        """(root, complete) for roots(root): whether everything under it is stored."""
        under = reach(self.edge, roots.select("root").distinct(), Scratch(self.spark))
        lost = under.join(self.index.select("hash"), "hash", "left_anti").select("root").distinct().withColumn("_l", F.lit(True))
        return roots.select("root").distinct().join(lost, "root", "left").select("root", F.col("_l").isNull().alias("complete"))

    def size(self, roots: DataFrame) -> DataFrame:
        """(root, n_nodes, n_bytes) of the distinct stored nodes under each of roots(root)."""
        under = reach(self.edge, roots.select("root").distinct(), Scratch(self.spark))
        return under.join(self.index.select("hash", "n_bytes"), "hash").groupBy("root").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("n_bytes").cast("long").alias("n_bytes"))

    # ------------------------------------------------------------ versions

    def begin(self, instance: int) -> None:
        """Start an upload; raises Locked while another one of the instance is under way."""
        self._claim(f"locks/instance={instance}")
        self.held.add(instance)

    def end(self, instance: int) -> None:
        """End or break off an upload; what it put stays staged until the instance's next version is recorded."""
        p, system = self._hadoop(f"locks/instance={instance}")
        system.delete(p, False)
        self.held.discard(instance)

    def staged(self, instance: int | None = None) -> DataFrame:
        """(instance, hash) put by uploads whose instance has recorded no version since; they count as stored, and collection spares them."""
        done = self._table("registry").groupBy("instance").agg(F.max("at").alias("_done"))
        s = self._table("staging").join(done, "instance", "left").where("_done is null or at >= _done").select("instance", "hash").distinct()
        return s if instance is None else s.where(F.col("instance") == instance)

    def record(self, versions: DataFrame) -> None:
        """Record versions (instance, version, name, root_hash, owner), several roots of one as several rows, if all under them is stored."""
        scratch = Scratch(self.spark)
        v = scratch.save(versions.select("instance", "version", "name", "root_hash", F.lit("stored").alias("state"), "owner", F.lit(self._manifest()[0]).cast("long").alias("at")), "versions")
        under = walk(self.edge, v.select(F.col("root_hash").alias("hash")), scratch)
        if under.join(self.index.select("hash"), "hash", "left_anti").head(1):
            raise ValueError("the version's graph is not complete")
        self._commit({"registry": v, "refs": v.groupBy(F.col("root_hash").alias("hash")).agg(F.count(F.lit(1)).alias("delta"))})

    def finalize(self, instance: int, version: int, name: str, root_hash: bytes | list[bytes], owner: str = "") -> None:
        """Record one version once its whole graph is here, and end its upload."""
        if instance not in self.held:
            self.begin(instance)
        try:
            roots = [root_hash] if isinstance(root_hash, bytes | bytearray) else root_hash
            self.record(self.spark.createDataFrame([(instance, version, name, bytearray(r), owner) for r in roots], "instance int, version int, name string, root_hash binary, owner string"))
        finally:
            self.end(instance)

    def versions(self, instance: int | None = None) -> DataFrame:
        r = self._table("registry").drop("at", "c")
        gone = r.where("state = 'deleted'").select("instance", "version")
        r = r.where("state = 'stored'").join(gone, ["instance", "version"], "left_anti")
        return r if instance is None else r.where(F.col("instance") == instance)

    # ------------------------------------------------------------ space

    def delete(self, versions: DataFrame | Column | str) -> int:
        """Delete the versions that a condition selects, e.g. "instance = 1 and version < 3"; nodes whose count comes to zero are released. Returns how many."""
        scratch = Scratch(self.spark)
        v = self.versions()
        v = v.join(versions, ["instance", "version"], "left_semi") if isinstance(versions, DataFrame) else v.where(versions)
        v = scratch.save(v, "deleted")
        roots = v.select(F.col("root_hash").alias("hash"))
        tomb = v.select("instance", "version").distinct()
        tomb = tomb.select("instance", "version", F.lit(None).cast("string").alias("name"), F.lit(None).cast("binary").alias("root_hash"), F.lit("deleted").alias("state"), F.lit(None).cast("string").alias("owner"), F.lit(-1).cast("long").alias("at"))
        return self._release(roots, None, {"registry": tomb})

    def collect(self) -> int:
        """Release what nothing points to and no upload under way has staged: left by uploads that were given up."""
        scratch = Scratch(self.spark)
        stray = self.index.select("hash").join(self.refs.where("refs > 0"), "hash", "left_anti").join(self.staged().select("hash"), "hash", "left_anti")
        return self._release(self.spark.createDataFrame([], "hash binary"), scratch.save(stray, "stray"), {})

    def _release(self, dropped: DataFrame, zero: DataFrame | None, tables: dict[str, DataFrame]) -> int:
        scratch = Scratch(self.spark)
        gone, taken = cascade(self.edge, scratch.save(self.refs, "refs"), dropped, scratch, zero, self.staged().select("hash"))
        gone = scratch.save(gone, "gone")
        n = gone.count()
        tables = tables | {"refs": taken.select("hash", (-F.col("k")).alias("delta"))}
        if n:
            tables["life"] = gone.select("hash", F.lit(-1).cast("long").alias("alive"))
        self._commit(tables)
        return n

    def compact(self, share: float = 0.0) -> int:
        """Rewrite the containers of whose nodes more than `share` are released, and those alone; returns how many nodes went."""
        scratch = Scratch(self.spark)
        life = scratch.save(self._table("life").groupBy("hash").agg(F.sum("alive").alias("alive")).where("alive <> 0"), "life")
        every = self._table("index").select("hash", "c").join(life.where("alive < 0"), "hash", "left")
        per = every.groupBy("c").agg(F.count("alive").alias("dead"), F.count(F.lit(1)).alias("n")).where(F.col("dead") > F.col("n") * share)
        dirty = [r.c for r in per.select("c").toLocalIterator()]  # names of containers, not nodes
        if not dirty:
            return 0
        mine = self._table("index").where(F.col("c").isin(dirty))
        dead = scratch.save(mine.join(life.where("alive < 0"), "hash", "left_semi").select("hash"), "dead")
        keep = lambda t: self._table(t).where(F.col("c").isin(dirty)).join(dead, "hash", "left_anti").drop("c")
        folded = {"life": life.join(dead, "hash", "left_anti"), "refs": self.refs.select("hash", F.col("refs").alias("delta"))}
        old = self._manifest()[1]
        self._commit({"data": keep("data"), "index": keep("index"), **folded}, {"data": dirty, "index": dirty, "life": old.get("life", []), "refs": old.get("refs", [])})
        return dead.count()

    def usage_by_owner(self) -> DataFrame:
        """(owner, n_nodes, n_bytes) of what each owner's versions reach; shared nodes count for each."""
        held = walk(self.edge, self.versions().select("owner", F.col("root_hash").alias("hash")), Scratch(self.spark), label=["owner"])
        return held.join(self.index.select("hash", "n_bytes"), "hash").groupBy("owner").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("n_bytes").alias("n_bytes"))


def refcounts(edge: DataFrame, roots: DataFrame) -> DataFrame:
    """(hash, refs): pointers from distinct stored nodes, and one for each version root (hash)."""
    e = edge.select("parent", "ordinal", F.col("child").alias("hash")).distinct().select("hash")
    return e.unionByName(roots.select("hash")).groupBy("hash").agg(F.count(F.lit(1)).alias("refs"))


def cascade(edge: DataFrame, refs: DataFrame, dropped: DataFrame, scratch: Scratch, zero: DataFrame | None = None, keep: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Nodes (hash) whose count comes to zero when the dropped roots (hash, as often as dropped) lose a reference, and the references (hash, k) that all lost.

    zero: nodes that go although nothing was taken from them. keep: nodes that stay whatever their count. Each
    round joins only what the round before released.
    """
    edge = edge.select("parent", "ordinal", "child").distinct()
    taken = scratch.save(dropped.groupBy("hash").agg(F.count(F.lit(1)).alias("k")), "taken")
    front, gone = taken.select("hash"), None
    for r in range(MOST_ROUNDS):
        now = front.join(taken, "hash").join(refs, "hash").where(F.col("refs") <= F.col("k")).select("hash")
        if zero is not None and r == 0:
            now = now.unionByName(zero.select("hash"))
        if keep is not None:
            now = now.join(keep.select("hash"), "hash", "left_anti")
        if gone is not None:
            now = now.join(gone, "hash", "left_anti")
        now = scratch.save(now.distinct(), "zero")
        gone = now if gone is None else gone.unionByName(now)
        if not now.head(1):
            return gone, taken
        lost = scratch.save(edge.join(now, F.col("parent") == F.col("hash")).groupBy(F.col("child").alias("hash")).agg(F.count(F.lit(1)).alias("k")), "lost")
        taken = scratch.save(taken.unionByName(lost).groupBy("hash").agg(F.sum("k").alias("k")), "taken")
        front = lost.select("hash")
    raise RuntimeError("the cascade went deeper than MOST_ROUNDS")


def release(edge: DataFrame, refs: DataFrame, dropped: DataFrame, scratch: Scratch) -> DataFrame:
    """Nodes whose count comes to zero when the dropped version roots (hash) lose their reference."""
    return cascade(edge, refs, dropped, scratch)[0]


def live(edge: DataFrame, roots: DataFrame, scratch: Scratch) -> DataFrame:
    """Mark and sweep: what the remaining version roots (hash) reach. On an acyclic graph the complement of release."""
    return walk(edge, roots, scratch)


def prefetch(edge: DataFrame, roots: DataFrame, scratch: Scratch, have: DataFrame | None = None) -> DataFrame:
    """(root, hash, level) of a download of trees, roots(root): all children of a level's nodes are asked for at once, so a level is a round trip.

    have: hashes that the client holds with all below them; they are not fetched.
    """
    edge = edge.select(F.col("parent").alias("hash"), "child").distinct()
    new = lambda df: df if have is None else df.join(have.select("hash"), "hash", "left_anti")
    seen = front = scratch.save(new(roots.select("root", F.col("root").alias("hash")).distinct()).select("root", "hash", F.lit(0).alias("level")), "front")
    for level in range(1, MOST_ROUNDS):
        if not front.head(1):
            return seen
        step = new(edge.join(front, "hash").select("root", F.col("child").alias("hash")).distinct())
        front = scratch.save(step.join(seen, ["root", "hash"], "left_anti").select("root", "hash", F.lit(level).alias("level")), "front")
        seen = seen.unionByName(front)
    raise RuntimeError("the graph is deeper than MOST_ROUNDS")


def extract(body: DataFrame, root: DataFrame, scratch: Scratch, only: str | None = None) -> DataFrame:
    """Files of the versions below root (version, hash): version, path, content.

    Names come with each member's own metadata, so paths grow while walking down; with `only`, a LIKE
    prefix such as `/en/`, directories that cannot lead there are not entered.
    """
    named = body.withColumn("name", F.when(F.col("kind").isin("dir", "file"), F.split_part(F.col("data").cast("string"), F.lit("|"), F.lit(1))))
    slim = scratch.save(named.select("hash", "kind", "children", "name"), "slim")  # no payload in the walk
    at = root.join(slim, "hash").select("version", F.lit("").alias("path"), "kind", "children")
    files = None
    for _ in range(MOST_ROUNDS):
        step = at.where("kind = 'dir'").select("version", "path", F.explode("children").alias("hash")).join(slim, "hash")
        step = step.select("version", F.concat("path", F.lit("/"), "name").alias("path"), "kind", "children")
        if only is not None:
            step = step.where(F.col("path").startswith(only) | F.startswith(F.lit(only), F.concat("path", F.lit("/"))))
        at = scratch.save(step, "level")
        found = at.where("kind = 'file'").select("version", "path", "children")
        files = found if files is None else files.unionByName(found)
        if not at.where("kind = 'dir'").head(1):
            break
    # Chunks get a sortable key of ordinals; lists are opened level by level.
    parts = files.select("version", "path", F.posexplode_outer("children").alias("i", "hash")).select("version", "path", F.array("i").alias("key"), "hash")
    done = None
    for _ in range(MOST_ROUNDS):
        seen = parts.join(slim.select("hash", "kind", "children"), "hash", "left")
        leaf = seen.where("kind = 'chunk' or hash is null").select("version", "path", "key", "hash")
        done = leaf if done is None else done.unionByName(leaf)
        deeper = seen.where("kind = 'list'").select("version", "path", "key", F.posexplode("children").alias("i", "hash"))
        parts = scratch.save(deeper.select("version", "path", F.concat("key", F.array("i")).alias("key"), "hash"), "lists")
        if not parts.head(1):
            break
    text = body.where("kind = 'chunk'").select("hash", F.hex("data").alias("x"))
    joined = done.join(text, "hash", "left").groupBy("version", "path").agg(F.array_sort(F.collect_list(F.struct("key", "x"))).alias("p"))
    content = F.unhex(F.array_join(F.transform("p", lambda s: F.coalesce(s["x"], F.lit(""))), ""))
    return joined.select("version", "path", content.alias("content"))


__all__ = ["GraphStore", "Locked", "cascade", "extract", "live", "prefetch", "reach", "refcounts", "release"]
