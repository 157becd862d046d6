"""Directory trees as tables, and version sequences made from given tables by fixed rules."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Versions of each instance in the comparison workload.
VERSIONS = {1: 9, 2: 4, 3: 2, 4: 8, 5: 10, 6: 2, 7: 8, 8: 2, 9: 2, 10: 2}
LOWER, UPPER = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def day(n: Column) -> Column:
    """Midnight n days after the first of January 2024."""
    return F.timestamp_seconds(F.lit(1704067200) + n.cast("long") * 86400)


def corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents with the instance that each belongs to and the number q that its rules go by."""
    d = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.coalesce("text", F.lit("")).alias("text"))
    d = d.withColumn("instance", (F.substring("source", 4, 9).cast("int") % 10 + 1).cast("int")).withColumn("q", F.floor(F.col("doc_id") / 20).cast("long"))
    versions = F.create_map(*(F.lit(x) for p in VERSIONS.items() for x in p))
    return d.withColumn("n_versions", F.element_at(versions, F.col("instance")))


def is_edited(q, doc_id, v) -> Column:
    return (v >= 2) & ((q * 31 + doc_id * 3 + v * 17) % 20 == 0)


def apply_edit(text: Column, edit: Column) -> Column:
    """edit: struct(kind, shift, passage). 0 inserts the passage, 1 drops 40 characters, 2 raises them to capitals."""
    pos = (edit["shift"] % (F.length(text) + 1)).cast("int")
    before = F.substring(text, F.lit(1), pos)
    span, after = F.substring(text, pos + 1, F.lit(40)), F.substring(text, pos + 41, F.length(text))
    whole_after = F.substring(text, pos + 1, F.length(text))
    return (
        F.when(edit["kind"] == 0, F.concat(before, edit["passage"], whole_after))
        .when(edit["kind"] == 1, F.concat(before, after))
        .otherwise(F.concat(before, F.translate(span, LOWER, UPPER), after))
    )


def evolving(spark: SparkSession, sf_dir: str, keep_revisions: bool = False, always: bool = False) -> DataFrame:
    """Files of every version: instance, version, path, doc_id, mtime, content string.

    Documents arrive late, are deleted and edited by rules on doc_id; edits accumulate. With
    keep_revisions, documents of odd q keep the text before an edit under a numbered name. With
    always, every document is edited once, in version 2.
    """
    d = corpus(spark, sf_dir)
    bench = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("_item"), F.col("text").alias("passage"))
    n_items = max(1, bench.count())
    v = F.explode(F.sequence(F.lit(1), F.col("n_versions"))).alias("version")
    e = d.select("doc_id", "q", v)
    hit = F.col("version") == 2 if always else is_edited(F.col("q"), F.col("doc_id"), F.col("version"))
    e = e.where(hit).withColumn("_item", (F.col("doc_id") + F.col("version")) % n_items).join(F.broadcast(bench) if n_items < 100_000 else bench, "_item", "left")
    edit = F.struct(F.col("version"), ((F.col("q") + F.col("version")) % 3).alias("kind"), (F.col("doc_id") * 7 + F.col("version") * 13).alias("shift"), F.coalesce("passage", F.lit("")).alias("passage"))
    e = e.groupBy(F.col("doc_id").alias("_id")).agg(F.array_sort(F.collect_list(edit)).alias("edits"))
    d = d.join(e, F.col("doc_id") == F.col("_id"), "left").drop("_id")
    edits = F.coalesce("edits", F.array().cast("array<struct<version:int,kind:bigint,shift:bigint,passage:string>>"))
    d = d.withColumn("edits", edits)
    # The texts after each edit, beginning with the original one.
    step = lambda acc, x: F.array_append(acc, apply_edit(F.element_at(acc, -1), x))
    d = d.withColumn("texts", F.aggregate("edits", F.array("text"), step))
    late = F.col("q") % 4 == 3
    d = d.withColumn("first", F.when(late, (1 + F.floor(F.col("doc_id") / 80) % F.col("n_versions"))).otherwise(F.lit(1)).cast("int"))
    d = d.withColumn("last", F.when(F.col("q") % 25 == 7, (1 + F.col("q") % F.col("n_versions"))).otherwise(F.col("n_versions")).cast("int"))
    d = d.where("first <= last").withColumn("version", F.explode(F.sequence("first", "last")))
    done = F.size(F.filter("edits", lambda x: x["version"] <= F.col("version")))
    d = d.withColumn("_k", done)
    last_edit = F.when(F.col("_k") > 0, F.element_at("edits", F.col("_k"))["version"]).otherwise(F.col("first"))
    base = F.concat(F.lit("/"), F.col("lang"), F.lit("/"), F.col("source"), F.lit("/"), F.col("doc_id").cast("string"))
    now = F.struct(F.concat(base, F.lit(".txt")).alias("path"), last_edit.alias("stamp"), F.element_at("texts", F.col("_k") + 1).alias("content"))
    if keep_revisions:
        kept = F.transform(
            F.filter(F.transform("edits", lambda x, i: F.struct(x["version"].alias("v"), i.alias("i"))), lambda x: (x["v"] <= F.col("version")) & (F.col("q") % 2 == 1)),
            lambda x: F.struct(F.concat(base, F.lit("."), (x["v"] - 1).cast("string"), F.lit(".txt")).alias("path"), x["v"].alias("stamp"), F.col("texts")[x["i"]].alias("content")),
        )
        d = d.withColumn("_f", F.explode(F.concat(F.array(now), kept)))
    else:
        d = d.withColumn("_f", now)
    return d.select("instance", "version", F.col("_f.path").alias("path"), "doc_id", day(F.col("_f.stamp")).alias("mtime"), F.col("_f.content").alias("content"))


def from_tree(entries: DataFrame, include: list[str] | None = None, exclude: list[str] | None = None) -> DataFrame:
    """Files of a tree whose path fits one of the LIKE patterns in include and none in exclude."""
    out = entries
    if include:
        cond = F.lit(False)
        for p in include:
            cond = cond | F.col("path").like(p)
        out = out.where(cond)
    for p in exclude or []:
        out = out.where(~F.col("path").like(p))
    return out


def read_directory(spark: SparkSession, path: str, pattern: str = "*") -> DataFrame:
    """A real directory as files: path, mtime, size, content."""
    raw = spark.read.format("binaryFile").option("recursiveFileLookup", True).option("pathGlobFilter", pattern).load(path)
    return raw.select("path", F.col("modificationTime").alias("mtime"), F.col("length").alias("size"), "content")


def with_dirs(files: DataFrame, keys: list[str]) -> DataFrame:
    """Directories above files, by (keys, path, parent, name, depth); the root has the empty path."""
    parts = F.slice(F.split("path", "/"), F.lit(2), F.size(F.split("path", "/")) - 2)
    up = F.transform(F.sequence(F.lit(0), F.size(parts)), lambda n: F.array_join(F.concat(F.array(F.lit("")), F.slice(parts, F.lit(1), n)), "/"))
    d = files.select(*keys, F.explode(up).alias("path")).distinct()
    cut = F.length("path") - F.length(F.substring_index("path", "/", -1)) - 1
    name = F.when(F.col("path") == "", F.lit("")).otherwise(F.substring_index("path", "/", -1))
    parent = F.when(F.col("path") != "", F.substring(F.col("path"), F.lit(1), cut))
    depth = F.size(F.split("path", "/")) - 1
    return d.select(*keys, "path", parent.alias("parent"), name.alias("name"), depth.cast("int").alias("depth"))


def reroot(files: DataFrame, prefix: str) -> DataFrame:
    """The part below a directory as a tree of its own."""
    return files.where(F.col("path").startswith(prefix + "/")).withColumn("path", F.substring(F.col("path"), F.lit(len(prefix) + 1), F.length("path")))


def from_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two versions of a deep tree: host + url path + page number; in version 2 the busiest host lies under /moved."""
    p = table(spark, sf_dir, "pages").where(F.col("url").contains("://"))
    rest = F.substring_index("url", "://", -1)
    host, path = F.regexp_extract(rest, "^([^/?#]*)", 1), F.rtrim(F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1), F.lit("/"))
    p = p.select("page_id", host.alias("host"), F.concat(F.lit("/"), host, path, F.lit("/"), F.col("page_id").cast("string"), F.lit(".html")).alias("path"), F.coalesce("html", F.lit("")).alias("content"))
    busiest = p.groupBy("host").count().orderBy(F.desc("count"), "host").limit(1).select(F.col("host").alias("_h"))
    p = p.join(F.broadcast(busiest), F.col("host") == F.col("_h"), "left").withColumn("version", F.explode(F.array(F.lit(1), F.lit(2))))
    moved = (F.col("version") == 2) & F.col("_h").isNotNull()
    suffix = F.substring_index("host", ".", -1)
    return p.select(F.when(suffix == "com", 1).when(suffix == "net", 2).otherwise(3).alias("instance"), "version", F.when(moved, F.concat(F.lit("/moved"), F.col("path"))).otherwise(F.col("path")).alias("path"), F.col("page_id").alias("doc_id"), day(F.lit(1)).alias("mtime"), "content")


def from_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Append-only files: version v of a conversation holds its turns up to v - 1."""
    c = table(spark, sf_dir, "conversations").where("conv_id is not null and turn is not null")
    c = c.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", F.concat_ws("", F.col("role"), F.lit(": "), F.col("text"), F.lit("\n")).alias("line")))).alias("turns"))
    c = c.withColumn("version", F.explode(F.sequence(F.lit(1), F.lit(8))))
    seen = F.filter("turns", lambda t: t["turn"] < F.col("version"))
    c = c.withColumn("n", F.size(seen)).where("n > 0")
    content = F.array_join(F.transform(seen, lambda t: t["line"]), "")
    path = F.concat(F.lit("/conv/"), (F.col("conv_id") % 16).cast("string"), F.lit("/"), F.col("conv_id").cast("string"), F.lit(".txt"))
    return c.select((F.col("conv_id") % 10 + 1).cast("int").alias("instance"), "version", path.alias("path"), F.col("conv_id").alias("doc_id"), day(F.element_at(seen, -1)["turn"]).alias("mtime"), content.alias("content"))


def line_of(df: DataFrame) -> Column:
    """All columns of a row as text, joined by |; numbers with two decimals, times to the second."""
    parts = []
    for f in df.schema:
        kind, c = f.dataType.simpleString(), F.col(f.name)
        c = c.cast("decimal(18,2)").cast("string") if kind == "double" else F.date_format(c, "yyyy-MM-dd HH:mm:ss") if kind.startswith("timestamp") else c.cast("string")
        parts.append(F.coalesce(c, F.lit("")))
    return F.concat_ws("|", *parts)


def from_dump(df: DataFrame, group: Column) -> DataFrame:
    """A table as text files, one for each value of `group`: (path, content), lines sorted by their bytes."""
    d = df.select(group.cast("string").alias("g"), line_of(df).alias("line"))
    d = d.groupBy("g").agg(F.array_join(F.array_sort(F.collect_list("line")), "\n").alias("content"))
    return d.select(F.concat(F.lit("/"), F.col("g"), F.lit(".txt")).alias("path"), "content")
