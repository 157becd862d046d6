"""Similarity self-join of shingle sets by token-combination prefixes.

Shingles (tokens) are ordered rare class first, then by hash. Two sets that link share many
tokens, so the first few of these lie in a prefix of both. A rare token of the prefix is a
signature by itself; frequent tokens, whose lists would be long, count only in combinations of
two, for which the prefix is extended: with `GROUPS` hash groups of frequent tokens and a prefix
that holds `GROUPS + 1` common tokens, two of these always fall in one group. Sets too small to have
that many common tokens add their single tokens.

A signature also tells how many tokens of each set lie before it. If it is the first that two sets
have in common, none of these is shared, so each set must be left with enough tokens for the overlap
that a link asks for; other pairs are no candidates of this signature. The smaller set of a candidate
is then left with enough for a partner of its own size: only such light members need be pivots.

Links are wanted up to components. Texts with equal words are one class before anything else: token
frequencies are counted and signatures made for one text of each class. In every signature's list the
light class with the fewest rare tokens is the pivot; all others are verified against it and linked
classes merge. Only members of a list that still lie in different components meet more pivots, in
rounds of growing number, until each list has one component or all its light members have been pivots.
Nothing is capped, and a long list is split among tasks by partial aggregates and adaptive joins.

Before a pair's tokens are read, the parity bitmaps of its sets are compared: every bit in which they
differ takes a token that only one set has, so a pair with more such bits than a link leaves room for
is none. Tokens of the others go through one shuffle, to their pivot's, in slices of bounded size.

Defined results: a null, empty or blank text has an empty set and links with nothing; fewer words
than a shingle make one token; repeated rows (equal doc_id) give repeated results; a null doc_id
never represents a class if another one can; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .common import small, trimmed
from .components import connected_components

GROUPS = 4
#: Tokens from which a set's frequent tokens are combined within groups only.
SHORT = 256
#: The sketch of token frequencies has a power of two of cells, some 16 for a document, within these bounds.
CELLS = (1 << 16, 1 << 24)
CHUNK = 1 << 14
#: A cell counts as frequent at this multiple of the mean cell, and at this count at least.
FREQUENT, FREQUENT_LEAST = 4, 256
#: Members of a pivot that are verified in one slice.
SLICE = 2000

#: Words whose hashes a worker remembers.
KNOWN_WORDS = 100_000

_K = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


class _Hashes(dict):
    """Words to 64-bit hashes, each made once."""

    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


class Shingler:
    """Whole texts to sorted sets of 64-bit shingle hashes; words are hashed once for as long as memory allows."""

    def __init__(self, width: int):
        self.width, self.known = width, _Hashes()

    def __call__(self, texts: list[bytes | None]) -> list[np.ndarray]:
        """Sets of many texts; their words are hashed and combined in one array."""
        if len(self.known) > KNOWN_WORDS:
            self.known.clear()
        hashed, find = [], self.known.__getitem__
        for t in texts:
            words = (t or b"").lower().split()
            hashed.append(np.fromiter(map(find, words), np.uint64, len(words)))
        sizes = [len(h) for h in hashed]
        h = np.concatenate(hashed) if hashed else np.zeros(0, np.uint64)
        w = self.width
        rolled = h[: max(0, len(h) - w + 1)].copy()
        for k in range(1, w):
            rolled = _mix(rolled * _K + h[k : len(h) - w + 1 + k])
        rolled = _mix(rolled + np.uint64(w))
        out, at = [], 0
        for n, own in zip(sizes, hashed):
            if n >= w:
                s = np.sort(rolled[at : at + n - w + 1])
                out.append(s[np.append(True, s[1:] != s[:-1])])
            elif n:
                x = own[:1].copy()
                for k in range(1, n):
                    x = _mix(x * _K + own[k : k + 1])
                out.append(_mix(x + np.uint64(n)))
            else:
                out.append(np.zeros(0, np.uint64))
            at += n
        return out


def in_pieces(texts: pa.Array, most: int = 4_000_000) -> Iterator[tuple[int, list[bytes | None]]]:
    """Consecutive texts of about `most` bytes together, with the place of the first; only a piece at a time is copied out of the batch."""
    texts = texts.cast(pa.binary())
    sizes = np.cumsum(np.asarray(pc.fill_null(pc.binary_length(texts), 0), np.int64))
    lo = 0
    while lo < len(texts):
        before = sizes[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(sizes, before + most)))
        yield lo, texts.slice(lo, hi - lo).to_pylist()
        lo = hi


def least_overlap(n: np.ndarray | int, percent: int):
    """Tokens that any partner of a set of n tokens shares with it."""
    return (n * percent + 99) // 100


def signed(h: int) -> int:
    """An unsigned 64-bit number as the long of the same bits."""
    return h - (1 << 64) if h >> 63 else h


def class_key(text: bytes | None, clash: frozenset[int], bits: int = 64) -> tuple[int | None, int]:
    """Key of a text's words and a second hash of them; None without words. Keys found to be of different words get other ones."""
    words = b" ".join((text or b"").lower().split())
    if not words:
        return None, 0
    key = signed(xxhash.xxh3_64_intdigest(words) >> (64 - bits))
    return signed(xxhash.xxh3_64_intdigest(words, 2)) if key in clash else key, signed(xxhash.xxh3_64_intdigest(words, 1))


def _classes(clash: frozenset[int], bits: int):
    """Documents to (doc_id, row, key, check)."""

    def run(batches):
        for batch in batches:
            pairs = [class_key(t, clash, bits) for _, texts in in_pieces(batch.column("text")) for t in texts]
            keys, checks = pa.array([k for k, _ in pairs], pa.int64()), pa.array([c for _, c in pairs], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row"), keys, checks], ["doc_id", "row", "key", "check"])

    return run


def parity(tokens: np.ndarray) -> bytes:
    """Bitmap of a power of two of bits, as many as tokens at least: whether an odd number of tokens falls on each."""
    n = max(64, 1 << max(0, len(tokens) - 1).bit_length())
    return np.packbits(np.bincount((tokens & np.uint64(n - 1)).astype(np.int64), minlength=n).astype(np.uint8) & 1, bitorder="little").tobytes()


def _profile(width: int, cells: int, clash: frozenset[int], bits: int):
    """Documents to (key, n, bitmap) rows, and at the end the task's part of the frequency sketch in chunks."""
    schema = pa.schema([("key", pa.int64()), ("n", pa.int64()), ("bitmap", pa.binary()), ("chunk", pa.int32()), ("cells", pa.binary())])

    def run(batches):
        make, sketch, shift = Shingler(width), np.zeros(cells, np.uint32), np.uint64(64 - cells.bit_length() + 1)
        for batch in batches:
            keys, ns, maps = [], [], []
            for _, texts in in_pieces(batch.column("text")):
                sets = make(texts)
                for t, s in zip(texts, sets):
                    if len(s):
                        keys.append(class_key(t, clash, bits)[0])
                        ns.append(len(s))
                        maps.append(parity(s))
                np.add.at(sketch, (np.concatenate(sets) >> shift).astype(np.int64), 1)
            k = len(ns)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(ns, pa.int64()), pa.array(maps, pa.binary()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary())], schema=schema)
        size = min(CHUNK, cells)
        for c in range(cells // size):
            part = sketch[c * size : (c + 1) * size]
            if part.any():
                yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([c], pa.int32()), pa.array([zlib.compress(part.tobytes(), 1)], pa.binary())], schema=schema)

    return run


def _add_chunks(batches):
    """Sums of equal chunks; rows stream through, so memory holds the sketch alone."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for c, raw in zip(batch.column("chunk").to_pylist(), batch.column("cells").to_pylist()):
            part = np.frombuffer(zlib.decompress(raw), np.uint32).astype(np.int64)
            if c in total:
                total[c] += part
            else:
                total[c] = part
    if total:
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([zlib.compress(v.tobytes(), 1) for v in total.values()], pa.binary())], ["chunk", "cells"])


def frequency_bits(chunks: DataFrame, cells: int) -> bytes:
    """One bit a cell: whether its tokens count as frequent. At most CELLS[1] bits reach the driver."""
    size, total = min(CHUNK, cells), np.zeros(cells, np.int64)
    summed = chunks.select("chunk", "cells").repartition(16, "chunk").mapInArrow(_add_chunks, "chunk int, cells binary")
    for r in summed.toLocalIterator():
        total[r.chunk * size : (r.chunk + 1) * size] += np.frombuffer(zlib.decompress(bytes(r.cells)), np.int64)
    return np.packbits(total >= max(FREQUENT_LEAST, FREQUENT * total.mean())).tobytes()


def overlap_of(n, m, percent: int):
    """Tokens that two linking sets of n and m tokens share at least."""
    return (percent * (n + m) + 99 + percent) // (100 + percent)


def signatures(tokens: np.ndarray, frequent: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of one set, and for each how many unshared tokens lie before it at least, if it is the
    first that a pair has in common; any two sets that link have such a one.

    Sets below SHORT tokens combine all frequent tokens of a prefix that holds two common ones, sets
    from the size of their partners on use GROUPS hash groups; those in between do both.
    """
    n = len(tokens)
    most = least_overlap(n, percent)
    order = np.lexsort((tokens, frequent))
    sigs, before = [], []
    for groups in [1] * (n < SHORT) + [GROUPS] * (n * 100 >= SHORT * percent):
        prefix = order[: n - most + groups + 1]
        place, is_often = np.arange(len(prefix)), frequent[prefix]
        sigs.append(tokens[prefix[~is_often]])
        before.append(place[~is_often])
        often, at = tokens[prefix[is_often]], np.maximum(place[is_often] - (groups - 1), 0)
        if most <= groups:  # too few common tokens are certain: single ones count as well
            sigs.append(often)
            before.append(at)
        group = _mix(often) % np.uint64(groups)
        for g in range(groups):
            own = group == np.uint64(g)
            t, p = often[own], at[own]  # ascending by hash, as frequent tokens of the order are
            if len(t) > 1:
                i, j = np.triu_indices(len(t), 1)
                sigs.append(_mix(t[i] * _K + t[j] + np.uint64(groups)))
                before.append(p[i])
    out, first = np.unique(np.concatenate(sigs), return_index=True)
    return out, np.concatenate(before)[first]


def _signatures(width: int, percent: int, cells: int, often_bits, clash: frozenset[int], bits: int):
    """Documents to (sig, key, np): a row for each signature.

    np packs the set's size (31 bits), its rare tokens and the tokens before the signature (16 bits
    each, larger ones cut: the former only ranks pivots, the latter stays a lower bound).
    """
    schema = pa.schema([("sig", pa.int64()), ("key", pa.int64()), ("np", pa.int64())])

    def run(batches):
        make, shift = Shingler(width), np.uint64(64 - cells.bit_length() + 1)
        often = np.unpackbits(np.frombuffer(often_bits.value, np.uint8)).astype(bool)

        def rows(sigs, packed, keys):
            key = np.repeat(np.array(keys, np.int64), [len(x) for x in sigs])
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(sigs).view(np.int64)), pa.array(key), pa.array(np.concatenate(packed))], schema=schema)

        sigs, packed, keys, size = [], [], [], 0
        for batch in batches:
            for _, texts in in_pieces(batch.column("text")):
                for t, s in zip(texts, make(texts)):
                    if not len(s):
                        continue
                    f = often[(s >> shift).astype(np.int64)]
                    got, before = signatures(s, f, percent)
                    sigs.append(got)
                    packed.append((len(s) << 32) + (min(int((~f).sum()), 0xFFFF) << 16) + np.minimum(before, 0xFFFF).astype(np.int64))
                    keys.append(class_key(t, clash, bits)[0])
                    size += len(got)
                    if size > 200_000:
                        yield rows(sigs, packed, keys)
                        sigs, packed, keys, size = [], [], [], 0
        if sigs:
            yield rows(sigs, packed, keys)

    return run


def _words_of(column: pa.Array, pick: np.ndarray) -> np.ndarray:
    """The picked binary values, all of one size, as a row of 64-bit words each."""
    taken = column.take(pa.array(pick))
    return np.frombuffer(b"".join(taken.to_pylist()), np.uint64).reshape(len(pick), -1)


def _may_link(percent: int):
    """Pairs with sizes and bitmaps to the pairs whose bitmaps allow a link."""

    def run(batches):
        for batch in batches:
            na, nb = (batch.column(c).to_numpy() for c in ("na", "nb"))
            room = na + nb - 2 * overlap_of(na, nb, percent)
            sizes = np.stack([np.array(pc.binary_length(batch.column(c))) for c in ("ba", "bb")], 1)
            ok = np.zeros(len(na), bool)
            for la, lb in np.unique(sizes, axis=0):
                pick = np.flatnonzero((sizes[:, 0] == la) & (sizes[:, 1] == lb))
                a, b = _words_of(batch.column("ba"), pick), _words_of(batch.column("bb"), pick)
                while a.shape[1] != b.shape[1]:  # the larger bitmap is folded: its upper half falls on its lower one
                    if a.shape[1] > b.shape[1]:
                        a = a[:, : a.shape[1] // 2] ^ a[:, a.shape[1] // 2 :]
                    else:
                        b = b[:, : b.shape[1] // 2] ^ b[:, b.shape[1] // 2 :]
                ok[pick] = np.bitwise_count(a ^ b).sum(1, dtype=np.int64) <= room[pick]
            mask = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], ["a", "b"])

    return run


_SENT = pa.schema([("at", pa.int64()), ("slice", pa.int32()), ("head", pa.bool_()), ("key", pa.int64()), ("tokens", pa.binary())])


def _keyed(clash: frozenset[int], bits: int):
    """Texts to (key, text)."""

    def run(batches):
        for batch in batches:
            keys = [class_key(t, clash, bits)[0] for _, texts in in_pieces(batch.column("text")) for t in texts]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), batch.column("text").cast(pa.string())], ["key", "text"])

    return run


def _tokens(width: int, clash: frozenset[int], bits: int):
    """Texts that are asked for, to their tokens; a text of other words than the asked class gives nothing."""

    def run(batches):
        make = Shingler(width)
        for batch in batches:
            asked = batch.column("key").to_pylist()
            for lo, piece in in_pieces(batch.column("text")):
                known: dict[bytes, tuple[int | None, bytes]] = {}
                new = list(dict.fromkeys(t for t in piece if t))
                for t, s in zip(new, make(new)):
                    known[t] = (class_key(t, clash, bits)[0], s.tobytes())
                pick = [i for i, t in enumerate(piece) if t and known[t][0] == asked[lo + i]]
                whole = batch.slice(lo, len(piece)).take(pa.array(pick, pa.int32()))
                yield pa.RecordBatch.from_arrays([*(whole.column(c) for c in ("at", "slice", "head", "key")), pa.array([known[piece[i]][1] for i in pick], pa.binary())], schema=_SENT)

    return run


def _verify(percent: int):
    """Slices in order, each pivot before its members, to the pairs that link."""

    def run(batches):
        at, pivot = None, None
        for batch in batches:
            a, b, column = [], [], batch.column("tokens")
            for k, (where, head, key) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("at", "head", "key")))):
                tokens = np.frombuffer(column[k].as_buffer(), np.uint64)  # a view of the batch
                if head:
                    at, pivot = where, tokens.copy()
                elif at == where:
                    both = len(np.intersect1d(pivot, tokens, assume_unique=True))
                    if 100 * both >= percent * (len(pivot) + len(tokens) - both):
                        a.append(where)
                        b.append(key)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def link(docs: DataFrame, width: int = 4, percent: int = 85, row: str | None = None, bits: int = 64) -> DataFrame:
    """doc_id, n_shingles, component_id, n_verified: links to other classes that were verified; more may follow from the component.

    Given the name of a column with a long for each row, also that column as `row` and `component`, a key of the
    component that is never null where there are shingles. Two documents link when 100 * |intersection| >= percent * |union| of their
    shingle sets. `bits` is the width of class keys; keys that different words share are replaced, whatever it is.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", (F.col(row) if row else F.lit(None)).cast("long").alias("row"))
    clash: frozenset[int] = frozenset()
    while True:
        profile = scratch.save(d.mapInArrow(trimmed(_classes(clash, bits)), "doc_id long, row long, key long, check long"), "classes_of")
        classes = profile.where("key is not null").groupBy("key").agg(F.min("doc_id").alias("rep"), F.min("check").alias("c0"), F.max("check").alias("c1"), F.count(F.lit(1)).alias("copies"))
        classes = scratch.save(classes, "classes")
        # With 64 bits some three keys clash among 10^10 classes, so the driver gets a handful.
        again = {r.key for r in classes.where("c0 <> c1").select("key").toLocalIterator()}
        if not again:
            break
        if again & clash:
            raise ArithmeticError("texts of different words agree in two 64-bit hashes")
        clash |= again
    n_classes = classes.count()
    # One text of each class goes on; ids of copies are left out where no class needs them.
    copies = profile.join(small(classes.where("copies > 1").select("key", "rep")), "key").where("doc_id <> rep").select("doc_id").distinct()
    copies = scratch.save(copies.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_anti"), "copies")
    texts = d.select("doc_id", "text").join(small(copies), "doc_id", "left_anti")

    cells = min(max(1 << max(1, 16 * n_classes).bit_length(), CELLS[0]), CELLS[1])
    seen = scratch.save(texts.mapInArrow(trimmed(_profile(width, cells, clash, bits)), "key long, n long, bitmap binary, chunk int, cells binary"), "profile")
    sized = scratch.save(seen.where("chunk is null").groupBy("key").agg(F.first("n").alias("n"), F.first("bitmap").alias("bitmap")), "sized")
    often = spark.sparkContext.broadcast(frequency_bits(seen.where("chunk is not null"), cells))  # at most CELLS[1] / 8 bytes
    scratch.drop(seen)

    every = scratch.save(texts.mapInArrow(trimmed(_signatures(width, percent, cells, often, clash, bits)), "sig long, key long, np long"), "signatures")
    shared = every.groupBy("sig").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select(F.col("sig").alias("_s"))
    sigs = every.join(shared, F.col("sig") == F.col("_s"), "left_semi")
    part = lambda low, mask: F.shiftright("np", low).bitwiseAND(F.lit(mask)).cast("int")
    sigs = sigs.select("sig", "key", part(32, 0x7FFFFFFF).alias("n"), part(16, 0xFFFF).alias("rare"), part(0, 0xFFFF).alias("place"))
    own = F.floor((percent * 2 * F.col("n") + 99 + percent) / (100 + percent))
    sigs = scratch.save(sigs.withColumn("light", F.col("n") - F.col("place") >= own), "lists")
    scratch.drop(every)

    rep_of = classes.select("key", F.col("rep").alias("_r"))
    asked_schema = "at long, slice int, head boolean, key long, tokens binary"

    def allowed(pairs: DataFrame, name: str) -> DataFrame:
        """The pairs whose bitmaps leave a link possible."""
        side = lambda key, n, b: sized.select(F.col("key").alias(key), F.col("n").alias(n), F.col("bitmap").alias(b))
        p = pairs.join(side("b", "nb", "bb"), "b").join(side("a", "na", "ba"), "a")
        return scratch.save(p.select("a", "b", "na", "nb", "ba", "bb").mapInArrow(trimmed(_may_link(percent)), "a long, b long"), name)

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        """Pairs of classes (a, b) that link; the one in fewer pairs goes to the other, in slices, each with the other's tokens."""
        if not pairs.head(1):
            return none
        degree = pairs.select(F.col("a").alias("k")).unionByName(pairs.select(F.col("b").alias("k"))).groupBy("k").agg(F.count(F.lit(1)).alias("n"))
        p = pairs.join(degree.toDF("a", "na"), "a").join(degree.toDF("b", "nb"), "b")
        first = F.col("na") >= F.col("nb")
        p = scratch.save(p.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("b")), "turned")
        slices = p.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / SLICE).cast("int").alias("slices"))
        members = p.join(slices, "a").select(F.col("a").alias("at"), F.pmod(F.xxhash64("b"), F.col("slices")).cast("int").alias("slice"), F.lit(False).alias("head"), F.col("b").alias("key"))
        heads = slices.select(F.col("a").alias("at"), F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), F.lit(True).alias("head"), F.col("a").alias("key"))
        asked = scratch.save(members.unionByName(heads).join(rep_of, "key"), "asked")
        # A class is read by its smallest doc_id; those without any doc_id are found among the texts without one, by key.
        sent = texts.join(small(asked.where("_r is not null")), F.col("doc_id") == F.col("_r")).select("at", "slice", "head", "key", "text").mapInArrow(trimmed(_tokens(width, clash, bits)), asked_schema)
        lost = asked.where("_r is null")
        if lost.head(1):
            nameless = texts.where("doc_id is null").mapInArrow(trimmed(_keyed(clash, bits)), "key long, text string").dropDuplicates(["key"])
            sent = sent.unionByName(nameless.join(lost, "key").select("at", "slice", "head", "key", "text").mapInArrow(trimmed(_tokens(width, clash, bits)), asked_schema))
        met = sent.repartition("at", "slice").sortWithinPartitions("at", "slice", F.col("head").desc())
        found = met.mapInArrow(trimmed(_verify(percent)), "a long, b long").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        return scratch.save(found.distinct(), name)

    overlap = F.floor((percent * (F.col("n") + F.col("pn")) + 99 + percent) / (100 + percent))
    fits = (F.col("n") - F.col("place") >= overlap) & (F.col("pn") - F.col("pplace") >= overlap)
    none = spark.createDataFrame([], "a long, b long")
    links, met, pivots = none, none, 1
    open_lists = sigs.withColumn("comp", F.col("key"))
    round_no = 0
    while True:
        round_no += 1
        # The filter on the rank lets Spark limit every list before the shuffle, so a long one is no task of its own.
        top = Window.partitionBy("sig").orderBy("rare", F.col("n").desc(), "key")
        best = open_lists.where("light").withColumn("_o", F.row_number().over(top)).where(F.col("_o") <= pivots)
        best = best.select(F.col("sig").alias("_s"), F.col("key").alias("pk"), F.col("n").alias("pn"), F.col("place").alias("pplace"), F.col("comp").alias("pc"))
        pairs = open_lists.join(best, (F.col("sig") == F.col("_s")) & (F.col("comp") != F.col("pc")) & fits)
        pairs = pairs.select(F.least("pk", "key").alias("a"), F.greatest("pk", "key").alias("b")).distinct()
        pairs = scratch.save(pairs.join(met, ["a", "b"], "left_anti"), f"pairs{round_no}")
        met = met.unionByName(pairs)
        found = verified(allowed(pairs, f"near{round_no}"), f"links{round_no}")
        links = links.unionByName(found)
        if round_no == 1 or found.head(1):
            comp = connected_components(links, scratch)
        open_lists = sigs.join(small(comp), "key", "left").withColumn("comp", F.coalesce("comp", "key"))
        sizes = open_lists.groupBy("sig").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), F.sum(F.col("light").cast("int")).alias("size"))
        sizes = sizes.where((F.col("c0") != F.col("c1")) & (F.col("size") > pivots)).select(F.col("sig").alias("_s"))
        open_lists = scratch.save(open_lists.join(sizes, F.col("sig") == F.col("_s"), "left_semi"), f"open{round_no}")
        if not open_lists.head(1):
            break
        pivots *= 16

    ends = links.select(F.col("a").alias("key")).unionByName(links.select(F.col("b").alias("key"))).groupBy("key").agg(F.count(F.lit(1)).alias("n_verified"))
    rep = classes.select("key", "rep").join(sized.select("key", "n"), "key").join(comp, "key", "left").withColumn("component", F.coalesce("comp", "key"))
    rep = scratch.save(rep.join(ends, "key", "left").select("key", "rep", "n", "component", F.coalesce("n_verified", F.lit(0)).alias("n_verified")), "reps")
    least = rep.groupBy("component").agg(F.min("rep").alias("component_id"))
    out = profile.where("key is not null").join(rep.join(least, "component").drop("rep"), "key")
    kept = (F.col("row"), F.col("component")) if row else ()
    out = out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", "n_verified", *kept)
    blank = profile.where("key is null").select("doc_id", F.lit(0).cast("long").alias("n_shingles"), F.col("doc_id").alias("component_id"), F.lit(0).cast("long").alias("n_verified"), *((F.col("row"), F.lit(None).cast("long").alias("component")) if row else ()))
    return out.unionByName(blank)
