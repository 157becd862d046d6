"""Language-model scoring by deleted interpolation.

P(w | v) = a * c(v w) / c(v) + b * c(w) / N + c / (V + 1): maximum-likelihood estimates of three
orders, mixed with weights that depend on how often the context v was seen. The weights of each
frequency bucket are learned by expectation-maximisation on counts held out from a tenth of the
training documents, against estimates from the rest; the final estimates use all of them.

How it runs. One pass over the texts turns them into blocks: packed arrays of word ids, with the
64-bit hashes of a block's words. Each block sends every n-gram it holds once, as packed sorted
arrays, to the reducer of its hash range; the reducer sums and answers each block with those whose
totals the block cannot know by itself. So no n-gram is shuffled more than once a block, a common
one is no hot key, and no table of counts is ever held whole by anyone.

Defined results: null and empty texts are one end token; words are compared by 64-bit hashes; a
null doc_id hashes as the empty text; repeated rows give repeated results and count repeatedly;
an empty table gives an empty result; with no training document at all every score is 0 counts'
worth: the uniform share.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch
from .common import crc_mod, small

#: Tokens after which a block is closed; bounds the memory of a task.
BLOCK_TOKENS = 2_000_000
#: Context-frequency buckets: seen never, once, twice, 3-4, 5-8, ... by doubling.
N_BUCKETS = 24
#: Cells of the grid on which held-out estimates are counted for expectation-maximisation, for each order.
CELLS = 48
END = xxhash.xxh3_64_intdigest(b"\x00end")
START = xxhash.xxh3_64_intdigest(b"\x00start")
_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def pair_key(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """64-bit keys of word pairs."""
    x = (a * _M1) ^ ((b + _M2) * _M2)
    x ^= x >> np.uint64(29)
    x *= _M1
    return x ^ (x >> np.uint64(32))


def _pack_planes(a: np.ndarray) -> bytes:
    """Byte planes, so that the high bytes of small numbers vanish."""
    return zlib.compress(np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(-1, a.itemsize).T).tobytes(), 1)


def _unpack_planes(b: bytes, kind) -> np.ndarray:
    raw = np.frombuffer(zlib.decompress(b), np.uint8).reshape(np.dtype(kind).itemsize, -1)
    return np.ascontiguousarray(raw.T).view(kind).ravel()


def _pack_sorted(a: np.ndarray) -> bytes:
    return _pack_planes(np.diff(a, prepend=a.dtype.type(0)))


def _unpack_sorted(b: bytes, kind) -> np.ndarray:
    return np.cumsum(_unpack_planes(b, kind), dtype=kind)


def ranges(keys: np.ndarray, n_ranges: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of keys, and where each range of equal width begins in it."""
    at = np.argsort(keys)
    part = (keys[at] >> np.uint64(32)) * np.uint64(n_ranges) >> np.uint64(32)
    return at, np.searchsorted(part, np.arange(n_ranges + 1))


BLOCK_SCHEMA = "block string, is_dev boolean, doc_ids array<long>, held array<boolean>, dev array<boolean>, lens binary, ids binary, words binary, train_tokens long, train_docs long, dev_tokens long, dev_docs long"
_BLOCK = pa.schema([("block", pa.string()), ("is_dev", pa.bool_()), ("doc_ids", pa.list_(pa.int64())), ("held", pa.list_(pa.bool_())), ("dev", pa.list_(pa.bool_())), ("lens", pa.binary()), ("ids", pa.binary()), ("words", pa.binary()), *((c, pa.int64()) for c in ("train_tokens", "train_docs", "dev_tokens", "dev_docs"))])


class _Packer:
    """Gathers documents into one block: word ids in the order of first use; id 0 is the end."""

    def __init__(self):
        self.ids: dict[bytes, int] = {b"\x00end": 0}
        self.tokens: list[np.ndarray] = []
        self.docs, self.lens, self.held, self.dev = [], [], [], []
        self.size = 0

    def add(self, doc_id, text: bytes, held: bool, dev: bool) -> None:
        ids, known = [], self.ids
        ids = [known.setdefault(w, len(known)) for w in text.lower().split()]
        ids.append(0)
        self.tokens.append(np.array(ids, np.uint32))
        self.docs.append(doc_id)
        self.lens.append(len(ids))
        self.held.append(held)
        self.dev.append(dev)
        self.size += len(ids)

    def row(self) -> pa.RecordBatch:
        ids = np.concatenate(self.tokens)
        words = np.array([END, *(xxhash.xxh3_64_intdigest(w) for w in list(self.ids)[1:])], np.uint64)
        lens, train, dev = np.array(self.lens, np.int64), ~np.array(self.held), np.array(self.dev)
        name = xxhash.xxh3_128_hexdigest(ids.tobytes() + words.tobytes() + lens.tobytes() + repr(self.docs).encode())
        values = [name, bool(self.dev[0]), self.docs, self.held, self.dev, _pack_planes(lens.astype(np.uint32)), _pack_planes(ids), words.tobytes(), *(int(x) for x in (lens[train].sum(), train.sum(), lens[dev].sum(), dev.sum()))]
        return pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(values, _BLOCK)], schema=_BLOCK)


def _blocks(batches):
    """Held-out documents of the training part go to blocks of their own, so that learning weights reads these alone."""
    packers = [_Packer(), _Packer()]
    for batch in batches:
        for doc_id, held, dev, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "held", "dev")), batch.column("text").cast(pa.binary()).to_pylist()):
            packers[dev].add(doc_id, text or b"", held, dev)
            if packers[dev].size >= BLOCK_TOKENS:
                yield packers[dev].row()
                packers[dev] = _Packer()
    for packer in packers:
        if packer.docs:
            yield packer.row()


class Block:
    """A block's tokens as arrays."""

    def __init__(self, row: dict):
        self.name, self.docs = row["block"], row["doc_ids"]
        self.held, self.dev = np.array(row["held"], bool), np.array(row["dev"], bool)
        self.lens = _unpack_planes(row["lens"], np.uint32).astype(np.int64)
        self.ids = _unpack_planes(row["ids"], np.uint32).astype(np.int64)
        self.words = np.frombuffer(row["words"], np.uint64)
        self.starts = np.cumsum(self.lens) - self.lens
        self.n_words = len(self.words)

    def contexts(self) -> np.ndarray:
        """Id of the word before each token; the start has the id after all words."""
        prev = np.empty_like(self.ids)
        prev[1:] = self.ids[:-1]
        prev[self.starts] = self.n_words
        return prev

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct (context, word) pairs as local codes, and each token's place among them."""
        return np.unique(self.contexts() * (self.n_words + 1) + self.ids, return_inverse=True)

    def keys(self, codes: np.ndarray) -> np.ndarray:
        hashes = np.append(self.words, np.uint64(START))
        return pair_key(hashes[codes // (self.n_words + 1)], hashes[codes % (self.n_words + 1)])

    def counts(self, place: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Counts of n items in training documents, and in the held-out part of these."""
        train, dev = np.repeat(~self.held, self.lens), np.repeat(self.dev, self.lens)
        return np.bincount(place[train], minlength=n), np.bincount(place[dev], minlength=n)


def _rows(batches) -> Iterator[dict]:
    for batch in batches:
        yield from batch.to_pylist()


def _send(n_ranges: int):
    """Block rows to (range, block, order, keys, counts): one row for each range that a block has keys in."""
    schema = pa.schema([("part", pa.int32()), ("block", pa.string()), ("order", pa.int32()), ("keys", pa.binary()), ("counts", pa.binary())])

    def run(batches):
        for row in _rows(batches):
            b = Block(row)
            codes, place = b.pairs()
            for order, keys, (c, d) in ((1, b.words, b.counts(b.ids, b.n_words)), (2, b.keys(codes), b.counts(place, len(codes)))):
                at, cuts = ranges(keys, n_ranges)
                keys, both = keys[at], np.stack([c[at], d[at]], 1).astype(np.uint32)
                for p in range(n_ranges):
                    lo, hi = cuts[p], cuts[p + 1]
                    if hi > lo:
                        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip((p, b.name, order, _pack_sorted(keys[lo:hi]), _pack_planes(both[lo:hi].ravel())), schema)], schema=schema)

    return run


def _total(pdf: pd.DataFrame) -> pd.DataFrame:
    """All blocks' keys of one range and order to the answers for each block, and a row with the number of words seen."""
    blocks = pdf["block"].tolist()
    keys = [_unpack_sorted(k, np.uint64) for k in pdf["keys"]]
    counts = [_unpack_planes(c, np.uint32).reshape(-1, 2).astype(np.int64) for c in pdf["counts"]]
    every, place = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.stack([np.bincount(place, np.concatenate([c[:, k] for c in counts]), len(every)).astype(np.int64) for k in (0, 1)], 1)
    part, order, out, at = pdf["part"].iloc[0], pdf["order"].iloc[0], [], 0
    for name, k, c in zip(blocks, keys, counts):
        own = total[place[at : at + len(k)]]
        at += len(k)
        news = (own != c).any(1)  # else the block's own counts are all there are
        if news.any():
            out.append((name, part, order, _pack_sorted(np.flatnonzero(news)), _pack_planes(own[news].ravel()), None))
    out.append((None, part, order, None, None, int((total[:, 0] > 0).sum())))
    return pd.DataFrame(out, columns=["block", "part", "order", "places", "counts", "seen"]).astype({"seen": "Int64"})


ANSWER_SCHEMA = "block string, part int, order int, places binary, counts binary, seen long"


class Known:
    """Counts of a block's items over the whole corpus: its own, corrected by the answers."""

    def __init__(self, block: Block, answers: pd.DataFrame, n_ranges: int):
        self.b = block
        self.codes, self.place = block.pairs()
        self.uni = self._fill(block.words, np.stack(block.counts(block.ids, block.n_words), 1), answers[answers["order"] == 1], n_ranges)
        self.bi = self._fill(block.keys(self.codes), np.stack(block.counts(self.place, len(self.codes)), 1), answers[answers["order"] == 2], n_ranges)

    @staticmethod
    def _fill(keys: np.ndarray, own: np.ndarray, answers: pd.DataFrame, n_ranges: int) -> np.ndarray:
        """An answer names keys by their places among those that the block sent to its range."""
        at, cuts = ranges(keys, n_ranges)
        for part, places, counts in zip(answers["part"], answers["places"], answers["counts"]):
            own[at[cuts[part] + _unpack_sorted(places, np.int64)]] = _unpack_planes(counts, np.int64).reshape(-1, 2)
        return own

    def estimates(self, g: dict, held_out: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each distinct pair: maximum-likelihood estimates of order 2 and 1, and the context's frequency."""
        drop = 1 if held_out else 0
        uni, bi = self.uni[:, 0] - drop * self.uni[:, 1], self.bi[:, 0] - drop * self.bi[:, 1]
        docs, tokens = g["train_docs"] - drop * g["dev_docs"], g["train_tokens"] - drop * g["dev_tokens"]
        seen = np.append(uni, docs)[self.codes // (self.b.n_words + 1)]
        f1 = uni[self.codes % (self.b.n_words + 1)] / max(tokens, 1)
        return np.where(seen > 0, bi / np.maximum(seen, 1), 0.0), f1, seen


def bucket(seen: np.ndarray) -> np.ndarray:
    return np.minimum(np.ceil(np.log2(np.maximum(seen, 0.5))).astype(np.int64) + 1, N_BUCKETS - 1)


def _cell(f: np.ndarray) -> np.ndarray:
    """Place on a logarithmic grid; 0 is for estimates of zero."""
    return np.where(f > 0, np.clip(CELLS - 1 + np.floor(np.log2(np.maximum(f, 1e-300)) * 2), 1, CELLS - 1), 0).astype(np.int64)


def _held_out(g: dict):
    """Block and its answers to counts of held-out tokens by bucket and cells, with sums of the estimates."""

    def run(_, rows: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in rows.drop_duplicates("block").to_dict("records"):
            k = Known(Block(row), answers, g["n_ranges"])
            _, dev = k.b.counts(k.place, len(k.codes))
            dev = dev * len(rows)
            f2, f1, seen = k.estimates(g, True)
            at = (bucket(seen) * CELLS + _cell(f2)) * CELLS + _cell(f1)
            used = dev > 0
            cells, inv = np.unique(at[used], return_inverse=True)
            sums = [np.bincount(inv, w) for w in (dev[used], dev[used] * f2[used], dev[used] * f1[used])]
            out.append(pd.DataFrame({"cell": cells, "n": sums[0], "s2": sums[1], "s1": sums[2]}))
        return pd.concat(out) if out else pd.DataFrame({"cell": [], "n": [], "s2": [], "s1": []})

    return run


def learn_weights(cells: pd.DataFrame, n_words: int, rounds: int = 60) -> np.ndarray:
    """Expectation-maximisation: weights of orders 2, 1 and 0 for each bucket; a pair of an unseen context has no order 2."""
    out = np.tile([0.3, 0.6, 0.1], (N_BUCKETS, 1))
    cells = cells[cells["n"] > 0].sort_values("cell")
    which = cells["cell"].to_numpy() // (CELLS * CELLS) if len(cells) else np.zeros(0)
    n = cells["n"].to_numpy(float)
    f = np.stack([cells["s2"] / n, cells["s1"] / n, np.full(len(n), 1 / (n_words + 1))], 1) if len(n) else np.zeros((0, 3))
    whole = out[0].copy()
    for own in (slice(None), *range(N_BUCKETS)):
        pick = np.ones(len(n), bool) if isinstance(own, slice) else which == own
        w = whole.copy()
        for _ in range(rounds if pick.any() else 0):
            share = f[pick] * w
            share /= np.maximum(share.sum(1, keepdims=True), 1e-300)
            # one pseudo-count an order keeps every weight above zero
            w = (n[pick] @ share + 1) / (n[pick].sum() + 3)
        if isinstance(own, slice):
            whole = w
        else:
            out[own] = w
    out[0] = [0.0, *(out[0][1:] / out[0][1:].sum())]
    return out


def _scores(g: dict, weights: np.ndarray):
    def run(_, rows: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in rows.to_dict("records"):
            k = Known(Block(row), answers, g["n_ranges"])
            f2, f1, seen = k.estimates(g, False)
            w = weights[bucket(seen)]
            pair = np.log10(w[:, 0] * f2 + w[:, 1] * f1 + w[:, 2] / (g["n_words"] + 1))
            base = np.log10((k.uni[:, 0] + 1) / (g["train_tokens"] + g["n_words"] + 1))
            add = lambda x, s=k.b.starts: np.add.reduceat(x, s)
            out.append(pd.DataFrame({
                "doc_id": pd.array(k.b.docs, "Int64"), "held_out": k.b.held, "n_tokens": k.b.lens, "n_known": add((k.uni[:, 0] > 0)[k.b.ids].astype(np.int64)),
                "train_tokens": g["train_tokens"], "base_score": add(base[k.b.ids]), "score": add(pair[k.place]),
            }))
        return pd.concat(out) if out else pd.DataFrame(columns=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return run


def score(docs: DataFrame, modulus: int = 7, residue: int = 2) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document.

    Documents whose crc32(doc_id) modulo `modulus` is `residue` are never learned from. base_score
    is the add-one unigram model over N * (V + 1) as the contract states it.
    """
    scratch = Scratch(docs.sparkSession)
    crc = crc_mod(F.col("doc_id"), modulus)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), (crc == residue).alias("held"))
    d = d.withColumn("dev", ~F.col("held") & (F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(10)) == 0))
    blocks = scratch.save(d.mapInArrow(_blocks, BLOCK_SCHEMA), "blocks")
    g = blocks.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("train_tokens", "train_docs", "dev_tokens", "dev_docs")), F.sum(F.octet_length("ids")).alias("bytes"), F.count(F.lit(1)).alias("blocks")).first().asDict()
    # A range for some MB of packed tokens, so that a reducer's share stays the same at any size.
    n_ranges = max(8, int((g["bytes"] or 0) >> 21))
    g["n_ranges"] = n_ranges
    sent = blocks.mapInArrow(_send(n_ranges), "part int, block string, order int, keys binary, counts binary")
    answers = scratch.save(sent.groupBy("part", "order").applyInPandas(_total, ANSWER_SCHEMA), "answers")
    g["n_words"] = answers.where(F.col("order") == 1).agg(F.coalesce(F.sum("seen"), F.lit(0))).first()[0]
    told = answers.where(F.col("block").isNotNull())
    dev = blocks.where("is_dev")
    dev_told = told.join(small(dev.select("block").distinct(), 200_000), "block", "left_semi")
    cells = dev.groupBy("block").cogroup(dev_told.groupBy("block")).applyInPandas(_held_out(g), "cell long, n double, s2 double, s1 double")
    cells = cells.groupBy("cell").agg(*(F.sum(c).alias(c) for c in ("n", "s2", "s1")))  # at most N_BUCKETS * CELLS * CELLS rows
    weights = learn_weights(cells.toPandas(), g["n_words"])
    out = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return blocks.groupBy("block").cogroup(told.groupBy("block")).applyInPandas(_scores(g, weights), out)
