"""Toxicity: a convolutional text classifier over hashed word embeddings, trained in numpy.

A word's embedding is the sum of hashed vectors for the word and its leading characters.
Filters of several widths slide over the words, each keeps its largest response in the whole
text, and a logistic layer joins them. Thresholds are calibrated for each language as guessed
from the text's own function words, and moved to 0.5, so that one cut serves all languages.

Training reads a bounded sample of labelled rows (`per_class` of each class, chosen by a hash of
the id); scoring reads every row and whole texts. Labels, lang, source and doc_id are no inputs of
a score. Defined results: null and empty texts get the score of a text without any response;
repeated rows give repeated results; an empty table gives an empty result; if there are no labels
of both classes to learn from, every score is 0.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_mod, give_back, trimmed

BINS = 1 << 15
DIM = 12
WIDTHS = (1, 2, 3)
FILTERS = 8
PREFIXES = (3, 4, 5, 6, 8)
#: Labelled rows of each class that training reads at most.
PER_CLASS = 2000

# Frequent function words by language.
FUNCTION_WORDS = {
    "en": "the of and to in is that it for on was with as this by are from be at an",
    "de": "der die und das den von zu mit sich des auf für ist im dem nicht ein eine als auch",
    "fr": "le la les de des et un une que qui dans pour du sur par est pas avec elle en",
    "es": "el la los las de que y en un una por con del se es para como al su lo",
}


def tokens(text: bytes) -> list[bytes]:
    return text.translate(_TO_SPACE).lower().split()


#: ASCII characters that are neither letters nor digits part words.
_TO_SPACE = bytes(b if b > 127 or chr(b).isalnum() else 32 for b in range(256))


def word_bins(word: bytes) -> list[int]:
    """Hashed features of a word: itself and its leading characters."""
    s = word.decode("utf-8", "ignore")
    return [xxhash.xxh32_intdigest(word, 1) % BINS, *(xxhash.xxh32_intdigest(s[:k].encode(), 2 + k) % BINS for k in PREFIXES if len(s) > k)]


@dataclass
class Net:
    emb: np.ndarray  # BINS x DIM
    conv: list[np.ndarray]  # for each width: width x DIM x FILTERS
    bias: np.ndarray  # len(WIDTHS) * FILTERS
    out: np.ndarray
    shift: float
    cut: dict[str, float]  # logit by guessed language that becomes 0.5

    @classmethod
    def fresh(cls, seed: int) -> Net:
        r = np.random.default_rng(seed)
        n = len(WIDTHS) * FILTERS
        return cls(
            r.normal(0, 0.1, (BINS, DIM)).astype(np.float32), [r.normal(0, 0.3, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS],
            np.zeros(n, np.float32), r.normal(0, 0.3, n).astype(np.float32), 0.0, {},
        )

    def responses(self, x: np.ndarray) -> list[np.ndarray]:
        """For each width, the part that each word adds at each place of a filter: words x width x FILTERS."""
        return [np.einsum("nd,wdf->nwf", x, f, optimize=True) for f in self.conv]


def pooled(parts: list[np.ndarray], ids: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Largest response of every filter in every text and where it lies; texts are ids[starts[k]:starts[k + 1]], none empty.

    Windows end at the text's last word: a place that a window lacks adds nothing.
    """
    n_docs, values, places = len(starts) - 1, [], []
    last = np.repeat(starts[1:], np.diff(starts))
    at = np.arange(len(ids))
    for part in parts:
        r = part[ids, 0]
        for j in range(1, part.shape[1]):
            inside = at + j < last
            r[:-j][inside[:-j]] += part[ids[j:], j][inside[:-j]]
        best = np.maximum.reduceat(r, starts[:-1], axis=0)
        values.append(best)
        places.append(r)
    return np.concatenate(values, 1), places


class Corpus:
    """Texts as arrays of word numbers, with the features of every word: some bytes a word of text instead of an object each."""

    def __init__(self, texts: list[bytes]):
        seen: dict[bytes, int] = {}
        self.docs = [np.fromiter((seen.setdefault(w, len(seen)) for w in tokens(t)), np.int32) for t in texts]
        self.sizes = np.zeros(len(seen), np.int64)
        parts, some = [], []
        for k, w in enumerate(seen):
            own = word_bins(w)
            self.sizes[k] = len(own)
            some += own
            if len(some) > 100_000:
                parts.append(np.array(some, np.int32))
                some = []
        self.bins = np.concatenate([*parts, np.array(some, np.int32)])
        self.starts = np.cumsum(self.sizes) - self.sizes

    def number(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words of some texts in the order of first use, the texts in these words' numbers, and where each text starts."""
        whole = np.concatenate([self.docs[k] for k in rows])
        words, first, place = np.unique(whole, return_index=True, return_inverse=True)
        order = np.argsort(first)
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        return words[order], rank[place], np.cumsum([0, *(len(self.docs[k]) for k in rows)])

    def flat(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All features of these words in one array, and how many each word has."""
        sizes = self.sizes[words]
        at = np.repeat(self.starts[words] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        return self.bins[at].astype(np.int64), sizes


def _flat(bins: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    """All features of many words in one array, and how many each word has."""
    sizes = np.fromiter(map(len, bins), np.int64, len(bins))
    return np.fromiter((b for x in bins for b in x), np.int64, int(sizes.sum())), sizes


def _sum_bins(emb: np.ndarray, flat: np.ndarray, sizes: np.ndarray, kept: np.ndarray | None = None) -> np.ndarray:
    rows = emb[flat] if kept is None else emb[flat] * kept[:, None]
    return np.add.reduceat(rows, np.cumsum(sizes) - sizes, axis=0)


def _number(texts: list[list[bytes]]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    seen: dict[bytes, int] = {}
    ids = np.fromiter((seen.setdefault(w, len(seen)) for t in texts for w in t), np.int64)
    return list(seen), ids, np.cumsum([0, *map(len, texts)])


def logits(net: Net, texts: list[list[bytes]], bins: dict[bytes, list[int]]) -> np.ndarray:
    """Raw logits of texts; empty ones have no response at all."""
    full = [k for k, t in enumerate(texts) if t]
    out = np.full(len(texts), net.shift + float(np.maximum(net.bias, 0) @ net.out), np.float64)
    if full:
        vocab, ids, starts = _number([texts[k] for k in full])
        parts = net.responses(_sum_bins(net.emb, *_flat([bins.get(w) or word_bins(w) for w in vocab])))
        best, _ = pooled(parts, ids, starts)
        out[full] = np.maximum(best + net.bias, 0) @ net.out + net.shift
    return out


_FUNCTION = {lang: frozenset(w.encode() for w in ws.split()) for lang, ws in FUNCTION_WORDS.items()}


def guess_language(words: list[bytes]) -> str:
    """The language whose function words a text holds most of; ties by name, `other` without any."""
    scores = {lang: sum(map(ws.__contains__, words)) for lang, ws in _FUNCTION.items()}
    best = max(sorted(scores), key=scores.__getitem__)
    return best if scores[best] else "other"


def train(texts: list[bytes], labels: list[int], seed: int = 7, epochs: int = 6, batch: int = 64, rate: float = 0.01) -> Net:
    """Adam on the logistic loss; a fifth of the rows is kept for thresholds."""
    net, r = Net.fresh(seed), np.random.default_rng(seed)
    y = np.array(labels, np.float32)
    corpus = Corpus(texts)
    keep = [k for k, d in enumerate(corpus.docs) if len(d)]
    held = [k for n, k in enumerate(keep) if n % 5 == 4]
    fit = np.array([k for n, k in enumerate(keep) if n % 5 != 4], np.int64)
    if not len(fit) or len(set(y[fit])) < 2:
        net.shift, net.out = -30.0, np.zeros_like(net.out)
        return net
    params = [net.emb, *net.conv, net.bias, net.out]
    m, v, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    weight = np.where(y > 0, 0.5 / max(y[fit].mean(), 1e-6), 0.5 / max(1 - y[fit].mean(), 1e-6)).astype(np.float32)
    for _ in range(epochs):
        r.shuffle(fit)
        for lo in range(0, len(fit), batch):
            rows = fit[lo : lo + batch]
            vocab, ids, starts = corpus.number(rows)
            flat, sizes = corpus.flat(vocab)
            kept = (r.random(len(flat)) < 0.85).astype(np.float32)  # so that no word leans on one feature
            x = _sum_bins(net.emb, flat, sizes, kept)
            best, places = pooled(net.responses(x), ids, starts)
            h = np.maximum(best + net.bias, 0)
            z = h @ net.out + net.shift
            g = (1 / (1 + np.exp(-z)) - y[rows]) * weight[rows] / len(rows)
            d_out = h.T @ g
            d_h = (g[:, None] * net.out) * (h > 0)
            d_x, d_conv = np.zeros_like(x), [np.zeros_like(f) for f in net.conv]
            for w, resp in enumerate(places):
                part = d_h[:, w * FILTERS : (w + 1) * FILTERS]
                for doc in range(len(rows)):
                    if not part[doc].any():
                        continue
                    at = starts[doc] + resp[starts[doc] : starts[doc + 1]].argmax(0)
                    for j in range(WIDTHS[w]):
                        inside = at + j < starts[doc + 1]
                        words = ids[np.minimum(at + j, starts[doc + 1] - 1)]
                        gr = part[doc] * inside
                        d_conv[w][j] += x[words].T * gr
                        np.add.at(d_x, words, (net.conv[w][j] * gr).T)
            d_emb = np.zeros_like(net.emb)
            used = np.repeat(np.any(d_x, 1), sizes) & (kept > 0)
            np.add.at(d_emb, flat[used], np.repeat(d_x, sizes, axis=0)[used])
            net.shift -= rate * float(g.sum())
            step += 1
            for k, d in enumerate([d_emb, *d_conv, d_h.sum(0), d_out]):
                m[k] += 0.1 * (d - m[k])
                v[k] += 0.01 * (d * d - v[k])
                params[k] -= rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)
    net.cut = _calibrate(net, [texts[k] for k in (held or fit)], y[held or fit])
    return net


def _calibrate(net: Net, texts: list[bytes], y: np.ndarray) -> dict[str, float]:
    """By language, the logit cut that errs least on rows kept from training, shrunk to the cut for all languages."""
    z, langs = [], []
    for lo in range(0, len(texts), 100):
        docs = [tokens(t) for t in texts[lo : lo + 100]]
        z.append(logits(net, docs, {}))
        langs += map(guess_language, docs)
    z, langs = np.concatenate(z), np.array(langs)

    def cut(pick: np.ndarray, prior: float) -> float:
        zs, ys = z[pick], y[pick]
        if ys.sum() < 3 or (1 - ys).sum() < 3:
            return prior
        grid = np.unique(np.concatenate([np.quantile(zs, np.linspace(0, 1, 101)), [prior]]))
        errors = np.array([(ys[zs < c].sum() / ys.sum()) + 2 * ((1 - ys)[zs >= c].sum() / (1 - ys).sum()) for c in grid])
        good = grid[errors <= errors.min() + 1e-9]
        found = float((good[0] + good[-1]) / 2)
        n = len(zs)
        return (n * found + 20 * prior) / (n + 20)

    whole = cut(np.ones(len(z), bool), 0.0)
    return {"": whole} | {str(lang): cut(langs == lang, whole) for lang in np.unique(langs)}


def _score(model):
    def run(batches):
        net: Net = model.value
        bins: dict[bytes, list[int]] = {}
        for batch in batches:
            col = batch.column("text").cast(pa.binary()).to_pylist()
            scores = np.zeros(len(col))
            lo = 0
            while lo < len(col):  # some megabytes of text at a time bound the memory
                hi, size = lo, 0
                while hi < len(col) and (hi == lo or size < 2_000_000):
                    size += len(col[hi] or b"")
                    hi += 1
                docs = [tokens(t or b"") for t in col[lo:hi]]
                z = logits(net, docs, bins)
                cut = np.array([net.cut.get(guess_language(d), net.cut.get("", 0.0)) for d in docs])
                scores[lo:hi] = 1 / (1 + np.exp(-np.clip(z - cut, -30, 30)))
                lo = hi
            names = [n for n in batch.schema.names if n != "text"]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(scores)], [*names, "score"])

    return run


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, seed: int = 7) -> Net:
    """Train on at most `per_class` labelled rows of each class; the ids are chosen before any text is read."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (crc_mod(F.col("doc_id"), 5) != 0))
    known = known.groupBy(F.col("doc_id").alias("_id")).agg(F.max(F.col("toxic").cast("int")).alias("_y")).withColumn("_h", F.xxhash64(F.lit(seed), "_id"))
    pick = known.where("_y = 0").orderBy("_h", "_id").limit(per_class).unionByName(known.where("_y = 1").orderBy("_h", "_id").limit(per_class))
    rows = docs.select("doc_id", "text").join(F.broadcast(pick), F.col("doc_id") == F.col("_id")).select("_h", "_id", "text", "_y")
    rows = sorted({(r._h, r._id, (r.text or "").encode(), r._y) for r in rows.toLocalIterator()})
    net = train([r[2] for r in rows], [r[3] for r in rows], seed)
    del rows
    give_back()
    return net


def score(docs: DataFrame, net: Net, keep: list[str] | None = None) -> DataFrame:
    """The columns of `keep` (doc_id by default) and score, 0 to 1; 0.5 is the calibrated threshold."""
    keep = ["doc_id"] if keep is None else keep
    model = docs.sparkSession.sparkContext.broadcast(net)  # its size is fixed by BINS and DIM
    schema = T.StructType([*(docs.schema[c] for c in keep), T.StructField("score", T.DoubleType())])
    return docs.select(*keep, "text").mapInArrow(trimmed(_score(model)), schema)


def reject(docs: DataFrame, net: Net, cut: float = 0.5) -> DataFrame:
    """docs without the rows that score `cut` or more, with all their columns, in one pass."""
    model = docs.sparkSession.sparkContext.broadcast(net)
    names = docs.columns

    def run(batches):
        for batch in batches:
            inner = pa.RecordBatch.from_arrays([batch.column("text")], ["text"])
            (scored,) = _score(model)([inner])
            kept = batch.filter(pa.array(scored.column("score").to_numpy() < cut))
            yield kept.select(names)

    return docs.mapInArrow(trimmed(run), docs.schema)
