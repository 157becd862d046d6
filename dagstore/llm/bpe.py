"""BPE encoding and decoding with a minimal acyclic transducer as lexicon.

The words of the corpus are counted; the most frequent ones are compiled, with their id
sequences as outputs, into a minimal acyclic automaton that shares suffixes as well as
prefixes. It is broadcast, and executors read it where it lies in memory; they write no files.
A word in it costs one walk; any other word is merged exactly, pair by pair, and both give the
ids that the tokenizer gives.

Defined results: null and empty texts have no ids and decode to the empty text; texts of any
length are encoded whole; repeated rows give repeated results; an empty table gives an empty
result; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import mmap
import re
import sys
import unicodedata
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, trimmed

#: Words that the lexicon holds at most; others are merged, with the same result.
LEXICON_WORDS = 80_000
#: Words whose ids a worker remembers.
KNOWN_WORDS = 300_000

# Unicode White_Space.
SPACES = "\x09-\x0d\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


def _ranges(major: str) -> str:
    """A character class of all code points of a general category."""
    out, start = [], None
    for cp in range(sys.maxunicode + 2):
        inside = cp <= sys.maxunicode and unicodedata.category(chr(cp))[0] == major
        if inside and start is None:
            start = cp
        elif not inside and start is not None:
            out.append(f"\\U{start:08x}-\\U{cp - 1:08x}")
            start = None
    return "".join(out)


def word_pattern() -> str:
    """What the tokenizer takes as a word; made once on the driver and sent to executors."""
    if "words" not in _made:
        letters, numbers = _ranges("L"), _ranges("N")
        _made["words"] = f"'s|'t|'re|'ve|'m|'ll|'d|[{letters}]+|[{numbers}]|[^{SPACES}{letters}{numbers}]+"
    return _made["words"]


_made: dict[str, str] = {}


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(256))
    return [chr(b) if b in plain else chr(256 + next(rest)) for b in range(256)]


def normal(text: str) -> str:
    text = unicodedata.normalize("NFC", text)
    # the tokenizer lower-cases each character for itself, so a sigma doesn't know that it ends a word
    return text.replace("Σ", "σ").lower() if "Σ" in text else text.lower()


class Vocabulary:
    """Ids, merge ranks and special tokens of a tokenizer file."""

    def __init__(self, spec: dict):
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names = {i: t for t, i in self.ids.items()} | {i: t for t, i in self.special.items()}
        self.written = {t: str(i) for t, i in self.ids.items()}
        self.end = model["end_of_word_suffix"]
        pairs = (tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"])
        self.ranks = {p: k for k, p in enumerate(pairs)}
        self.symbols = byte_symbols()
        self.split_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")")

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        with open(path, encoding="utf-8") as f:
            return cls(json.load(f))

    def merge(self, word: str) -> list[int]:
        """Ids of a word by exact merging."""
        return [self.ids[t] for t in self.tokens(word)]

    def tokens(self, word: str) -> list[str]:
        """Exact merging: always the pair of lowest rank, leftmost first; a heap keeps long words near-linear."""
        parts: list[str | None] = [self.symbols[b] for b in word.encode("utf-8", "surrogatepass")]
        parts[-1] += self.end
        ranks = self.ranks
        if len(parts) < 48:
            never = 1 << 30
            near = [ranks.get(p, never) for p in zip(parts, parts[1:])]
            while near:
                best = min(near)
                if best == never:
                    break
                at = near.index(best)
                parts[at : at + 2] = [parts[at] + parts[at + 1]]
                del near[at]
                if at:
                    near[at - 1] = ranks.get((parts[at - 1], parts[at]), never)
                if at < len(near):
                    near[at] = ranks.get((parts[at], parts[at + 1]), never)
            return parts
        after, before = list(range(1, len(parts) + 1)), list(range(-1, len(parts) - 1))
        heap = [(ranks[p], i, p) for i, p in enumerate(zip(parts, parts[1:])) if p in ranks]
        heapq.heapify(heap)
        while heap:
            _, i, pair = heapq.heappop(heap)
            j = after[i] if parts[i] is not None else len(parts)
            if j >= len(parts) or (parts[i], parts[j]) != pair:
                continue
            parts[i] += parts[j]
            parts[j] = None
            after[i] = after[j]
            if after[j] < len(parts):
                before[after[j]] = i
            for left in (before[i], i):
                right = after[left] if left >= 0 else len(parts)
                if right < len(parts) and (q := (parts[left], parts[right])) in ranks:
                    heapq.heappush(heap, (ranks[q], left, q))
        return [p for p in parts if p is not None]


class Merger:
    """Exact merging of many words at once: each round merges one pair, the one of lowest rank and leftmost, in every word that has one."""

    #: Longer words are merged one by one.
    LONGEST = 47
    NEVER = 1 << 30

    def __init__(self, vocabulary: Vocabulary):
        self.vocabulary = vocabulary
        symbols, end, ranks = vocabulary.symbols, vocabulary.end, vocabulary.ranks
        self.names = list(dict.fromkeys([*symbols, *(s + end for s in symbols), *(t for a, b in ranks for t in (a, b, a + b))]))
        number = {t: i for i, t in enumerate(self.names)}
        self.inner, self.last = np.array([number[s] for s in symbols], np.int32), np.array([number[s + end] for s in symbols], np.int32)
        keys = np.array([number[a] * len(number) + number[b] for a, b in ranks], np.int64)
        order = np.argsort(keys)
        self.keys, self.ranks = keys[order], np.array(list(ranks.values()), np.int32)[order]
        self.made = np.zeros(max(ranks.values(), default=0) + 1, np.int32)  # by rank
        self.made[list(ranks.values())] = [number[a + b] for a, b in ranks]

    def _rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = np.full(a.shape, self.NEVER, np.int32)
        there = (a >= 0) & (b >= 0)
        key = a[there].astype(np.int64) * len(self.names) + b[there]
        at = np.searchsorted(self.keys, key)
        at[at == len(self.keys)] = 0
        out[there] = np.where(self.keys[at] == key, self.ranks[at], self.NEVER) if len(self.keys) else self.NEVER
        return out

    def tokens(self, words: list[str]) -> list[list[str]]:
        coded = [w.encode("utf-8", "surrogatepass") for w in words]
        sizes = np.fromiter(map(len, coded), np.int64, len(coded))
        out: list[list[str]] = [self.vocabulary.tokens(w) if len(c) > self.LONGEST else [] for w, c in zip(words, coded)]
        for least, most in ((1, 8), (9, 16), (17, self.LONGEST)):
            which = np.flatnonzero((sizes >= least) & (sizes <= most))
            if len(which):
                self._merge(which, [coded[k] for k in which.tolist()], sizes[which], most, out)
        return out

    def _merge(self, which: np.ndarray, coded: list[bytes], sizes: np.ndarray, width: int, out: list[list[str]]) -> None:
        column = np.arange(width + 1)
        text = np.frombuffer(b"".join(c.ljust(width + 1, b"\0") for c in coded), np.uint8).reshape(len(coded), width + 1)
        parts = np.where(column < sizes[:, None], self.inner[text], -1)
        parts[np.arange(len(coded)), sizes - 1] = self.last[text[np.arange(len(coded)), sizes - 1]]
        near = self._rank(parts, np.pad(parts[:, 1:], ((0, 0), (0, 1)), constant_values=-1))  # the last column has no pair
        names = self.names
        while len(which):
            at = near.argmin(1)
            best = near[np.arange(len(which)), at]
            done = best == self.NEVER
            for k, row in zip(which[done].tolist(), parts[done].tolist()):
                out[k] = [names[i] for i in row if i >= 0]
            live = ~done
            which, at, best, parts, near = which[live], at[live], best[live], parts[live], near[live]
            row, spot = np.arange(len(which)), at[:, None]
            parts[row, at] = self.made[best]
            # The columns after the pair move up by one; the last one is always empty.
            parts = np.take_along_axis(parts, np.minimum(column + (column > spot), width), 1)
            near = np.take_along_axis(near, np.minimum(column + (column >= spot), width), 1)
            here, after = parts[row, at], parts[row, np.minimum(at + 1, width)]
            near[row, at] = self._rank(here, after)
            inner = np.flatnonzero(at > 0)
            near[inner, at[inner] - 1] = self._rank(parts[inner, at[inner] - 1], here[inner])


class Lexicon:
    """A minimal acyclic automaton over UTF-8 bytes; the outputs on a word's arcs add up to its place in the id table."""

    FIELDS = ("arcs", "targets", "outputs", "final", "offsets", "ids")

    def __init__(self, fields: dict[str, np.ndarray]):
        self.__dict__.update(fields)

    @classmethod
    def compile(cls, entries: dict[str, list[int]]) -> Lexicon:
        """Incremental construction over sorted words: a state is frozen, and shared with an equal one, once no later word can change it."""
        words = sorted((w.encode("utf-8", "surrogatepass"), w) for w in entries)
        register: dict[tuple, int] = {}
        states: list[tuple] = []  # (final, ((label, target), ...))
        path: list[list] = [[False, []]]  # states of the last word that are not frozen yet
        last = b""

        def freeze(node: list) -> int:
            key = (node[0], tuple(node[1]))
            if key not in register:
                register[key] = len(states)
                states.append(key)
            return register[key]

        def shrink(to: int) -> None:
            while len(path) > to + 1:
                child = freeze(path.pop())
                path[-1][1].append((last[len(path) - 1], child))

        for word, _ in words:
            same = 0
            while same < min(len(word), len(last)) and word[same] == last[same]:
                same += 1
            shrink(same)
            path.extend([False, []] for _ in word[same:])
            path[-1][0] = True
            last = word
        shrink(0)
        root = freeze(path[0])
        below = [0] * len(states)  # words that can be completed from a state; children were frozen before parents
        for k, (final, arcs) in enumerate(states):
            below[k] = int(final) + sum(below[t] for _, t in arcs)
        order = [root, *(k for k in range(len(states)) if k != root)]
        number = {k: i for i, k in enumerate(order)}
        keys, targets, outputs = [], [], []
        for k in order:
            final, arcs = states[k]
            passed = int(final)
            for label, t in arcs:
                keys.append(number[k] * 256 + label)
                targets.append(number[t])
                outputs.append(passed)
                passed += below[t]
        ids = [entries[w] for _, w in words]
        return cls({
            "arcs": np.array(keys, np.int32 if len(states) < 1 << 23 else np.int64), "targets": np.array(targets, np.int32), "outputs": np.array(outputs, np.int32),
            "final": np.array([states[k][0] for k in order], np.int8),
            "offsets": np.cumsum([0, *map(len, ids)]).astype(np.int32), "ids": np.array([i for x in ids for i in x], np.int32),
        })

    def dump(self) -> bytes:
        arrays = [np.ascontiguousarray(getattr(self, f)) for f in self.FIELDS]
        head = json.dumps([[f, a.dtype.str, len(a)] for f, a in zip(self.FIELDS, arrays)]).encode()
        head += b" " * (-(len(head) + 8) % 8)
        return len(head).to_bytes(8, "little") + head + b"".join(a.tobytes() + b"\0" * (-a.nbytes % 8) for a in arrays)

    @classmethod
    def map(cls, path: str) -> Lexicon:
        """The automaton over a read-only memory map of a file."""
        with open(path, "rb") as f:
            return cls.view(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ))

    @classmethod
    def view(cls, data: bytes | mmap.mmap) -> Lexicon:
        """The automaton over what dump() gave, without copying it."""
        n = int.from_bytes(data[:8], "little")
        at, fields = 8 + n, {}
        for name, kind, size in json.loads(data[8 : 8 + n]):
            fields[name] = np.frombuffer(data, kind, size, at)
            at += fields[name].nbytes + (-fields[name].nbytes % 8)
        return cls(fields)

    def look_up(self, words: list[bytes]) -> np.ndarray:
        """Places of many words at once, -1 for those it doesn't hold: every step moves all words along one arc."""
        n = len(words)
        place, state = np.zeros(n, np.int64), np.zeros(n, np.int64)
        if not n or not len(self.arcs):
            return np.full(n, -1, np.int64)
        sizes = np.fromiter(map(len, words), np.int64, n)
        text = np.frombuffer(b"".join(words), np.uint8)
        starts = np.cumsum(sizes) - sizes
        live = np.flatnonzero(sizes > 0)
        place[sizes == 0] = -1
        for step in range(int(sizes.max())):
            live = live[sizes[live] > step]
            if not len(live):
                break
            key = (state[live] * 256 + text[starts[live] + step]).astype(self.arcs.dtype)
            arc = np.searchsorted(self.arcs, key)
            arc[arc == len(self.arcs)] = 0
            found = self.arcs[arc] == key
            place[live[~found]] = -1
            live, arc = live[found], arc[found]
            place[live] += self.outputs[arc]
            state[live] = self.targets[arc]
        held = place >= 0
        place[held & (self.final[state] == 0)] = -1
        return place


def _texts(batch: pa.RecordBatch, name: str) -> list[str]:
    return ["" if t is None else t for t in batch.column(name).to_pylist()]


def finder(pattern: str) -> Callable[[str], list[str]]:
    """All words of a normal text. Ranges beyond the 16-bit plane are searched one by one for each character that ends a word, so they are left out for texts that hold no such character."""
    whole, beyond = re.compile(pattern).findall, re.compile("[\U00010000-\U0010ffff]").search
    plane = re.compile(re.sub(r"\\U(?!0000)[0-9a-f]{8}-\\U[0-9a-f]{8}", "", pattern)).findall
    return lambda text: plane(text) if text.isascii() or not beyond(text) else whole(text)


def _counter(pattern: str):
    def run(batches):
        find, total = finder(pattern), Counter()

        def rows():
            out = pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], ["word", "n"])
            total.clear()
            return out

        for batch in _slices(batches):
            for text in _texts(batch, "text"):
                total.update(find(normal(text)))
                if len(total) > 200_000:
                    yield rows()
        if total:
            yield rows()

    return run


def frequent_words(docs: DataFrame, limit: int = LEXICON_WORDS) -> list[str]:
    """The most frequent words of the whole table; at most `limit` reach the driver."""
    counts = docs.select("text").mapInArrow(trimmed(_counter(word_pattern())), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    top = counts.where((F.col("n") > 1) & (F.length("word") <= 64)).orderBy(F.col("n").desc(), "word").limit(limit)
    return [r.word for r in top.select("word").toLocalIterator()]


class _Encoder:
    """Words to (ids, tokens) as joined text. Filled from the lexicon and by merging; emptied when it grows."""

    def __init__(self, vocabulary: Vocabulary, lexicon: Lexicon | None):
        self.vocabulary, self.lexicon, self.merger = vocabulary, lexicon, Merger(vocabulary)
        self.ids: dict[str, str] = {}
        self.tokens: dict[str, str] = {}

    def prepare(self, wanted: set[str]) -> None:
        """Afterwards every wanted word is known."""
        if len(self.ids) > KNOWN_WORDS:
            self.ids.clear()
            self.tokens.clear()
        name, number = self.vocabulary.names, self.vocabulary.written
        words = [w for w in wanted if w not in self.ids]
        if self.lexicon:
            place = self.lexicon.look_up([w.encode("utf-8", "surrogatepass") for w in words]).tolist()
            ids, begins = self.lexicon.ids, self.lexicon.offsets
            for w, p in zip(words, place):
                if p >= 0:
                    self._keep(w, [name[i] for i in ids[begins[p] : begins[p + 1]].tolist()], number)
            words = [w for w, p in zip(words, place) if p < 0]
        for w, parts in zip(words, self.merger.tokens(words)):
            self._keep(w, parts, number)

    def _keep(self, word: str, parts: list[str], number: dict[str, str]) -> None:
        if len(parts) == 1:
            self.ids[word], self.tokens[word] = number[parts[0]], parts[0]
        else:
            self.ids[word], self.tokens[word] = " ".join([number[t] for t in parts]), " ".join(parts)


#: Rows that are held as Python strings at once.
ROWS = 256


def _slices(batches) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo in range(0, batch.num_rows, ROWS):
            yield batch.slice(lo, ROWS)


def _encoder(vocabulary_json, lexicon_bytes, pattern: str, keep_ids: bool):
    """For mapInArrow; the first two arguments are broadcasts."""
    digest = hashlib.sha256

    def run(batches):
        vocabulary = Vocabulary(json.loads(vocabulary_json.value))
        give_back()  # what parsing left
        data = lexicon_bytes.value
        encoder, find = _Encoder(vocabulary, Lexicon.view(data) if data else None), finder(pattern)
        cut, special = vocabulary.split_special.split, {t: (str(i), t) for t, i in vocabulary.special.items()}
        for batch in _slices(batches):
            n, ids_out, ids_sha, text_sha = [], [], [], []
            parts = [[(p, None) if p in special else (None, find(normal(p))) for p in cut(t) if p] if "<|" in t else [(None, find(normal(t)))] for t in _texts(batch, "text")]
            encoder.prepare(set().union(*(ws for doc in parts for _, ws in doc if ws)))
            for doc in parts:
                ids, tokens = [], []
                for mark, ws in doc:
                    if mark:
                        ids.append(special[mark][0])
                        tokens.append(special[mark][1])
                    elif ws:
                        ids.append(" ".join(map(encoder.ids.__getitem__, ws)))
                        tokens.append(" ".join(map(encoder.tokens.__getitem__, ws)))
                joined = " ".join(ids)
                n.append(joined.count(" ") + 1 if joined else 0)
                ids_sha.append(digest(joined.encode()).hexdigest())
                text_sha.append(digest(" ".join(tokens).encode()).hexdigest())
                if keep_ids:
                    ids_out.append(np.array(joined.split(), np.int32) if joined else np.zeros(0, np.int32))
            columns = [*(batch.column(k) for k in range(batch.num_columns) if batch.schema.names[k] != "text"), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)]
            names = [*(c for c in batch.schema.names if c != "text"), "n_tokens", "ids_sha256", "decoded_sha256"]
            if keep_ids:
                columns, names = [*columns, pa.array(ids_out, pa.list_(pa.int32()))], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(columns, names)

    return run


def encode(docs: DataFrame, tokenizer_path: str, keep_ids: bool = True, lexicon_words: int = LEXICON_WORDS) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, with keep_ids, ids array<int>."""
    sc = docs.sparkSession.sparkContext
    vocabulary = Vocabulary.load(tokenizer_path)
    words = frequent_words(docs, lexicon_words)
    lexicon = Lexicon.compile({w: vocabulary.merge(w) for w in words}).dump() if words else b""
    with open(tokenizer_path, "rb") as f:
        shared = sc.broadcast(f.read())  # a vocabulary file, and a lexicon of at most lexicon_words words
    run = _encoder(shared, sc.broadcast(lexicon), word_pattern(), keep_ids)
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids
    return docs.select("doc_id", "text").mapInArrow(trimmed(run), schema)


def decode(ids: list[int], vocabulary: Vocabulary) -> str:
    """The text that the tokenizer's own decode gives for these ids: it has no decoder, so tokens are joined by spaces."""
    return " ".join(vocabulary.names[i] for i in ids if i in vocabulary.names)
