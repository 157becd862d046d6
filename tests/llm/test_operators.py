"""Every operator against a brute-force version on whole small tables, and on rows with nulls, empty texts, ties and repeats."""

import hashlib
import itertools
import math
import re
import tempfile
import time
import zlib
from collections import Counter, defaultdict
from types import SimpleNamespace

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from dagstore.llm import bpe, interpolation, jaccard_join, license_scan, mixing, outliers, queries, spotsigs, toxicity, url_reputation, wrapper

ODD = [
    (1, None, "en", "a"), (2, "", None, None), (3, " \n\t ", "en", "a"), (4, "one", "de", None), (4, "one", "de", None), (5, "a b c d e f g", "en", "b"),
    (6, "a b c d e f g", "en", "b"), (7, "The idiot <|endoftext|> said É’s ΑΣ 12½ naïve\u00a0x\x00y I\u0307 日本", "xx", "b"), (8, "w " * 30000, "en", "a"), (None, "lost id of the text", "en", "a"),
    (9, "All rights reserved. CC BY all RIGHTS\nreserved cc\tby; general-public license Released under the very MIT license", "en", "c"), (10, "x" * 5000, "en", "c"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(*r, "clash", 1.0) for r in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_words string, score double").repartition(3)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def rows(df):
    return [r.asDict() for r in df.collect()]


def both(docs, odd):
    return [[(r.doc_id, r.text, r.lang, r.source) for r in d.select("doc_id", "text", "lang", "source").collect()] for d in (docs, odd)]


# license scan


def brute_license(text):
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").lower())
    found = [(i, t.label) for t in license_scan.TEMPLATES if t.base for i in range(len(w)) if w[i : i + len(t.words)] == t.words]
    starts = [i for i, _ in found]
    return len(w), len(found), min(starts, default=None), max(starts, default=None), ",".join(sorted({x for _, x in found}))


def test_license_base(docs, odd):
    for df, plain in zip((docs, odd), both(docs, odd)):
        got = Counter((r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) for r in rows(license_scan.scan_documents(df)))
        assert got == Counter((i, *brute_license(t)) for i, t, *_ in plain)


def test_license_near_templates(odd):
    (r,) = [r for r in rows(license_scan.scan_documents(odd)) if r["doc_id"] == 9]
    assert r["labels"] == "cc-by,gpl,mit,reserved" and r["score"] == 1.0 and r["n_base"] == 5
    assert not license_scan.scan_documents(odd.limit(0)).collect()


def test_license_among_repeated_grams(spark):
    """Hits on far diagonals change no span, and two copies of a template are two spans."""
    text = "licensed under the apache license version 2 0"
    d = spark.createDataFrame([(1, text + " 2 0" * 10), (2, "2 0 " * 10 + text), (3, f"{text} {text}"), (4, "2 0 " * 30), (5, text.replace("version", "big version"))], "doc_id long, text string")
    got = {r["doc_id"]: (r["labels"], r["score"]) for r in rows(license_scan.scan_documents(d))}
    assert got == {1: ("apache-2.0", 1.0), 2: ("apache-2.0", 1.0), 3: ("apache-2.0", 1.0), 4: ("", 0.0), 5: ("apache-2.0", 1.0)}
    assert license_scan.find_spans(d).where("doc_id = 3 and label is not null").count() == 2


# mixing


def test_mixing(docs, odd):
    for df, plain in zip((docs, odd), both(docs, odd)):
        got = rows(mixing.mix(df))
        size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
        assert Counter((r["doc_id"], r["size"]) for r in got) == Counter((i, size(t)) for i, t, *_ in plain)
        total = defaultdict(int)
        for _, t, _, s in plain:
            total[s] += size(t)
        names = sorted(total, key=lambda s: (s is None, s or ""))
        w = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
        target, open_, left = {}, set(names), 1.5 * sum(total.values())
        while open_:  # as the contract words it
            share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
            over = [s for s in open_ if share[s] > 2 * total[s]]
            for s in over or list(open_):
                target[s] = 2.0 * total[s] if over else share[s]
                open_.discard(s)
            left = 1.5 * sum(total.values()) - sum(target.values())
        taken = defaultdict(int)
        for r in got:
            assert r["source_size"] == total[r["source"]] and math.isclose(r["target"], target[r["source"]], rel_tol=1e-9, abs_tol=1e-6)
            assert 0 <= r["taken"] <= 2 * r["size"]
            taken[r["source"]] += r["taken"]
        for s in names:
            assert abs(taken[s] - target[s]) <= max((size(t) for _, t, _, x in plain if x == s), default=0)
        if df is docs:
            for s in names:  # ten documents a source: every subset can be tried
                sizes, budget = [size(t) for _, t, _, x in plain if x == s], round(target[s] % total[s])
                best = max(sum(c) for k in range(len(sizes) + 1) for c in itertools.combinations(sizes, k) if sum(c) <= budget)
                assert taken[s] == int(target[s] // total[s]) * total[s] + best
            again = mixing.mix(df.repartition(5))
            assert {(r["doc_id"], r["taken"]) for r in got} == {(r["doc_id"], r["taken"]) for r in rows(again)}


@pytest.mark.parametrize("copies", [2, 20, 2000])
def test_mixing_prefers_no_length(copies):
    import numpy as np

    lengths, counts = np.arange(10, 2000, 10), np.full(199, copies)
    budget = int((lengths * counts).sum()) * 3 // 5 // 10 * 10
    taken = mixing.fit_budget(lengths, counts, budget)
    assert int((taken * lengths).sum()) == budget and (taken >= 0).all() and (taken <= counts).all()
    share = [taken[pick].sum() / counts[pick].sum() for pick in (lengths <= 1000, lengths > 1000)]
    assert abs(share[0] - share[1]) < 0.06


def test_knapsack_is_exact():
    import numpy as np

    lengths, counts = np.array([3, 5, 11]), np.array([2, 1, 3])
    sums = {3 * a + 5 * b + 11 * c for a in range(3) for b in range(2) for c in range(4)}
    for budget in range(50):
        t = mixing.knapsack(lengths, counts, budget)
        assert (t <= counts).all() and int((t * lengths).sum()) == max(s for s in sums if s <= budget)


# tokenizer


def test_bpe_equals_library(docs, odd):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(queries.tokenizer_path())
    lib.no_truncation()
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    for df, plain in zip((docs, odd), both(docs, odd)):
        want = Counter()
        for i, t, *_ in plain:
            ids = lib.encode(t or "", add_special_tokens=False).ids
            want[(i, len(ids), sha(" ".join(map(str, ids))), sha(lib.decode(ids, skip_special_tokens=False)))] += 1
        for words in (200, 0):
            assert Counter((r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in rows(bpe.encode(df, queries.tokenizer_path(), lexicon_words=words))) == want


def test_lexicon_is_minimal_and_exact(tmp_path):
    words = {w: [k, k + 1] for k, w in enumerate(["tap", "taps", "top", "tops", "é", "éa"])}
    lex = bpe.Lexicon.compile(words)
    path = tmp_path / "x"
    path.write_bytes(lex.dump())
    lex = bpe.Lexicon.map(str(path))
    assert len(lex.final) < sum(len(w.encode()) for w in words) // 2 + 2  # tap(s) and top(s) share their ends
    asked = [*words, "ta", "x", "", "tapss"]
    place = lex.look_up([w.encode() for w in asked])
    for w, p in zip(asked, place):
        assert (lex.ids[lex.offsets[p] : lex.offsets[p + 1]].tolist() == words[w]) if w in words else p == -1


def encoded(lexicon, texts):
    """Ids by what a worker runs, over a dumped lexicon."""
    with open(queries.tokenizer_path(), "rb") as f:
        run = bpe._encoder(SimpleNamespace(value=f.read()), SimpleNamespace(value=lexicon), bpe.word_pattern(), True)
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["doc_id", "text"])
    return [i for out in run([batch]) for i in out.column("ids").to_pylist()]


def test_encoder_keeps_no_files_on_its_machine(tmp_path, monkeypatch):
    from tokenizers import Tokenizer

    lib, v = Tokenizer.from_file(queries.tokenizer_path()), bpe.Vocabulary.load(queries.tokenizer_path())
    monkeypatch.setattr(tempfile, "tempdir", str(tmp_path))
    texts = ["strawberry pancakes strawberry", "unheardofword", None]
    want = [lib.encode(t or "", add_special_tokens=False).ids for t in texts]
    for words in (["strawberry", "pancakes"], ["strawberry", "unheardofword"]):  # a process sees one lexicon after the other
        assert encoded(bpe.Lexicon.compile({w: v.merge(w) for w in words}).dump(), texts) == want
    assert not list(tmp_path.iterdir())


def test_encoder_takes_no_lexicon_that_others_left(tmp_path, monkeypatch):
    v = bpe.Vocabulary.load(queries.tokenizer_path())
    monkeypatch.setattr(tempfile, "tempdir", str(tmp_path))
    lexicon = bpe.Lexicon.compile({w: v.merge(w) for w in ("waffle", "maple")}).dump()
    (tmp_path / f"lexicon-{hashlib.sha256(lexicon).hexdigest()[:16]}.bin").write_bytes(bpe.Lexicon.compile({"waffle": [0], "maple": [0]}).dump())
    assert encoded(lexicon, ["waffle maple"]) == [[*v.merge("waffle"), *v.merge("maple")]]


def test_words_outside_the_lexicon_are_merged_together(monkeypatch):
    from random import Random

    from tokenizers import Tokenizer

    lib, r = Tokenizer.from_file(queries.tokenizer_path()), Random(7)
    texts = [" ".join("".join(r.choices("abcdefghinorstuéñßЖ中𐐷0", k=r.randint(1, 15))) for _ in range(300)) for _ in range(4)]
    texts += ["a\u2028b\u3000c\x1cd\x85e", "ΣΑΣ it's e\u0301 \U0001d400x1\ufacfy", "!" * 47, "x" * 48]
    want = [lib.encode(t, add_special_tokens=False).ids for t in texts]

    def one_by_one(self, word):
        raise AssertionError(word)

    whole = bpe.Vocabulary.tokens
    monkeypatch.setattr(bpe.Vocabulary, "tokens", lambda self, w: whole(self, w) if len(w.encode()) > 47 else one_by_one(self, w))
    assert encoded(b"", texts) == want


def test_long_words_merge_alike():
    v = bpe.Vocabulary.load(queries.tokenizer_path())
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(queries.tokenizer_path())
    for w in ("a" * 500, "abcd" * 90, "ñandú" * 40, "the" * 16):
        assert v.merge(w) == lib.encode(w, add_special_tokens=False).ids


# toxicity


def test_toxicity_held_out(spark, docs, odd):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    net = toxicity.fit(d, labels)
    got = {r["doc_id"]: r["score"] for r in rows(toxicity.score(d, net))}
    truth = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 0}
    pos, neg = [got[i] for i, t in truth.items() if t and i in got], [got[i] for i, t in truth.items() if not t and i in got]
    auc = sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / (len(pos) * len(neg))
    assert auc > 0.8 and sum(n >= 0.5 for n in neg) <= 0.1 * len(neg)
    s = rows(toxicity.score(odd, net))
    assert len(s) == len(ODD) and all(0 <= r["score"] <= 1 for r in s)
    assert toxicity.reject(odd, net).columns == odd.columns
    assert not toxicity.score(odd.limit(0), net).collect()
    untrained = toxicity.fit(odd, labels.limit(0))
    assert all(r["score"] < 0.5 for r in rows(toxicity.score(odd, untrained)))


# fingerprints


def brute_signatures(text):
    w = [x for x in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").lower()) if x]
    content = [k for k, x in enumerate(w) if x not in set(spotsigs.ANCHORS)]
    out = set()
    for i, x in enumerate(w):
        after = [w[k] for k in content if k > i][: spotsigs.CHAIN]
        if x in set(spotsigs.ANCHORS) and len(after) == spotsigs.CHAIN:
            out.add((x, *after))
    return out or {tuple(w)}


def test_spotsigs(docs, odd):
    for df, plain in zip((docs, odd), both(docs, odd)):
        got = rows(spotsigs.edited(df))
        assert len(got) == len(plain)
        order = sorted(plain, key=lambda r: (r[0] is None, -(r[0] or 0)))
        by_id = defaultdict(list)
        for r in got:
            by_id[r["doc_id"]].append(r)
        for k, (i, t, *_) in enumerate(order):
            if len(by_id[i]) > 1 or len(t or "") > 20000:
                continue
            t, nxt = t or "", order[(k + 1) % len(order)][1] or ""
            n = len(t) // 3
            edit = t[: len(t) - n] + nxt[:n]
            (r,) = by_id[i]
            assert r["n_chars"] == len(t) and r["edited"] == edit
            a, b, c = map(brute_signatures, (t, edit, nxt))
            assert len(r["sigs"]) == len(a)
            j = lambda x, y: len(x & y) / len(x | y)
            q = lambda x, y: len(set(x) & set(y)) / len(set(x) | set(y))
            assert math.isclose(q(r["sigs"], r["edited_sigs"]), j(a, b)) and math.isclose(q(r["sigs"], r["next_sigs"]), j(a, c))
    assert not spotsigs.edited(docs.limit(0)).collect()


def test_spotsigs_pairs(docs):
    small = docs.where("doc_id < 120")
    got = {(r["a"], r["b"]) for r in rows(spotsigs.near_duplicates(small, 0.6))}
    least = {}
    for r in sorted(rows(small), key=lambda r: r["doc_id"]):
        least.setdefault(frozenset(brute_signatures(r["text"])), r["doc_id"])
    want = {(x, y) for (a, x), (b, y) in itertools.combinations(least.items(), 2) if len(a & b) >= 0.6 * len(a | b)}
    assert got == {(min(p), max(p)) for p in want}


# quality rules


def brute_counts(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = Counter(zip(w, w[1:], w[2:]))
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    covered = {k for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for k in (i, i + 1, i + 2)}
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered)


def test_quality_counts(docs, odd):
    for df, plain in zip((docs, odd), both(docs, odd)):
        got = rows(outliers.rate(df))
        cols = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
        assert Counter((r["doc_id"], *(r[c] for c in cols)) for r in got) == Counter((i, *brute_counts(t)) for i, t, *_ in plain)
        for r in got:
            assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
            assert not (r["base_failed"] and r["kept"])
    assert not outliers.rate(odd.limit(0)).collect()
    assert outliers.keep_good(docs).columns == docs.columns


def test_quality_verdicts(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    got = [r for r in rows(outliers.rate(d)) if r["doc_id"] in labels and not r["base_failed"]]
    good, bad = [r["kept"] for r in got if labels[r["doc_id"]] == 1], [r["kept"] for r in got if labels[r["doc_id"]] == 0]
    assert sum(good) >= 0.97 * len(good) and sum(bad) <= 0.6 * len(bad)


def test_quality_cut_rejects_labelled_junk(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    got = [r for r in rows(outliers.rate(d)) if r["doc_id"] in labels and not r["base_failed"]]
    good, bad = [r["kept"] for r in got if labels[r["doc_id"]] == 1], [r["kept"] for r in got if labels[r["doc_id"]] == 0]
    assert sum(good) >= 0.99 * len(good) and sum(bad) <= 0.05 * len(bad)


def test_robust_estimate_resists_outliers(spark):
    import numpy as np

    from dagstore.scratch import Scratch

    r = np.random.default_rng(1)
    x = r.normal(0, 0.3, (1000, len(outliers.AXES)))
    x[:200] += 8
    df = spark.createDataFrame([("en", "s", *map(float, v)) for v in x], "lang string, source string, " + ", ".join(f"{a} double" for a in outliers.AXES))
    (g,) = outliers.estimate(df, ["lang", "source"], Scratch(spark)).collect()
    assert all(abs(g[f"m_{a}"]) < 0.1 for a in outliers.AXES)


def test_robust_estimate_resists_copies_of_junk(spark):
    import numpy as np

    from dagstore.scratch import Scratch

    r, data = np.random.default_rng(4), []
    for k, share in enumerate((0.3, 0.38, 0.45)):
        x = r.normal(0, 0.04, (600, len(outliers.AXES)))
        x[: int(600 * share)] = 0.4  # all alike: "***" after every word, say
        data += [("en", f"s{k}", i < int(600 * share), *map(float, v)) for i, v in enumerate(x)]
    df = spark.createDataFrame(data, "lang string, source string, junk boolean, " + ", ".join(f"{a} double" for a in outliers.AXES))
    g = outliers.estimate(df, ["lang", "source"], Scratch(spark)).drop("n")
    got = outliers.distance(df.join(F.broadcast(g), ["lang", "source"])).groupBy("junk").agg(F.min("d2"), F.max("d2")).collect()
    low, high = {x[0]: x[1] for x in got}, {x[0]: x[2] for x in got}
    assert low[True] > outliers.CUT > high[False]


# similarity join


def brute_components(plain, width=4, percent=85):
    sets = []
    for i, t, *_ in plain:
        w = [x.decode() for x in (t or "").encode().lower().split()]
        sets.append((i, {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} or ({tuple(w)} if w else set())))
    root = list(range(len(sets)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for (x, (_, a)), (y, (_, b)) in itertools.combinations(enumerate(sets), 2):
        if a and b and 100 * len(a & b) >= percent * len(a | b):
            root[find(x)] = find(y)
    least = defaultdict(list)
    for k, (i, _) in enumerate(sets):
        least[find(k)].append(i)
    return Counter((i, len(s), min((j for j in least[find(k)] if j is not None), default=None)) for k, (i, s) in enumerate(sets))


def test_jaccard_join(spark, docs, odd):
    import random

    r = random.Random(5)
    vocab = [f"w{k}" for k in range(60)]
    base, made = [r.choice(vocab) for _ in range(80)], []
    for k in range(120):  # near copies with varied numbers of edits, and unrelated texts that share a passage
        w = list(base)
        for _ in range(r.choice((0, 1, 1, 2, 3, 6))):
            w[r.randrange(len(w))] = r.choice(vocab)
        made.append((k, " ".join(w), "en", "s"))
    made += [(1000 + k, " ".join([*base[:40], *(r.choice(vocab) for _ in range(60))]), "en", "s") for k in range(60)]
    made += [(2000 + k, " ".join(r.choice(vocab[:6]) for _ in range(r.randrange(9))), "en", "s") for k in range(80)]
    crafted = spark.createDataFrame(made, "doc_id long, text string, lang string, source string")
    for df, plain in ((docs, both(docs, odd)[0]), (odd, both(docs, odd)[1]), (crafted, made)):
        got = Counter((x["doc_id"], x["n_shingles"], x["component_id"]) for x in rows(jaccard_join.link(df)))
        assert got == brute_components(plain)
    assert not jaccard_join.link(docs.limit(0)).collect()


def test_jaccard_join_of_frequent_tokens_and_clashing_keys(spark, docs, monkeypatch):
    """Tokens count as frequent from 6 occurrences, classes have keys of 8 bits, slices have 3 members: the same components."""
    import random

    r = random.Random(7)
    vocab = [f"w{k}" for k in range(50)]
    passage, made = [r.choice(vocab) for _ in range(60)], []
    for k in range(60):
        w = list(passage) + [r.choice(vocab) for _ in range(r.choice((0, 2, 5, 30)))]
        w[r.randrange(len(w))] = r.choice(vocab)
        made.append((k, " ".join(w), "en", "s"))
    made += [(500 + k, made[k % 7][1].upper() + " ", "en", "s") for k in range(20)] + [(900 + k, f"only {k}", "en", "s") for k in range(400)]
    crafted = spark.createDataFrame(made, "doc_id long, text string, lang string, source string")
    monkeypatch.setattr(jaccard_join, "FREQUENT_LEAST", 6)
    monkeypatch.setattr(jaccard_join, "FREQUENT", 0)
    monkeypatch.setattr(jaccard_join, "SLICE", 3)
    got = Counter((x["doc_id"], x["n_shingles"], x["component_id"]) for x in rows(jaccard_join.link(crafted, bits=8)))
    assert got == brute_components(made)


def test_bitmaps_prune_no_link():
    import random

    import numpy as np

    r = random.Random(3)
    for _ in range(300):
        n = r.randrange(1, 400)
        a = {r.getrandbits(64) for _ in range(n)}
        b = set(r.sample(sorted(a), n - r.randrange(0, n // 8 + 1))) | {r.getrandbits(64) for _ in range(r.randrange(0, n // 8 + 1))}
        if 100 * len(a & b) < 85 * len(a | b):
            continue
        x, y = (np.array(sorted(s), np.uint64) for s in (a, b))
        row = pa.RecordBatch.from_pylist([{"a": 1, "b": 2, "na": len(a), "nb": len(b), "ba": jaccard_join.parity(x), "bb": jaccard_join.parity(y)}])
        assert next(jaccard_join._may_link(85)(iter([row]))).num_rows == 1


def test_signatures_lose_no_pair():
    import random

    import numpy as np

    r = random.Random(2)
    for _ in range(400):
        n = r.randrange(1, 150) if r.random() < 0.8 else r.randrange(300, 450)
        a = set(r.sample(range(500), n))
        b = set(a)
        for _ in range(r.randrange(0, max(1, n // 6) + 1)):
            b.discard(r.choice(sorted(b)) if b else 0)
            b.add(r.randrange(500))
        if not b or 100 * len(a & b) < 85 * len(a | b):
            continue
        got = [jaccard_join.signatures(x, x % np.uint64(3) > 0, 85) for x in (np.array(sorted(s), np.uint64) for s in (a, b))]
        at = [dict(zip(s.tolist(), p.tolist())) for s, p in got]
        need = jaccard_join.overlap_of(len(a), len(b), 85)
        assert any(at[0][s] <= len(a) - need and at[1][s] <= len(b) - need for s in at[0].keys() & at[1].keys())


# urls


def test_url_rules(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    extra = spark.createDataFrame(
        [(9001, None, None), (9002, "no scheme", None), (9003, "http://A.Example.NET/en/x?y", None), (9004, "http://net", None), (9005, "http://x.net/?a", None), (9006, "h://org/fr/", None), (9007, "x://example.com/de/#z", None), (9007, "x://example.com/de/#z", None)],
        "page_id long, url string, html string",
    )
    pages = pages.unionByName(extra)
    none = spark.createDataFrame([], "page_id long, bad int")

    def brute(url):
        if url is None or "://" not in url:
            return "", ""
        host, path = re.match(r"([^/?#]*)([^?#]*)", url.split("://", 1)[1], re.S).groups()
        return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), path

    want = Counter()
    for r in rows(pages):
        host, path = brute(r["url"])
        fit = [x for x in url_reputation.RULES if (host == x.host or host.endswith("." + x.host)) and path.startswith(x.path)]
        best = max(fit, key=lambda x: len(x.where), default=None)
        want[(r["page_id"], host, path, best.where if best else None, "allow" if best is None or best.allow else "block")] += 1
    assert Counter((r["page_id"], r["host"], r["path"], r["rule"], r["verdict"]) for r in rows(url_reputation.judge(pages, none))) == want
    assert not url_reputation.judge(pages.limit(0), none).collect()


def test_reputation_shrinks(spark):
    pages = [(k, f"http://bad.spam.org/{k}") for k in range(60)] + [(100 + k, f"http://new{k % 3}.spam.org/") for k in range(3)] + [(200 + k, f"http://ok{k % 9}.fine.org/{k}") for k in range(300)]
    out = [(k, int(k < 55)) for k, _ in pages if not 100 <= k < 200]
    rep = {r["host"]: r for r in rows(url_reputation.reputation(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(out, "page_id long, bad int")))}
    assert rep["bad.spam.org"]["lower"] > 0.6
    assert rep["bad.spam.org"]["mean"] < 55 / 60 and rep["new0.spam.org"]["n"] == 0
    assert rep["ok0.fine.org"]["mean"] < rep["new0.spam.org"]["mean"] < rep["bad.spam.org"]["mean"]
    assert rep["new0.spam.org"]["lower"] < rep["bad.spam.org"]["lower"]


# wrapper induction

PAGE = """<!DOCTYPE html><html><head><title>t{k}</title><style>p{{}}</style><script>var a="<p>x</p>";</script></head><body>
<header class="site-header"><h2>Daily</h2></header><nav><ul><li><a href="/">Home</a><li>News</ul></nav>
<div class="cookie-notice">We use cookies</div><article><header><h1>Title {k}</h1><p>by me</p></header><p>First &amp; second&nbsp;<b>part</b>
 {k}<p>Follow us daily<p>Line<br>two {k}<aside>see also</aside><div class="comments"><p>I disagree</p></div><form><p>Mail</p><input></form></article>
<div class="ad">Buy</div><footer>&copy; me</footer></body></html>"""


def test_wrapper(spark):
    pages = [(k, f"http://h.example.com/{k}", PAGE.format(k=k)) for k in range(9)] + [(20, None, None), (21, "http://x/", ""), (22, "x", "plain < text &lt;"), (22, "x", "plain < text &lt;")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    got = defaultdict(list)
    for r in rows(wrapper.extract_pages(df)):
        got[r["page_id"]].append(r)
        assert r["n_chars"] == len(r["text"])
    for k in range(9):
        assert got[k][0]["text"] == f"Title {k}\n\nFirst & second part {k}\n\nLine two {k}"  # the constant paragraph is template
    assert got[20][0]["text"] == got[21][0]["text"] == "" and [r["text"] for r in got[22]] == ["plain < text <"] * 2
    assert not wrapper.extract_pages(df.limit(0)).collect()


def test_wrapper_on_given_pages(spark, sf):
    import html

    for r in rows(queries.op9_main_text(spark, sf)):
        page = next(p for p in rows(spark.read.parquet(f"{sf}/pages.parquet").where(F.col("page_id") == r["page_id"])))["html"]
        inner = re.search(r"<article>(.*)</article>", page, re.S)[1]
        want = [" ".join(html.unescape(re.sub(r"</?b>", "", re.sub("<br>", " ", b))).split()) for b in re.split(r"</?(?:p|h1)>", inner)]
        assert r["text"] == "\n\n".join(b for b in want if b)


def test_wrapper_counts_all_pages(spark):
    often = lambda k, share: k % 100 < share
    page = lambda k: f"<body><article><p>own {k}</p>{'<p>shared</p>' * often(k, 60)}{'<p>boiler</p>' * often(k, 85)}</article></body>"
    pages = [(100 * h + k, f"http://h{h}.org/{k}", page(k)) for h in range(40) for k in range(100)]
    for r in rows(wrapper.extract_pages(spark.createDataFrame(pages, "page_id long, url string, html string"))):
        k = r["page_id"] % 100
        assert r["text"] == f"own {k}" + "\n\nshared" * often(k, 60)


def test_wrapper_removes_texts_only_at_their_path(spark):
    page = "<body><ul><li>News</li><li>Home</li></ul><article><h2>{0}</h2><p>own {1}</p><p>Follow</p></article></body>"
    pages = [(k, f"http://h.org/{k}", page.format("News" if k == 3 else "Follow" if k == 4 else f"head {k}", k)) for k in range(9)]
    got = {r["page_id"]: r["text"] for r in rows(wrapper.extract_pages(spark.createDataFrame(pages, "page_id long, url string, html string")))}
    assert got == {k: f"{'News' if k == 3 else 'Follow' if k == 4 else f'head {k}'}\n\nown {k}" for k in range(9)}


@pytest.mark.parametrize("page", ['<a "' * 250_000, "<a '\" " * 150_000, "<!x" * 300_000, "<div>" * 100_000 + "</p>" * 50_000 + "<p>x", "<div>" * 60_000 + "<li>" * 60_000, "<a <" * 200_000 + ">", "<script" * 100_000 + "<b>x</b>"])
def test_broken_pages_take_linear_time(page):
    began = time.time()
    wrapper.content(page)
    assert time.time() - began < 20


def test_wide_pages_are_aligned_in_time():
    kinds = "".join(f'<div class="k{k}"><p>text {k % 7}</p></div><h2 class="k{k}">h</h2>' for k in range(3000))
    began = time.time()
    got = wrapper.induce([f"<body>{kinds}<p>own {x}</p></body>" for x in range(8)])
    assert len(got) > 3000 and time.time() - began < 60


def test_quotes_end_tags_as_browsers_do():
    page = "<body><p title='a > b'>one</p><p title=\"x>two</p><p>3 < 4 <5 & more</p><p class=\"y\">four</p></body>"
    assert [t for _, t in wrapper.content(page)] == ["one", '<p title="x>two', "3 < 4 <5 & more", "four"]
    assert [t for _, t in wrapper.content("<p>3 < 4 <5 &amp; more</p><p>open <b")] == ["3 < 4 <5 & more", "open <b"]


def test_simple_tree_matching():
    a, b = (wrapper.shape(wrapper.parse(x)) for x in ("<div><p>a</p><ul><li>x</ul><p>b</p></div>", "<div><p>c</p><p>d</p></div>"))
    assert wrapper.match(a, b)[0] == 3 and wrapper.match(a, a)[0] == 5  # html, div, p, ul, li; the second p lies with the first


# language model


def test_interpolation(spark, docs, odd):
    for df, plain in zip((docs, odd), both(docs, odd)):
        crc = lambda i: zlib.crc32(("" if i is None else str(i)).encode())
        toks = [(i, [*(t or "").encode().lower().split(), b"\x00end"], crc(i) % 7 == 2) for i, t, *_ in plain]
        uni = Counter(w for _, ws, h in toks if not h for w in ws)
        n, v = sum(uni.values()), len(uni)
        want = Counter((i, h, len(ws), sum(uni[w] > 0 for w in ws), n, round(sum(math.log10((uni[w] + 1) / (n + v + 1)) for w in ws), 4)) for i, ws, h in toks)
        got = rows(interpolation.score(df))
        assert Counter((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 4)) for r in got) == want
        assert all(r["score"] < 0 for r in got)
    assert not interpolation.score(docs.limit(0)).collect()


def test_interpolation_beats_base_and_sums_to_one(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = [r for r in rows(interpolation.score(d)) if r["held_out"]]
    assert sum(r["score"] for r in got) > sum(r["base_score"] for r in got)
    # one held-out word after a known context, over every possible word: probabilities add up to 1
    train = [(k, "a b a c") for k in range(40) if zlib.crc32(str(k).encode()) % 7 != 2]
    ask = [k for k in range(1000, 1200) if zlib.crc32(str(k).encode()) % 7 == 2][:4]
    probe = [(k, w) for k, w in zip(ask, ("a", "b", "c", "zz"))]
    got = {r["doc_id"]: r["score"] for r in rows(interpolation.score(spark.createDataFrame(train + probe, "doc_id long, text string")))}
    assert got[ask[0]] > got[ask[1]] and got[ask[3]] < got[ask[0]]


def test_interpolated_probabilities_equal_counting_and_sum_to_one():
    """Scores of a block against plain dictionaries, and for every context the probabilities of all known words and an unknown one."""
    import random

    import numpy as np
    import pandas as pd

    r = random.Random(9)
    texts = [" ".join(r.choice("a b c d e f g".split()) for _ in range(r.randrange(0, 12))) for _ in range(60)]
    held = [k % 7 == 2 for k in range(60)]
    texts[2], texts[9] = "a never b", "seen nowhere else"
    packer = interpolation._Packer()
    for k, t in enumerate(texts):
        packer.add(k, t.encode(), held[k], False)
    row = packer.row().to_pylist()[0]
    answers = pd.DataFrame({c: [] for c in ("part", "order", "places", "counts")})
    seqs = [[*t.split(), "</s>"] for t in texts]
    train = [s for s, h in zip(seqs, held) if not h]
    uni, bi = Counter(w for s in train for w in s), Counter(p for s in train for p in zip(["<s>", *s], s))
    n, v = sum(uni.values()), len(uni)
    g = {"train_docs": len(train), "dev_docs": 0, "train_tokens": n, "dev_tokens": 0, "n_words": v, "n_ranges": 8}
    weights = interpolation.learn_weights(pd.DataFrame({"cell": [5 * interpolation.CELLS**2 + 40 * interpolation.CELLS + 30], "n": [50.0], "s2": [20.0], "s1": [4.0]}), v)
    assert np.allclose(weights.sum(1), 1) and (weights >= 0).all() and weights[0, 0] == 0

    def prob(c, w):
        times = len(train) if c == "<s>" else uni[c]
        a, b, u = weights[interpolation.bucket(np.array([times]))[0]]
        return a * (bi[c, w] / times if times else 0) + b * uni[w] / n + u / (v + 1)

    assert all(math.isclose(sum(prob(c, w) for w in [*uni, "unknown"]), 1) for c in [*uni, "<s>", "unknown"] if c != "</s>")
    got = interpolation._scores(g, weights)(None, pd.DataFrame([row]), answers)
    want = [sum(math.log10(prob(c, w)) for c, w in zip(["<s>", *s], s)) for s in seqs]
    base = [sum(math.log10((uni[w] + 1) / (n + v + 1)) for w in s) for s in seqs]
    assert np.allclose(got["score"], want) and np.allclose(got["n_known"], [sum(uni[w] > 0 for w in s) for s in seqs])
    assert np.allclose(got["base_score"], base)
