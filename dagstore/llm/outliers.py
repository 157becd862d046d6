"""Quality rules: robust multivariate outliers by minimum covariance determinant.

Every text gives counts, and these a vector of transformed statistics. For each language and
source, location and scatter are estimated on the half of the documents that lie closest together:
from several fixed starting values, C-steps alternate a Mahalanobis distance with a new mean and
covariance of the closest half, until the determinant stops falling; the smallest one of all starts
counts. So up to almost half of a group may be junk, copies or not. A document is rejected if its
distance from its group's estimate is above the cut. Groups of fewer than `LEAST_ROWS` documents take their language's
estimate, and languages that small the one for all. All of it is DataFrame code; the group tables
that are joined back are aggregates, and are broadcast only after their size was checked.

Defined results: null and empty texts have no words and fail the base rules; a null language or
source is a group of its own; repeated rows give repeated results; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .common import positions, small, words

LEAST_ROWS = 50
#: A start ends when a C-step lowers the logarithm of the determinant by less than this.
FALL = 1e-3
#: Starts: coordinate-wise medians with spreads from absolute deviations, and each of these quantiles with the floors as spread.
QUARTILES = (0.25, 0.5, 0.75)
#: Statistics of the vector; each has a floor on its spread, in its own units, since most clean texts agree exactly in some.
SPREAD = {"x_len": 0.25, "x_sym": 0.06, "x_dup": 0.08, "x_rep": 0.10, "x_upper": 0.06, "x_mark": 0.08}
#: Squared distance that a clean text hardly reaches: chi-square with 6 degrees exceeds it in 1.6 of 100,000 cases (0.9999 quantile: 27.9; 0.99998: 31.5). The floors allow for heavier tails.
CUT = 32.0
#: Squared distances are counted on a grid of this many cells for each doubling; of the cell in which the half ends, each document counts with a fraction.
GRID = 64
#: What makes the covariance of the closest half of normal vectors consistent: 0.5 / P(chi-square with 8 degrees <= median of that with 6).
CONSISTENT = 1.785


def with_counts(docs: DataFrame) -> DataFrame:
    """Adds the base counts n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and _upper, _marks to rows with text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    d = docs.withColumn("_w", words(F.col("text")))
    d = d.withColumn("n_words", F.size("_w").cast("long"))
    d = d.withColumn("word_chars", F.length(F.regexp_replace(text, "[\\x20\\x09-\\x0D]+", "")).cast("long"))
    kept = lambda allowed: F.length(F.regexp_replace(text, allowed, "")).cast("long")
    d = d.withColumn("n_symbols", kept("[^#*$%&|<>]+")).withColumn("_upper", kept("[^\\p{Lu}]+")).withColumn("_marks", kept("[^!?|*#%&$]+"))
    d = d.withColumn("_l", F.filter(F.split(text, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")))
    d = d.withColumn("n_dup_lines", (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long")).drop("_l")
    w = F.col("_w")
    d = d.withColumn("_g", F.transform(positions(F.size("_w"), 3), lambda i: F.xxhash64(w[i], w[i + 1], w[i + 2])))
    # Only texts with a repeated window are sorted.
    again = F.size(F.array_distinct("_g")) < F.size("_g")
    d = d.withColumn("_s", F.when(again, F.array_sort(F.transform("_g", lambda g, i: F.struct(g.alias("g"), i.alias("i"))))))
    s, n = F.col("_s"), F.size("_s")
    twin = lambda i: ((i > 0) & (s[F.greatest(i - 1, F.lit(0))]["g"] == s[i]["g"])) | ((i < n - 1) & (s[F.least(i + 1, n - 1)]["g"] == s[i]["g"]))
    d = d.withColumn("_d", F.when(again, F.array_sort(F.transform(F.filter(F.sequence(F.lit(0), n - 1), twin), lambda i: s[i]["i"])))).drop("_s", "_g")
    # A window covers three words, or as many as lie before the next repeated window.
    p = F.col("_d")
    cover = F.aggregate(
        F.transform(p, lambda x, k: F.when(k + 1 < F.size(p), F.least(F.lit(3), p[F.least(k + 1, F.size(p) - 1)] - x)).otherwise(F.lit(3))), F.lit(0), lambda a, x: a + x
    )
    return d.withColumn("n_repeat_words", F.coalesce(F.when(F.size(p) > 0, cover), F.lit(0)).cast("long")).drop("_d", "_w")


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def vector() -> dict[str, Column]:
    """Transformed statistics: log word length, and square roots of shares."""
    share = lambda c, of: F.sqrt(F.col(c) / F.greatest(F.col(of), F.lit(1)))
    return {
        "x_len": F.log((F.col("word_chars") + 1) / (F.col("n_words") + 1)),
        "x_sym": share("n_symbols", "word_chars"), "x_dup": share("n_dup_lines", "n_words"), "x_rep": share("n_repeat_words", "n_words"),
        "x_upper": share("_upper", "word_chars"), "x_mark": share("_marks", "word_chars"),
    }


AXES = tuple(SPREAD)


def moments(df: DataFrame, keys: list[str]) -> DataFrame:
    """Mean and consistent covariance of each group's rows weighted by `_u`, as m_<axis> and c_<axis>_<axis>, floors added on the diagonal."""
    u = F.col("_u")
    aggs = [F.sum(u).alias("_n"), *(F.sum(u * F.col(a)).alias(f"m_{a}") for a in AXES)]
    pairs = [(a, b) for i, a in enumerate(AXES) for b in AXES[i:]]
    g = df.groupBy(*keys).agg(*aggs, *(F.sum(u * F.col(a) * F.col(b)).alias(f"c_{a}_{b}") for a, b in pairs))
    g = g.withColumns({f"m_{a}": F.col(f"m_{a}") / F.col("_n") for a in AXES})
    c = {(a, b): F.lit(CONSISTENT) * (F.col(f"c_{a}_{b}") / F.col("_n") - F.col(f"m_{a}") * F.col(f"m_{b}")) for a, b in pairs}
    return g.withColumns({f"c_{a}_{b}": F.greatest(x, F.lit(0.0)) + F.lit(SPREAD[a] ** 2) if a == b else x for (a, b), x in c.items()}).drop("_n")


def with_whitening(g: DataFrame) -> DataFrame:
    """Replaces covariances by the rows of the inverse of their Cholesky factor, w_<i>_<j>; the floors keep it positive definite."""
    n = len(AXES)
    less = lambda i, j: sum((-(F.col(f"l_{i}_{k}") * F.col(f"l_{j}_{k}")) for k in range(j)), F.col(f"c_{AXES[j]}_{AXES[i]}"))
    for j in range(n):  # column by column
        g = g.withColumn(f"l_{j}_{j}", F.sqrt(F.greatest(less(j, j), F.lit(1e-9))))
        g = g.withColumns({f"l_{i}_{j}": less(i, j) / F.col(f"l_{j}_{j}") for i in range(j + 1, n)})
    part = lambda i, k, j: F.col(f"l_{i}_{k}") * F.col(f"w_{k}_{j}")
    g = g.withColumns({f"w_{i}_{i}": 1 / F.col(f"l_{i}_{i}") for i in range(n)})
    for d in range(1, n):  # diagonal by diagonal
        g = g.withColumns({f"w_{j + d}_{j}": -sum((part(j + d, k, j) for k in range(j + 1, j + d)), part(j + d, j, j)) / F.col(f"l_{j + d}_{j + d}") for j in range(n - d)})
    return g.drop(*(c for c in g.columns if c.startswith(("c_", "l_"))))


def distance(df: DataFrame, out: str = "d2") -> DataFrame:
    """Squared Mahalanobis distance against m_ and w_ columns, which it drops."""
    off = [F.col(a) - F.col(f"m_{a}") for a in AXES]
    white = [sum((off[j] * F.col(f"w_{i}_{j}") for j in range(1, i + 1)), off[0] * F.col(f"w_{i}_0")) for i in range(len(AXES))]
    total = sum((F.pow(z, 2) for z in white[1:]), F.pow(white[0], 2))
    return df.withColumn(out, total).drop(*(c for c in df.columns if c.startswith(("m_", "w_"))))


def _on(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """a with the columns of its group in b; without keys, b is one row, which becomes constants."""
    if not keys:
        row = (b.head(1) or [None])[0]
        return a.withColumns({f.name: F.lit(row[f.name] if row else None).cast(f.dataType) for f in b.schema})
    b = b.select(*(F.col(k).alias(f"_k_{k}") for k in keys), *(c for c in b.columns if c not in keys))
    return a.join(small(b), [a[k].eqNullSafe(b[f"_k_{k}"]) for k in keys], "left").drop(*(f"_k_{k}" for k in keys))


def _starts(vectors: DataFrame, keys: list[str], scratch: Scratch) -> DataFrame:
    """start, m_ and w_ by group: where C-steps begin."""
    quartiles = [F.percentile_approx(a, list(QUARTILES), 1000).alias(f"q_{a}") for a in AXES]
    q = scratch.save(vectors.groupBy(*keys).agg(*quartiles), "quartiles")
    off = [F.percentile_approx(F.abs(F.col(a) - F.col(f"q_{a}")[1]), 0.5, 1000).alias(f"s_{a}") for a in AXES]
    g = _on(q, _on(vectors, q, keys).groupBy(*keys).agg(*off), keys)
    g = g.withColumn("start", F.explode(F.array(*map(F.lit, range(1 + len(QUARTILES))))))
    first = F.col("start") == 0
    for i, a in enumerate(AXES):
        g = g.withColumn(f"m_{a}", F.when(first, F.col(f"q_{a}")[1]).otherwise(F.element_at(f"q_{a}", F.greatest(F.col("start"), F.lit(1)))))
        for b in AXES[i:]:
            g = g.withColumn(f"c_{a}_{b}", F.when(first, F.pow(1.4826 * F.col(f"s_{a}"), 2)).otherwise(0.0) + F.lit(SPREAD[a] ** 2) if a == b else F.lit(0.0))
    return scratch.save(with_whitening(g.drop(*(f"{x}_{a}" for a in AXES for x in "qs"))), "starts")


def estimate(vectors: DataFrame, keys: list[str], scratch: Scratch) -> DataFrame:
    """m_, w_ and n (all rows) by group: minimum-covariance-determinant estimates of the rows of `vectors`."""
    vectors = vectors.select(*keys, *AXES)
    sizes = vectors.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    g = _starts(vectors, keys, scratch).withColumn("_was", F.lit(float("inf")))
    by, states = [*keys, "start"], []
    while True:
        active = small(g.select(*(F.col(k).alias(f"_k_{k}") for k in keys), *(c for c in g.columns if c not in (*keys, "_was", "_det"))))
        d = vectors.join(active, [vectors[k].eqNullSafe(active[f"_k_{k}"]) for k in keys]).drop(*(f"_k_{k}" for k in keys))
        d = distance(d).withColumn("cell", F.floor(F.log2(F.col("d2") + 1e-6) * GRID).cast("int"))
        cells = d.groupBy(*by, "cell").agg(F.count(F.lit(1)).alias("k"))
        up_to = Window.partitionBy(*by).orderBy("cell")  # grid cells, not documents
        half = F.floor((F.sum("k").over(Window.partitionBy(*by)) + len(AXES) + 1) / 2)
        cells = cells.withColumn("sum", F.sum("k").over(up_to)).withColumn("half", half)
        # The cell in which the half ends, and the share of it that still belongs to the half; groups too small for that count whole.
        last = cells.where(F.col("sum") >= F.col("half"))
        bound = last.groupBy(*by).agg(F.min(F.struct("cell", ((F.col("half") - F.col("sum") + F.col("k")) / F.col("k")).alias("part"))).alias("_b")).select(*by, "_b.*")
        bound = scratch.save(bound.withColumnRenamed("cell", "bound"), "bound")
        near = _on(d, bound, by).withColumn("_u", F.when(F.col("bound").isNull() | (F.col("cell") < F.col("bound")), 1.0).when(F.col("cell") == F.col("bound"), F.col("part")))
        step = with_whitening(moments(near.where("_u > 0"), by))
        step = step.withColumn("_det", sum((-2 * F.log(f"w_{i}_{i}") for i in range(len(AXES))), F.lit(0.0)))
        step = scratch.save(_on(step, g.select(*by, "_was"), by), "step")
        states.append(step.drop("_was"))
        g = scratch.save(step.where(F.col("_det") < F.col("_was") - FALL).drop("_was").withColumn("_was", F.col("_det")), "falling")
        if not g.head(1):
            break
    every = states[0]
    for s in states[1:]:
        every = every.unionByName(s)
    params = [c for c in every.columns if c.startswith(("m_", "w_"))]
    best = every.groupBy(*keys).agg(F.min_by(F.struct(*params), F.struct("_det", "start")).alias("_best")).select(*keys, "_best.*")
    return scratch.save(_on(best, sizes, keys), "estimates")


def fit(counted: DataFrame, scratch: Scratch) -> DataFrame:
    """lang, source, m_, w_: the estimate each group is judged by, from documents that pass the base rules."""
    v = scratch.save(counted.where(~base_failed()).select("lang", "source", *(c.alias(k) for k, c in vector().items())), "vectors")
    # Every vector counts for its group, its language and the whole, so one series of steps serves all three.
    none = F.lit(None).cast("string")
    triple = lambda k, a, b: F.struct(F.lit(k).alias("level"), a.alias("lang"), b.alias("source"))
    levels = F.array(triple(0, F.col("lang"), F.col("source")), triple(1, F.col("lang"), none), triple(2, none, none))
    keys = ["level", "lang", "source"]
    every = estimate(v.select(F.explode(levels).alias("_g"), *AXES).select("_g.*", *AXES), keys, scratch)
    group, lang, whole = (every.where(F.col("level") == k).drop("level", *out) for k, out in enumerate(((), ("source",), ("lang", "source"))))
    sizes = v.groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n_group"))
    params = [*(f"m_{a}" for a in AXES), *(f"w_{i}_{j}" for i in range(len(AXES)) for j in range(i + 1))]
    tag = lambda df, t: df.select(*(c for c in ("lang", "source") if c in df.columns), F.col("n").alias(f"{t}n"), *(F.col(p).alias(t + p) for p in params))
    g = _on(_on(_on(sizes, tag(group, "a"), ["lang", "source"]), tag(lang, "b"), ["lang"]), tag(whole, "c"), [])
    first = F.col("an") >= LEAST_ROWS
    second = F.col("bn") >= LEAST_ROWS
    pick = lambda p: F.when(first, F.col("a" + p)).when(second, F.col("b" + p)).otherwise(F.col("c" + p)).alias(p)
    return scratch.save(g.select("lang", "source", *map(pick, params)), "params")


def judge(counted: DataFrame, params: DataFrame, cut: float = CUT) -> DataFrame:
    """Adds base_failed, d2 and kept; a document whose group passed no base rule at all is judged by these alone."""
    d = _on(counted, params, ["lang", "source"])
    for k, c in vector().items():
        d = d.withColumn(k, c)
    d = distance(d).withColumn("base_failed", base_failed())
    return d.withColumn("kept", ~F.col("base_failed") & (F.coalesce(F.col("d2"), F.lit(0.0)) <= cut)).drop(*AXES)


def rate(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, the base counts, base_failed, d2 and kept for every document."""
    scratch = Scratch(docs.sparkSession)
    counted = with_counts(docs.select("doc_id", "text", "lang", "source")).drop("text")
    counted = scratch.save(counted, "counts")
    return judge(counted, fit(counted, scratch))


def keep_good(docs: DataFrame) -> DataFrame:
    """docs without the rejected rows, with all their columns; written once with its counts, never shuffled."""
    scratch = Scratch(docs.sparkSession)
    renamed = docs.select(*(F.col(c).alias(f"_own_{k}") for k, c in enumerate(docs.columns)), "text", "lang", "source")
    counted = scratch.save(with_counts(renamed).drop("text"), "counted")
    kept = judge(counted, fit(counted, scratch)).where("kept")
    return kept.select(*(F.col(f"_own_{k}").alias(c) for k, c in enumerate(docs.columns)))
