"""URL filters: rules first, then empirical-Bayes host reputation.

Labelled page outcomes (bad or not) are counted by host. A suffix's rate is shrunk to the rate of
all pages, a registered domain's to its suffix's, a host's to its domain's: each is a beta-binomial
posterior whose prior has the parent's mean and a concentration found by moments over that level.
A host is blocked if the lower bound of its posterior bad rate is above `block_above`. All of it
is DataFrame code.

Defined results: a null url or one without `://` has an empty host and path, and is judged as the
host `` like any other; an outcome without a page counts for nothing; a page with several outcomes
is bad if one of them is; repeated rows give repeated results; an empty table gives an empty
result; without any outcome nothing but rules blocks.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch
from .common import small

# Suffixes of two labels under which domains are registered.
TWO_LABEL_SUFFIXES = ("co.uk", "org.uk", "ac.uk", "com.au", "net.au", "org.au", "co.jp", "co.nz", "com.br", "co.in", "com.mx", "co.za")
#: Hosts up to which the reputation table is broadcast; beyond, pages are salted and joined by shuffle.
BROADCAST_HOSTS = 200_000
SALT = 32


@dataclass(frozen=True)
class Rule:
    allow: bool
    where: str  # host, slash, beginning of the path

    @property
    def host(self) -> str:
        return self.where.split("/", 1)[0]

    @property
    def path(self) -> str:
        return "/" + self.where.split("/", 1)[1]


RULES = (Rule(False, "net/"), Rule(True, "example.net/en/"), Rule(False, "example.com/de/"), Rule(True, "org/fr/"))


def with_host(pages: DataFrame) -> DataFrame:
    rest = F.when(F.instr("url", "://") > 0, F.substring("url", F.instr("url", "://") + 3, F.length("url")))
    d = pages.withColumn("_rest", F.coalesce(rest, F.lit("")))
    host = F.translate(F.regexp_extract("_rest", "^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return d.withColumn("host", host).withColumn("path", F.regexp_extract("_rest", "^[^/?#]*([^?#]*)", 1)).drop("_rest")


def matching_rule(rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule of the columns host and path, and its verdict; null if none fits."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r in sorted(rules, key=lambda r: (len(r.where), r.where)):
        fits = ((F.col("host") == r.host) | F.endswith(F.col("host"), F.lit("." + r.host))) & F.startswith(F.col("path"), F.lit(r.path))
        name = F.when(fits, F.lit(r.where)).otherwise(name)
        verdict = F.when(fits, F.lit("allow" if r.allow else "block")).otherwise(verdict)
    return name, verdict


def with_domain(d: DataFrame) -> DataFrame:
    """Adds domain (registered) and suffix to rows with a host."""
    two = F.substring_index("host", ".", -2)
    deep = two.isin(*TWO_LABEL_SUFFIXES)
    return d.withColumn("domain", F.when(deep, F.substring_index("host", ".", -3)).otherwise(two)).withColumn("suffix", F.when(deep, two).otherwise(F.substring_index("host", ".", -1)))


def _shrink(children: DataFrame, key: str, parent: str | None, parents: DataFrame | None, overall: float) -> DataFrame:
    """(key, [parent,] n, bad) to (key, alpha, beta, mean): posteriors under a prior with the parent's mean."""
    if parents is None:
        d = children.withColumn("m", F.lit(overall))
    else:
        d = children.join(small(parents.select(F.col(parent).alias("_p"), F.col("mean").alias("m")), BROADCAST_HOSTS), F.col(parent) == F.col("_p")).drop("_p")
    m = F.least(F.greatest(F.col("m"), F.lit(1e-3)), F.lit(1 - 1e-3))
    d = d.withColumn("m", m)
    rate = F.col("bad") / F.col("n")
    spread = F.sum(F.when(F.col("n") > 0, F.col("n") * (rate - F.col("m")) * (rate - F.col("m")) / (F.col("m") * (1 - F.col("m")))))
    s, k, extra = d.agg(spread, F.sum((F.col("n") > 0).cast("int")), F.sum(F.greatest(F.col("n") - 1, F.lit(0)))).first()
    # Over-dispersion against the binomial, with the weight of 50 pages on a prior worth 10, within bounds of 1 and 500 pages.
    rho = min(max(((s or 0.0) - (k or 0) + 50 / 11) / ((extra or 0) + 50), 1 / 501), 0.5)
    kappa = 1 / rho - 1
    d = d.withColumn("alpha", F.col("bad") + F.col("m") * kappa).withColumn("beta", F.col("n") - F.col("bad") + (1 - F.col("m")) * kappa)
    return d.withColumn("mean", F.col("alpha") / (F.col("alpha") + F.col("beta"))).drop("m")


def reputation(pages: DataFrame, outcomes: DataFrame, z: float = 2.0) -> DataFrame:
    """host, n, bad, mean and lower: posterior mean of the bad rate, and its bound z deviations below.

    outcomes: page_id, bad (0/1). Hosts without an outcome have their domain's prior.
    """
    p = with_host(pages.select("page_id", "url")).select("page_id", "host")
    o = outcomes.where(F.col("bad").isNotNull()).groupBy(F.col("page_id").alias("_id")).agg(F.max("bad").alias("bad"))
    p = p.join(o, F.col("page_id") == F.col("_id"), "left")
    # Pages are counted once; all levels are made from the saved counts.
    scratch = Scratch(pages.sparkSession)
    hosts = p.groupBy("host").agg(F.count("bad").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))
    hosts = scratch.save(with_domain(hosts), "hosts")
    domains = scratch.save(hosts.groupBy("domain").agg(F.first("suffix").alias("suffix"), F.sum("n").alias("n"), F.sum("bad").alias("bad")), "domains")
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    n, bad = suffixes.agg(F.sum("n"), F.sum("bad")).first()
    suffixes = _shrink(suffixes, "suffix", None, None, (bad + 0.5) / (n + 1) if n else 0.0)
    domains = _shrink(domains, "domain", "suffix", suffixes, 0.0)
    hosts = _shrink(hosts, "host", "domain", domains, 0.0)
    mass = F.col("alpha") + F.col("beta")
    return hosts.select("host", "n", "bad", "mean", (F.col("mean") - z * F.sqrt(F.col("mean") * (1 - F.col("mean")) / (mass + 1))).alias("lower"))


def judge(pages: DataFrame, outcomes: DataFrame, rules=RULES, block_above: float = 0.4, z: float = 2.0) -> DataFrame:
    """page_id, host, path, rule, verdict, and the host's mean and lower bound."""
    rep = Scratch(pages.sparkSession).save(reputation(pages, outcomes, z).select(F.col("host").alias("_h"), "mean", "lower"), "reputation")
    d = with_host(pages.select("page_id", "url")).drop("url")
    name, verdict = matching_rule(rules)
    d = d.withColumn("rule", name).withColumn("_rule_verdict", verdict)
    if rep.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        d = d.join(F.broadcast(rep), F.col("host") == F.col("_h"), "left")
    else:  # a host may own a third of all pages
        d = d.withColumn("_salt", F.pmod(F.xxhash64("page_id", "path"), F.lit(SALT)))
        rep = rep.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
        d = d.join(rep, (F.col("host") == F.col("_h")) & (F.col("_salt") == F.col("_s")), "left")
    method = F.when(F.col("lower") > block_above, "block").otherwise("allow")
    return d.select("page_id", "host", "path", "rule", F.coalesce("_rule_verdict", method).alias("verdict"), F.col("mean").alias("bad_rate"), F.col("lower").alias("bad_rate_bound"))
