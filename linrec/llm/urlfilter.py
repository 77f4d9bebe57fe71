"""URL filters: host-suffix and path-prefix expressions, short hash prefixes, digest confirmation.

Every URL is expanded into the expressions that a rule could have: its host and
parent domains by its path's prefixes of the lengths that occur among the rules.
Rules and expressions meet on the first 32 bits of a SHA-256 digest; the full
digest confirms.  The longest rule wins.  All of it is DataFrame expressions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: host, path, verdict of the rules that the query applies.
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
#: The verdict of a URL that no rule fits.
DEFAULT = "allow"
#: Most rules that are broadcast; more are joined by a shuffle.
BROADCAST_RULES = 100_000
_HOST_AND_PATH = r"://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    """What follows the first ``://`` up to ``/ ? #`` or the end, A-Z lower-cased; empty without ``://`` or for null."""
    return F.translate(F.coalesce(F.regexp_extract(url, _HOST_AND_PATH, 1), F.lit("")), _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    """What follows the host up to ``? #`` or the end."""
    return F.coalesce(F.regexp_extract(url, _HOST_AND_PATH, 2), F.lit(""))


def _digest(host: Column, path: Column) -> Column:
    return F.sha2(F.concat(host, F.lit("\n"), path), 256)


def judge(pages: DataFrame, rules: DataFrame, key: str = "page_id", default: str = DEFAULT) -> DataFrame:
    """``key, host, path, rule, verdict`` for every row of ``pages`` (columns ``key`` and ``url``).

    ``rules`` has ``host, path, verdict``.  A rule fits its host and the host's
    subdomains where the path starts with the rule's; the longest expression wins,
    then the longer host; of two rules with one expression, ``block`` wins.  Null
    or malformed URLs have empty parts and no rule; repeated rows stay; rules with
    a null or empty host fit nothing.  Rules are deduplicated first, so a URL meets
    at most one rule for each of its expressions: the number of expressions of a
    URL is bounded by its labels and by the different rule path lengths.
    """
    clean = (
        rules.where("host is not null and host <> ''")
        .select(F.translate("host", _UPPER, _LOWER).alias("host"), F.coalesce("path", F.lit("")).alias("path"), "verdict")
        .groupBy("host", "path")
        .agg(F.max("verdict").alias("verdict"))  # block > allow
    )
    shape = clean.agg(
        F.collect_set(F.length("path")).alias("paths"), F.collect_set(F.size(F.split("host", r"\.", -1))).alias("labels"), F.count("*").alias("n")
    ).first()
    target = clean.select(_digest(F.col("host"), F.col("path")).alias("rule_digest"), F.concat("host", "path").alias("rule"), "verdict").withColumn(
        "short", F.substring("rule_digest", 1, 8)
    )
    base = pages.select(F.monotonically_increasing_id().alias("__row"), F.col(key).alias("__key"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    if not shape["n"]:
        return base.select(F.col("__key").alias(key), "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    lengths = F.array(*(F.lit(n) for n in sorted(shape["paths"])))
    labels = F.array(*(F.lit(n) for n in sorted(shape["labels"])))
    split = F.split("host", r"\.", -1)
    heads = F.transform(F.filter(lengths, lambda n: n <= F.length("path")), lambda n: F.substring(F.col("path"), F.lit(1), n))
    tails = F.transform(F.filter(labels, lambda n: n <= F.size(split)), lambda n: F.array_join(F.slice(split, -n, n), "."))
    both = F.flatten(F.transform(tails, lambda t: F.transform(heads, lambda h: F.struct(t.alias("tail"), h.alias("head")))))
    # a row's expressions stay in its partition and are folded there, so no host or path is a shuffle key of the pages
    keys = ["__row", "__key", "host", "path"]
    expressions = base.select(*keys, F.explode_outer(both).alias("e")).select(*keys, "e.tail", _digest(F.col("e.tail"), F.col("e.head")).alias("digest"))
    if shape["n"] <= BROADCAST_RULES:
        target = F.broadcast(target)
    met = expressions.withColumn("short", F.substring("digest", 1, 8)).join(target, "short", "left")
    fit = F.when(F.col("digest") == F.col("rule_digest"), F.struct(F.length("rule").alias("n"), F.length("tail").alias("h"), F.col("rule"), F.col("verdict")))
    best = met.groupBy(*keys).agg(F.max(fit).alias("best"))
    return best.select(F.col("__key").alias(key), "host", "path", F.col("best.rule").alias("rule"), F.coalesce(F.col("best.verdict"), F.lit(default)).alias("verdict"))


def default_rules(spark) -> DataFrame:
    return spark.createDataFrame(RULES, "host string, path string, verdict string")
