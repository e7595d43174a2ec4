"""URL filters: host-suffix and path-prefix expressions, matched by short hash prefix, full digest and precedence.

A URL's host is what follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, with A-Z
lower-cased; its path goes on to ``?``, ``#`` or the end.  A rule (host, path) fits its host and all
subdomains where the URL's path starts with the rule's.  The longest rule (host and path together)
wins; between equally long ones the longer host, then block.

Each distinct (host, path start) is expanded once into the expressions that any rule could equal:
the shapes (labels of the host, length of the path) that occur in the rule list bound the expansion.
Expressions meet rules by the first ``prefix_hex`` digits of SHA-256, then by the whole digest.
Only built-in functions run.

Defined results: null URLs and URLs without ``://`` have an empty host and path, no rule and the
default verdict; equal rows get equal results; an empty table gives an empty result; input columns
named like a result are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lpindex.llm.common import clear, skew_left_join, table

RESULTS = ("host", "path", "rule", "verdict")


def split_url(url: Column) -> tuple[Column, Column]:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + F.lit(3), F.length(url)))
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), upper, lower)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_frame(spark, rules: list[tuple[str, str, str]]) -> DataFrame:
    """Rules as (host, path, verdict); paths start with a slash."""
    return spark.createDataFrame(rules, "rule_host string, rule_path string, verdict string")


def judge(pages: DataFrame, rules: DataFrame, url: str = "url", default: str = "allow", prefix_hex: int = 8, broadcast_rules: int = 100_000) -> DataFrame:
    """``pages`` with host, path, rule and verdict."""
    named = clear(pages.withColumn("__url", F.col(url)), *[r for r in RESULTS if r != url])
    host, path = split_url(F.col("__url"))
    source = named.select("*", host.alias("__host"), path.alias("__path")).drop("__url")

    rules = rules.dropna(subset=["rule_host", "rule_path"]).withColumn("verdict", F.coalesce("verdict", F.lit(default)))
    text = F.concat("rule_host", "rule_path")
    ready = rules.groupBy("rule_host", "rule_path").agg(F.max("verdict").alias("r_verdict")).select(
        text.alias("r_text"), "r_verdict",
        F.struct(F.length(text).alias("len"), F.length("rule_host").alias("host_len"), F.col("r_verdict").alias("v"), text.alias("t")).alias("rank"),
        F.sha2(F.concat("rule_host", F.lit(" "), "rule_path"), 256).alias("r_digest"),
        F.size(F.split("rule_host", r"\.")).alias("labels"), F.length("rule_path").alias("chars"),
    ).withColumn("short", F.substring("r_digest", 1, prefix_hex))
    shapes = [(r.labels, r.chars) for r in ready.select("labels", "chars").distinct().limit(20_001).collect()]
    if len(shapes) > 20_000:
        raise ValueError("more than 20,000 shapes of rules: group the paths of the rules first")
    longest = max((c for _, c in shapes), default=0)

    urls = source.select("__host", F.substring("__path", 1, longest).alias("__start")).distinct()
    parts = F.split("__host", r"\.")
    shape = F.array(*[F.struct(F.lit(a).alias("labels"), F.lit(c).alias("chars")) for a, c in sorted(shapes)]) if shapes else F.array().cast("array<struct<labels:int,chars:int>>")
    fits = F.filter(shape, lambda x: (x["labels"] <= F.size(parts)) & (x["chars"] <= F.length("__start")))
    joined = urls.withColumn("parts", parts).withColumn("shape", F.explode(fits)).select(
        "__host", "__start",
        F.sha2(F.concat(F.array_join(F.slice("parts", F.size("parts") - F.col("shape.labels") + 1, F.col("shape.labels")), "."), F.lit(" "), F.substring("__start", F.lit(1), F.col("shape.chars"))), 256).alias("digest"),
    ).withColumn("short", F.substring("digest", 1, prefix_hex))
    small = ready.limit(broadcast_rules + 1).count() <= broadcast_rules
    if small:
        hits = joined.join(F.broadcast(ready), "short")
    else:  # a prefix that a large part of the URLs share is spread over copies of its few rules
        salts = 16
        hits = joined.withColumn("salt", F.pmod(F.xxhash64("__host", "__start"), F.lit(salts)).cast("int")).join(ready.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), ["short", "salt"])
    best = hits.where("digest = r_digest").groupBy("__host", "__start").agg(F.max("rank").alias("best")).select("__host", "__start", F.col("best.t").alias("__rule"), F.col("best.v").alias("__verdict"))

    keyed = source.withColumn("__start", F.substring("__path", 1, longest))
    out = skew_left_join(keyed, table(best), ["__host", "__start"])
    return out.select(*[c for c in named.columns if c != "__url" and c not in RESULTS], F.col("__host").alias("host"), F.col("__path").alias("path"), F.col("__rule").alias("rule"), F.coalesce("__verdict", F.lit(default)).alias("verdict"))
