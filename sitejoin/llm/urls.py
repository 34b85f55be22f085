"""URL filters: host and path rules, and a path-template tree for what they leave open, with DataFrame functions only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import ascii_lower, cut

#: Fixed values of the contract: (host, path, verdict).
RULES = (
    ("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block"),
)
DEPTH, SIBLINGS, SHARE, PRIOR, REJECT, Z2 = 3, 20, 0.05, 4.0, 0.5, 3.84


def parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null urls and those without ://."""
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(ascii_lower(host), F.lit("")), F.coalesce(path, F.lit(""))


def matched(rules: Sequence[tuple[str, str, str]], host: Column, path: Column) -> Column:
    """(rule, verdict) of the longest rule that fits, as a chain of conditions; null if none does."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for h, p, verdict in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), r)):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def _levels(path: Column) -> list[Column]:
    """Segments by depth, runs of digits and long hexadecimal names as wildcards; the deepest holds the whole tail."""
    bits = F.split(F.regexp_replace(path, "^/+", ""), "/", DEPTH)
    shape = lambda c: F.regexp_replace(F.regexp_replace(c, "^[0-9a-f]{16,}$", "{h}"), "[0-9]+", "{n}")
    return [shape(F.coalesce(F.get(bits, F.lit(k)), F.lit(""))).alias(f"s{k}") for k in range(DEPTH)]


def templates(pages: DataFrame) -> DataFrame:
    """(host, s0.., t0.., rejected) from rows (host, s0.., verdict or null): the tree's verdict for each shape of path.

    Level by level, children that hold less than a twentieth of a node with twenty children or more become one
    wildcard. A leaf whose share of blocked labels does not differ from its parent's (chi-square, 5 %) is merged with
    its like siblings; a template is rejected when the labelled purity, smoothed towards the host's and that towards
    all labels', reaches a half. Nodes are sums with partial aggregation, so a hot host is no hot task.
    """
    names = [f"s{k}" for k in range(DEPTH)]
    tree = pages.groupBy("host", *names).agg(
        F.count("*").alias("n"), F.count("verdict").alias("labelled"), F.count(F.when(F.col("verdict") == "block", 1)).alias("blocked")
    )
    tree = cut(tree)
    tree_base, path = tree, ["host"]
    for k in range(DEPTH):
        kids = tree.groupBy(*path, f"s{k}").agg(F.sum("n").alias("own"))
        node = kids.groupBy(*path).agg(F.sum("own").alias("all"), F.count("*").alias("kids"))
        wide = (F.col("kids") >= SIBLINGS) & (F.col("own") < F.col("all") * SHARE)
        named = kids.join(node, path).select(*path, f"s{k}", F.when(wide, F.lit("*")).otherwise(F.col(f"s{k}")).alias(f"t{k}"))
        tree = tree.join(named, [*path, f"s{k}"])
        path.append(f"t{k}")
    tree = cut(tree)
    marks = [F.sum("labelled").alias("l"), F.sum("blocked").alias("b")]
    parent = path[:-1]
    leaf = tree.groupBy(*path).agg(*marks)
    above = leaf.groupBy(*parent).agg(F.sum("l").alias("pl"), F.sum("b").alias("pb"))
    host = above.groupBy("host").agg(F.sum("pl").alias("hl"), F.sum("pb").alias("hb"))
    every = tree_base.agg(F.coalesce(F.sum("labelled"), F.lit(0)).alias("l"), F.coalesce(F.sum("blocked"), F.lit(0)).alias("b")).first()
    base = (every["b"] + 1) / (every["l"] + 2)
    leaf = leaf.join(above, parent).join(host, "host")
    rate = F.when(F.col("pl") > 0, F.col("pb") / F.col("pl")).otherwise(F.lit(0.0))
    gap = F.col("b") - F.col("l") * rate
    like = gap * gap <= F.col("l") * rate * (1 - rate) * Z2
    leaf = leaf.withColumn("branch", F.when(like, F.lit("~")).otherwise(F.concat(F.lit("="), F.col(path[-1]))))
    merged = leaf.groupBy(*parent, "branch").agg(F.sum("l").alias("ml"), F.sum("b").alias("mb"))
    leaf = leaf.join(merged, [*parent, "branch"])
    prior = (F.col("hb") + PRIOR * F.lit(base)) / (F.col("hl") + PRIOR)
    purity = (F.col("mb") + PRIOR * prior) / (F.col("ml") + PRIOR)
    leaf = leaf.select(*path, "branch", purity.alias("purity"), (purity >= REJECT).alias("rejected"))
    return tree.join(leaf, path).select("host", *names, *[f"t{k}" for k in range(DEPTH)], "branch", "purity", "rejected")


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES) -> DataFrame:
    """(page_id, host, path, rule, verdict) of each row of ``pages`` (page_id, url); a verdict is block or allow.

    A rule fits its host and all subdomains if the path starts with its own; the longest wins, and its pages are the
    labels from which the template tree judges all others. Null urls and those without :// have an empty host and path
    and are judged as such; repeated rows count as often as they appear; other columns are ignored; an empty table gives
    no rows. ``rules`` are a short list, as they become one expression.
    """
    host, path = parts(F.col("url"))
    p = pages.select(F.col("page_id").cast("bigint"), host.alias("host"), path.alias("path"))
    p = p.select("*", matched(rules, F.col("host"), F.col("path")).alias("m"), *_levels(F.col("path")))
    p = p.select("page_id", "host", "path", F.col("m.rule").alias("rule"), F.col("m.verdict").alias("verdict"), *[f"s{k}" for k in range(DEPTH)])
    names = ["host", *[f"s{k}" for k in range(DEPTH)]]
    found = templates(p).select(*names, "rejected")
    own = F.when(F.col("rejected"), F.lit("block")).otherwise(F.lit("allow"))
    return p.join(found, names).select("page_id", "host", "path", "rule", F.coalesce("verdict", own).alias("verdict"))
