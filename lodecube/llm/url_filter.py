"""URL filtering: rules by host and path first, then a learnt path-template tree. DataFrame functions only.

URLs that a rule decides are the labelled ones. Each host has a tree of path segments, built from the top: segments with
digits or long hexadecimal strings are wildcards from the start; then, below each node, branches whose share of blocked
URLs doesn't differ from that of their siblings by more than ``merge_z`` standard errors (so also those without any
labelled URL) are merged into one wildcard branch, and what stood below them is counted anew as that branch's. Names of
users become wildcards in this way, wherever in a path they stand, while ``spam`` and ``ok`` below them stay apart.

A node's purity is the share of blocked ones among its labelled URLs, smoothed by its parent's purity, that by its own
parent's, and so on up to the host and to all hosts: the deepest node with evidence counts most. URLs without a rule are
blocked if the purity of their node reaches ``block_at``; hosts without any labelled URL keep the overall share, which
blocks only if most labelled URLs are blocked.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workspace import materialize

Rule = tuple[str, str, str]  # verdict, host, path


def url_host(url: Column) -> Column:
    """What follows the first ``://`` up to ``/ ? #`` or the end, A-Z lower-cased; without it, or null: empty."""
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def url_path(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def matching_rule(host: Column, path: Column, rules: list[Rule]) -> tuple[Column, Column]:
    """The longest rule that fits (host and all its subdomains, path by prefix) and its verdict; null without one."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1] + r[2])):  # later ones are longer and win
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


def path_template(path: Column) -> Column:
    """Segments with digits or long hexadecimal strings as ``*``; an extension stays."""
    plain = F.regexp_replace(path, r"/+$", "")
    hexed = F.regexp_replace(plain, r"(?<=/)[0-9a-fA-F]{12,}(?=$|[/.])", "*")
    return F.regexp_replace(hexed, r"(?<=/)[^/.]*[0-9][^/.]*", "*")


def segments(path: Column, max_depth: int) -> Column:
    """The template's segments; those from ``max_depth`` on are one."""
    template = path_template(path)
    parts = F.when(template == "", F.array().cast("array<string>")).otherwise(F.split(F.substring(template, 2, 2**31 - 1), "/"))
    rest = F.array_join(F.slice(parts, max_depth, F.greatest(F.size(parts), F.lit(1))), "/")
    return F.when(F.size(parts) > max_depth, F.concat(F.slice(parts, 1, max_depth - 1), F.array(rest))).otherwise(parts)


def _share(blocked: Column, labelled: Column, prior: Column, weight: float) -> Column:
    return (blocked + prior * weight) / (labelled + weight)


def _branches(rows: DataFrame, merge_z: float, weight: float) -> DataFrame:
    """(host, node, segment, branch, below): each segment's branch below its node, and the branch's purity."""
    kids = rows.groupBy("host", "node", "segment").agg(F.sum("labelled").alias("cl"), F.sum("blocked").alias("cb"), F.first("purity").alias("purity"))
    kids = materialize(kids, "kids")
    nodes = kids.groupBy("host", "node").agg(F.sum("cl").alias("pl"), F.sum("cb").alias("pb"), F.count("*").alias("branches"))
    kids = kids.join(materialize(nodes, "nodes"), ["host", "node"])
    c, others = F.col("cl"), F.col("pl") - F.col("cl")
    pooled = F.col("pb") / F.col("pl")
    error = F.sqrt(F.greatest(pooled * (1 - pooled), F.lit(0.01)) * (1 / c + 1 / others))
    # no branch differs without labelled URLs of its own and of its siblings
    differs = F.when((c > 0) & (others > 0), F.abs(F.col("cb") / c - (F.col("pb") - F.col("cb")) / others) > merge_z * error).otherwise(False)
    named = kids.withColumn("branch", F.when((F.col("branches") > 1) & ~differs, F.lit("*")).otherwise(F.col("segment")))
    named = materialize(named.select("host", "node", "segment", "branch", "cl", "cb", "purity"), "branches")
    merged = named.groupBy("host", "node", "branch").agg(_share(F.sum("cb"), F.sum("cl"), F.first("purity"), weight).alias("below"), F.sum("cl").alias("evidence"))
    return named.select("host", "node", "segment", "branch").join(materialize(merged, "merged"), ["host", "node", "branch"])


def learn_templates(urls: DataFrame, *, merge_z: float = 1.96, weight: float = 4.0, max_depth: int = 16) -> DataFrame:
    """``urls(host, path, label)`` (1 blocked, 0 allowed, null unknown) to (host, segments, template, purity, evidence).

    A row for each host and list of ``segments``; ``evidence`` counts the labelled URLs of its node. Counts are
    pre-aggregated by that list, so a host with a third of all URLs is as many rows as it has different ones. There is
    one round for each depth of the tree.
    """
    label = F.col("label")
    rows = urls.groupBy("host", segments(F.col("path"), max_depth).alias("segments")).agg(F.count(label).alias("labelled"), F.coalesce(F.sum(label), F.lit(0)).alias("blocked"))
    rows = materialize(rows, "urls")
    total = rows.agg(F.coalesce(F.try_divide(F.sum("blocked"), F.sum("labelled")), F.lit(0.0)).alias("share"), F.max(F.size("segments")).alias("depth")).first()
    hosts = rows.groupBy("host").agg(_share(F.sum("blocked"), F.sum("labelled"), F.lit(total["share"]), weight).alias("purity"), F.sum("labelled").alias("evidence"))
    rows = materialize(rows.join(materialize(hosts, "hosts"), "host").withColumn("node", F.lit("")), "rows")
    for depth in range(total["depth"] or 0):
        here = rows.filter(F.size("segments") > depth).withColumn("segment", F.get("segments", F.lit(depth)))
        branches = _branches(here, merge_z, weight)
        deeper = here.drop("evidence").join(branches, ["host", "node", "segment"]).select("host", "segments", "labelled", "blocked", F.col("below").alias("purity"), "evidence", F.concat("node", F.lit("/"), "branch").alias("node"))
        rows = materialize(rows.filter(F.size("segments") <= depth).unionByName(deeper), "rows")
    return rows.select("host", "segments", F.col("node").alias("template"), "purity", "evidence")


def judge_urls(pages: DataFrame, rules: list[Rule], *, block_at: float = 0.5, max_depth: int = 16, **learning) -> DataFrame:
    """page_id, host, path, rule, verdict, template, purity for each row of ``pages(page_id, url)``.

    Null URLs and those without ``://`` have empty host and path, fit no rule and are judged as the node of the empty
    host. Repeated rows are judged each. Without any labelled URL everything unruled is allowed.
    """
    base = pages.select("page_id", url_host(F.col("url")).alias("host"), url_path(F.col("url")).alias("path"))
    rule, said = matching_rule(F.col("host"), F.col("path"), rules)
    ruled = base.withColumn("rule", rule).withColumn("said", said)
    nodes = learn_templates(ruled.select("host", "path", F.when(F.col("said") == "block", 1).when(F.col("said") == "allow", 0).alias("label")), max_depth=max_depth, **learning)
    found = ruled.withColumn("segments", segments(F.col("path"), max_depth)).join(nodes.drop("evidence"), ["host", "segments"], "left")
    method = F.when(F.col("purity") >= block_at, "block").otherwise("allow")
    return found.select("page_id", "host", "path", "rule", F.coalesce("said", method).alias("verdict"), "template", "purity")
