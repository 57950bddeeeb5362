"""URL verdicts from rules and from a tree of path templates.

Rules come first: the longest rule that fits a host or its subdomains decides. The
addresses that rules have judged (or given labels) then teach the rest. Each host is
the root of a tree, the segments of a path lead down from branch to branch. Variable
segments are wildcards: numbers, dates and hexadecimal ids by their look, and all
children of one branch where it has many that seldom repeat; what lies below them is one
subtree from there on, so the tree is made level by level. Children of a branch whose
labelled shares are statistically alike are merged, at every level. From the host down each
level's share of blocked addresses is smoothed by the one above; a template is rejected
if its own is high. DataFrame functions only; counts are aggregated before they are
shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import discard, saved

#: Fixed values: (verdict, host, path).
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
DEPTH, WILD = 8, "*"


def split_url(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(F.coalesce(at, F.lit(0)) > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOWER), path


def apply_rules(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """Longest fitting rule as host and path, and its verdict; null where none fits."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for says, on, below in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == on) | host.endswith("." + on)) & path.startswith(below)
        rule, verdict = F.when(fits, F.lit(on + below)).otherwise(rule), F.when(fits, F.lit(says)).otherwise(verdict)
    return rule, verdict


def segments(path: Column) -> Column:
    """Segments of a path, variable ones by their look as wildcards; what lies deeper than ``DEPTH`` is one segment, as it stands."""
    parts = F.filter(F.split(path, "/"), lambda s: s != "")
    seen = F.transform(
        parts,
        lambda s: F.when(s.rlike(r"^\d+(\.\w{1,5})?$"), F.lit("*n"))
        .when(s.rlike(r"^\d{4}-\d{1,2}(-\d{1,2})?$"), F.lit("*d"))
        .when(s.rlike(r"^(?=.*\d)[0-9a-fA-F-]{8,}$"), F.lit("*h"))
        .otherwise(s),
    )
    return F.when(F.size(seen) > DEPTH, F.concat(F.slice(seen, 1, DEPTH), F.array(F.array_join(F.slice(seen, DEPTH + 1, F.size(seen)), "/")))).otherwise(seen)


def templates(parsed: DataFrame, most_values: int = 20, share: float = 0.1) -> DataFrame:
    """(host, segs, bad, known) rows -> (host, segs, template, n, known, bad), one for each distinct path.

    A branch with more than ``most_values`` children, whose number exceeds ``share`` of the addresses below
    it, has one wildcard in their place. Each level is decided on the branches that the one above has left.
    """
    paths = parsed.groupBy("host", "segs").agg(F.count(F.lit(1)).alias("n"), F.sum("known").alias("known"), F.sum("bad").alias("bad"))
    paths = saved(paths.withColumn("template", F.array().cast("array<string>")), "paths")
    deepest = paths.agg(F.max(F.size("segs"))).first()[0] or 0  # at most DEPTH + 1
    for level in range(deepest):
        here = F.get("segs", F.lit(level))
        children = paths.where(F.size("segs") > level).groupBy("host", "template", here.alias("seg")).agg(F.sum("n").alias("n"))
        open_here = children.groupBy("host", "template").agg(F.count(F.lit(1)).alias("v"), F.sum("n").alias("n")).where((F.col("v") > most_values) & (F.col("v") > F.col("n") * share))
        open_here = saved(open_here.select("host", "template", F.lit(True).alias("open")), "open")
        longer = F.concat("template", F.array(F.when(F.col("open"), F.lit(WILD)).otherwise(here)))
        deeper = paths.join(open_here, ["host", "template"], "left").withColumn("template", F.when(F.size("segs") > level, longer).otherwise(F.col("template"))).drop("open")
        deeper = saved(deeper, "paths")
        discard(paths)
        paths = deeper
    return paths.select("host", "segs", "template", "n", "known", "bad")


def purity(marked: DataFrame, prior: float = 0.5, weight: float = 2.0, z: float = 1.96) -> DataFrame:
    """(host, template, purity): smoothed share of blocked addresses among the labelled ones of a template that has any.

    A branch counts what is labelled at and below it. Children of a branch whose share lies within ``z``
    standard errors of that of all children together are merged: each counts what they have together.
    Going down from the host, a level's share is drawn by ``weight`` addresses to that of the level above, the host's
    to ``prior``.
    """
    own = marked.groupBy("host", "template").agg(F.sum("known").alias("known"), F.sum("bad").alias("bad")).where("known > 0")
    own = saved(own, "labelled")
    steps = own.withColumn("depth", F.explode(F.sequence(F.lit(0), F.size("template"))))
    steps = steps.withColumn("node", F.slice("template", F.lit(1), F.col("depth")))
    nodes = steps.groupBy("host", "depth", "node").agg(F.sum("known").alias("known"), F.sum("bad").alias("bad"))
    nodes = saved(nodes.withColumn("up", F.slice("node", F.lit(1), F.greatest(F.lit(0), F.col("depth") - 1))), "nodes")
    together = nodes.where("depth > 0").groupBy("host", "depth", "up").agg(F.sum("known").alias("all_known"), F.sum("bad").alias("all_bad"))
    p, q = F.col("all_bad") / F.col("all_known"), F.col("bad") / F.col("known")
    alike = F.abs(p - q) <= F.lit(z) * F.sqrt(p * (1 - p) / F.col("known"))
    judged = saved(nodes.join(together, ["host", "depth", "up"], "left").withColumn("alike", F.coalesce(alike, F.lit(False))), "judged")
    merged = judged.where("alike").groupBy("host", "depth", "up").agg(F.sum("known").alias("their_known"), F.sum("bad").alias("their_bad"))
    level = judged.join(merged, ["host", "depth", "up"], "left").select("host", "depth", "node", F.when(F.col("alike"), F.col("their_known")).otherwise(F.col("known")).alias("k"), F.when(F.col("alike"), F.col("their_bad")).otherwise(F.col("bad")).alias("b"))
    chain = steps.select("host", "template", "depth", "node").join(level, ["host", "depth", "node"]).groupBy("host", "template").agg(F.array_sort(F.collect_list(F.struct("depth", "k", "b"))).alias("down"))
    drawn = F.aggregate("down", F.lit(float(prior)), lambda s, x: (x["b"] + s * weight) / (x["k"] + weight))
    return chain.select("host", "template", drawn.alias("purity"))


def judge(pages: DataFrame, rules=RULES, labels: DataFrame | None = None, threshold: float = 0.8) -> DataFrame:
    """One row for each row of ``pages`` (page_id, url): page_id, host, path, rule, verdict.

    ``labels`` (page_id, bad 0 or 1) adds to what the rules teach; of several for a page the greater
    counts. A url that no rule fits is blocked if the purity of its template is at least
    ``threshold``, else allowed, as is one whose template has no labelled address. Null and empty urls
    and those without ``://`` have an empty host and path and are allowed. Very long urls are read whole:
    what lies below ``DEPTH`` segments is one segment. Of rules that are equally long the later one of
    ``rules`` decides. Repeated rows and null ids are judged like others; further columns are ignored; an
    empty table gives no rows.
    """
    host, path = split_url(F.col("url"))
    rows = pages.select("page_id", host.alias("host"), path.alias("path"))
    rule, verdict = apply_rules(F.col("host"), F.col("path"), rules)
    rows = rows.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("says"), segments(F.col("path")).alias("segs"))
    if labels is not None:
        taught = labels.where("bad in (0, 1)").groupBy("page_id").agg(F.max("bad").alias("taught"))
        rows = rows.join(taught, "page_id", "left")
    else:
        rows = rows.withColumn("taught", F.lit(None).cast("int"))
    bad = F.coalesce(F.col("taught"), F.when(F.col("says") == "block", 1).when(F.col("says") == "allow", 0))
    marked = templates(rows.where("host <> ''").select("host", "segs", bad.isNotNull().cast("int").alias("known"), F.coalesce(bad, F.lit(0)).alias("bad")))
    rejected = purity(marked).where(F.col("purity") >= threshold)
    branches = marked.join(rejected, ["host", "template"], "left_semi").select(F.col("host").alias("h"), F.col("segs").alias("s"), F.lit("block").alias("learned"))
    out = rows.join(branches, (F.col("host") == F.col("h")) & (F.col("segs") == F.col("s")), "left")
    return out.select("page_id", "host", "path", "rule", F.coalesce("says", "learned", F.lit("allow")).alias("verdict"))
