"""Connected components by contraction, for links among templates and clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import keep


def components(edges: DataFrame) -> DataFrame:
    """``edges`` (src, dst) -> (node, root): the smallest node that each can reach; nodes without a link to another don't appear.

    Every round hooks each node to its smallest neighbour, follows the hooks twice and rewrites the links on
    what is left, at most half of the nodes; it ends when no link is left, whatever the length of a chain.
    """
    graph = keep(edges.where("src <> dst").select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e")).select("e.*").distinct(), "links")
    steps: list[DataFrame] = []
    while not graph.isEmpty():
        hook = graph.groupBy("src").agg(F.least(F.col("src"), F.min("dst")).alias("up")).select(F.col("src").alias("node"), "up")
        for _ in range(2):
            hook = keep(hook, "hooks")
            hook = hook.join(hook.select(F.col("node").alias("up"), F.col("up").alias("top")), "up").select("node", F.col("top").alias("up"))
        hook = keep(hook, "hooks")
        steps.append(hook)
        left, right = hook.select(F.col("node").alias("src"), F.col("up").alias("a")), hook.select(F.col("node").alias("dst"), F.col("up").alias("b"))
        graph = keep(graph.join(left, "src").join(right, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct(), "links")
    if not steps:
        return graph.select(F.col("src").alias("node"), F.col("dst").alias("root"))
    found = steps[0].select("node", F.col("up").alias("root"))
    for step in steps[1:]:
        found = found.join(step.select(F.col("node").alias("root"), "up"), "root", "left").select("node", F.coalesce("up", "root").alias("root"))
    return found
