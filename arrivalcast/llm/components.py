"""Connected components of an undirected graph by repeated contraction.

Each round every node hooks to its smallest neighbour, chains of hooks are
shortened by pointer jumping, and the graph is rewritten on the nodes that are
left. The number of nodes at least halves in each round, so the loop is
logarithmic in the size of a component, whatever its diameter. Nothing but the
question "is an edge left" reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import discard, saved


def connected_components(edges: DataFrame, jumps: int = 2) -> DataFrame:
    """``edges`` (src long, dst long) -> (node, root): root is the smallest node reachable.

    Nodes without an edge to another node do not appear. Null ends, loops and
    repeated edges are ignored; no edges give no rows.
    """
    pairs = edges.where("src <> dst").select(
        F.explode(F.array(F.struct(F.col("src").alias("src"), F.col("dst").alias("dst")), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e")
    )
    graph = saved(pairs.select("e.*").distinct(), "edges")
    maps = []
    while not graph.isEmpty():
        hook = saved(graph.groupBy("src").agg(F.least(F.col("src"), F.min("dst")).alias("up")).select(F.col("src").alias("node"), "up"), "hooks")
        for _ in range(jumps):
            above = hook.select(F.col("node").alias("mid"), F.col("up").alias("top"))
            longer = saved(hook.join(above, F.col("up") == F.col("mid")).select("node", F.col("top").alias("up")), "hooks")
            discard(hook)
            hook = longer
        maps.append(hook)
        left = hook.select(F.col("node").alias("src"), F.col("up").alias("a"))
        right = hook.select(F.col("node").alias("dst"), F.col("up").alias("b"))
        smaller = graph.join(left, "src").join(right, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
        smaller = saved(smaller, "edges")
        discard(graph)
        graph = smaller
    if not maps:
        return graph.select(F.col("src").alias("node"), F.col("dst").alias("root"))
    found = maps[0].select("node", F.col("up").alias("root"))
    for step in maps[1:]:
        found = found.join(step.select(F.col("node").alias("root"), "up"), "root", "left").select("node", F.coalesce("up", "root").alias("root"))
    return found
