"""Connected components of an edge table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import cut, uncut


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of an edge between different nodes; a component's nodes share one root, a node of it.

    Nodes are longs. Each round points every node to the smallest of itself and its neighbours, in an order by hash so
    that chains shrink by a share, and moves the edges there. Edges shrink as the rounds go on; each round's edges and
    pointers are cut to the shared folder; no join sends them through the driver. Null ends, loops and repeated edges have no effect.
    """
    mixed = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a <> b")
    cur = cut(mixed.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    rounds: list[DataFrame] = []
    while not cur.isEmpty():
        both = cur.union(cur.select("b", "a"))
        order = lambda c: F.struct(F.xxhash64(c).alias("h"), F.col(c).alias("v"))
        near = both.groupBy("a").agg(F.min(order("b")).alias("m"))
        points = cut(near.select(F.col("a").alias("node"), F.least(order("a"), F.col("m"))["v"].alias("to")), "points")
        rounds.append(points)
        moved = cur.join(points.withColumnsRenamed({"node": "a", "to": "ta"}).hint("merge"), "a").join(points.withColumnsRenamed({"node": "b", "to": "tb"}).hint("merge"), "b")
        after = cut(moved.where("ta <> tb").select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct(), "edges")
        uncut(cur)
        cur = after
    uncut(cur)
    if not rounds:
        return mixed.select(F.col("a").alias("node"), F.col("b").alias("root")).limit(0)
    roots = rounds[-1].withColumnRenamed("to", "root")
    for points in reversed(rounds[:-1]):
        later = roots.withColumnsRenamed({"node": "to", "root": "end"})
        roots = points.join(later.hint("merge"), "to", "left").select("node", F.coalesce("end", "to").alias("root"))
    out = cut(roots, "roots")
    for points in rounds:
        uncut(points)
    return out
