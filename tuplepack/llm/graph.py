"""Connected components of an edge table by min-label star contraction in DataFrame rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.llm._common import drop_settled, settle


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, root): the smallest node reachable from each node that has an edge.

    Alternates a large-star step (larger neighbours move to the smallest one) and a small-star step
    (smaller neighbours move to the smallest one) until the edge set is a forest of stars; the number
    of rounds is logarithmic in the longest path. Every round is a written table, so lost executors
    cost a round at most; the last one is compared edge by edge. Self edges and repeated edges are allowed; an empty table gives no rows.
    A hub's neighbours are reduced by aggregation, never gathered in one task.
    """
    cur = settle(
        edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    )
    def digest(edges: DataFrame):
        return edges.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long"))).first()

    def equal(a: DataFrame, b: DataFrame) -> bool:
        """Whether edge sets of one size are the same."""
        return a.join(b, ["u", "v"], "left_anti").isEmpty()

    seen = digest(cur)
    for _ in range(max_rounds):
        # both sides of the joins are written tables, so the engine can split the rows of a hub
        both = cur.select("u", "v").union(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = settle(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = settle(both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct())
        mins = settle(large.groupBy("u").agg(F.min("v").alias("m")))
        ends = F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))
        small = large.join(mins, "u").select(F.explode(ends).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        nxt = settle(small)
        now = digest(nxt)
        same = now == seen and equal(nxt, cur)
        for done in (low, large, mins, cur):
            drop_settled(done)
        cur, seen = nxt, now
        if same:
            break
    else:
        raise RuntimeError("components did not settle")
    stars = cur.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return stars.union(stars.select(F.col("root").alias("node"), "root").distinct())
