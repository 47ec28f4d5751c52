"""Connected components of links between ids, by smallest label with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component): for every id in a link, the smallest id it can reach.

    Each round takes the smallest label among neighbours (added up per task before the
    shuffle) and then the label of that label, which halves the way left; rounds are cut by
    written tables.  A hub's edges and a large component's members share a join key; both
    joins have written tables as their sides and an exchange behind them, so adaptive
    execution splits such a key over tasks.
    """
    both = links.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y")
    edges = materialise(both.unionByName(both.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct())
    state = materialise(edges.groupBy("x").agg(F.least(F.min("y"), F.first("x")).alias("c")).select(F.col("x").alias("id"), F.col("c").alias("component")))
    while True:
        near = edges.join(state.select(F.col("id").alias("y"), F.col("component").alias("c")), "y").groupBy("x").agg(F.min("c").alias("c"))
        lower = state.join(near, state.id == near.x, "left").select("id", F.col("component").alias("old"), F.least("component", F.coalesce("c", "component")).alias("mid"))
        lower = materialise(lower)
        jump = lower.select(F.col("id").alias("mid"), F.col("mid").alias("far"))
        after = materialise(lower.join(jump, "mid", "left").select("id", "old", F.least("mid", F.coalesce("far", "mid")).alias("component")))
        if after.where("old <> component").limit(1).count() == 0:
            return after.select("id", "component")
        state = after.select("id", "component")
