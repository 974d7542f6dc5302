"""Connected components of an edge table by minimum labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .kernel import materialise


def components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(id, component): for every node of an edge the smallest node that it reaches.

    Each round takes the smallest label among a node's neighbours and then the label's own label, so
    paths halve; every round is written to the shared folder.  Edges inside one label are dropped.
    """
    both = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v")
    links = materialise(both.unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct())
    label = materialise(links.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("id"), F.least("u", "m").alias("component")))
    for _ in range(rounds):
        # labels of both ends of every link; the end with the larger label learns the smaller one
        own = links.join(label.select(F.col("id").alias("u"), F.col("component").alias("lu")), "u")
        ends = own.join(label.select(F.col("id").alias("v"), F.col("component").alias("lv")), "v").where("lu <> lv")
        better = materialise(ends.where("lu > lv").groupBy(F.col("lu").alias("root")).agg(F.min("lv").alias("to")))
        if better.isEmpty():
            return label
        # hook roots to smaller labels; the hooks form trees, which a few jumps flatten
        hooked = label.join(better, label["component"] == better["root"], "left").select("id", F.coalesce("to", "component").alias("component"))
        for _ in range(3):
            jump = hooked.select(F.col("id").alias("component"), F.col("component").alias("next"))
            hooked = hooked.join(jump, "component", "left").select("id", F.coalesce("next", "component").alias("component"))
        label = materialise(hooked)
    raise RuntimeError(f"components did not settle in {rounds} rounds")
