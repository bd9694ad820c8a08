"""Connected components of a link table, without gathering it anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import written

#: A node with more links than this is a hub; its links are dealt to as many tasks as they fill at this size.
HUB = 1 << 16


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root): for each linked node the smallest node of its component.

    Each round takes the smallest root among a node and its neighbours, then jumps to that root's root; rounds end when no
    root changes. Roots spread by partial minima. A hub's root is copied for each share of its links, so that they need not meet
    in one task; there are at most (number of links / HUB) hubs.
    """
    pairs = links.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y")
    both = written(pairs.unionByName(pairs.select(F.col("y").alias("x"), F.col("x").alias("y"))).distinct())
    labels = written(both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("root")).select(F.col("x").alias("node"), "root"))
    hubs = written(both.groupBy("y").agg(F.count("*").alias("c")).where(F.col("c") > HUB).select(F.col("y").alias("hub"), F.ceil(F.col("c") / HUB).cast("int").alias("shares")))
    split = bool(hubs.limit(1).count())
    if split:
        share = F.pmod(F.xxhash64("x"), F.coalesce("shares", F.lit(1))).cast("int")
        both = written(both.join(F.broadcast(hubs), F.col("y") == F.col("hub"), "left").select("x", "y", share.alias("share")))
    while True:
        if split:
            wide = labels.join(F.broadcast(hubs), F.col("node") == F.col("hub"), "left").select("node", "root", F.explode(F.sequence(F.lit(0), F.coalesce("shares", F.lit(1)) - 1)).alias("part"))
            met = both.join(wide, (F.col("y") == F.col("node")) & (F.col("share") == F.col("part")))
        else:
            met = both.join(labels, F.col("y") == F.col("node"))
        near = met.groupBy("x").agg(F.min("root").alias("other"))
        step = labels.join(near, F.col("node") == F.col("x"), "left").select("node", "root", F.least("root", "other").alias("new"))
        up = labels.select(F.col("node").alias("n2"), F.col("root").alias("r2"))
        jumped = written(step.join(up, F.col("new") == F.col("n2"), "left").select("node", "root", F.least("new", "r2").alias("new")))
        labels = jumped.select("node", F.col("new").alias("root"))
        if not jumped.where("new < root").limit(1).count():
            return labels
