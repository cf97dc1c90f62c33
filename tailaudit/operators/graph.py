"""Connected components by least labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def components(edges: DataFrame) -> DataFrame:
    """node, root (the component's least node) of every node of an edge (a, b).

    Each round a node takes the least label among its own and its neighbours', then that label's own label; the number
    of rounds grows with the logarithm of the longest path.
    """
    from tailaudit.plans.storage import cut

    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    now = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("root")))
    while True:
        least = both.join(now, both["b"] == now["node"]).groupBy(F.col("a").alias("node")).agg(F.min("root").alias("near"))
        near = now.join(least, "node").select("node", F.least("root", "near").alias("label"), F.col("root").alias("old"))
        jumped = near.join(now.select(F.col("node").alias("label"), F.col("root").alias("next")), "label", "left")
        new = cut(jumped.select("node", F.least("label", F.coalesce("next", "label")).alias("root"), "old"))
        if new.where("root <> old").isEmpty():
            return new.select("node", "root")
        now = new.select("node", "root")
