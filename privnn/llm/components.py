"""Connected components of a distributed edge list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.llm.common import settle


def components(edges: DataFrame, max_rounds: int = 200) -> DataFrame:
    """edges(a, b) of long ids -> (node, root), root the smallest id reachable.

    Nodes without an edge do not appear. Each round every node and its present
    root take the smallest label seen next to the node, then labels are
    replaced by their own labels; rounds end when nothing changes. Hub nodes
    only matter in sort-merge joins, which adaptive execution splits, and in
    minima, which are combined before the shuffle. No edge leaves the cluster;
    the driver sees one number a round.
    """
    spark = edges.sparkSession
    both = settle(
        edges.where("a is not null and b is not null and a <> b")
        .select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e"))
        .select(F.col("e.a").alias("src"), F.col("e.b").alias("dst"))
        .distinct(),
        "edges",
    )
    labels = settle(both.groupBy(F.col("src").alias("node")).agg(F.least(F.col("node"), F.min("dst")).alias("root")), "labels")
    for _ in range(max_rounds):
        seen = (
            both.join(labels.select(F.col("node").alias("dst"), F.col("root").alias("seen")), "dst")
            .groupBy(F.col("src").alias("node"))
            .agg(F.min("seen").alias("seen"))
        )
        own = labels.join(seen, "node")
        lower = own.select(
            F.explode(F.array(F.struct("node", F.least("root", "seen").alias("to")), F.struct(F.col("root").alias("node"), F.least("root", "seen").alias("to")))).alias("m"),
        ).groupBy(F.col("m.node").alias("node")).agg(F.min("m.to").alias("to"))
        hooked = settle(labels.join(lower, "node").select("node", "root", F.least("root", "to").alias("to")), "hooked")
        jumped = hooked.join(hooked.select(F.col("node").alias("to"), F.col("to").alias("next")), "to").select(
            "node", F.least("to", "next").alias("root"), (F.least("to", "next") != F.col("root")).alias("moved")
        )
        jumped = settle(jumped, "labels")
        labels = jumped.select("node", "root")
        if jumped.where("moved").limit(1).isEmpty():
            return labels
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
