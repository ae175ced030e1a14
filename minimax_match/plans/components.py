"""Connected components of an undirected graph held as an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.plans.tables import materialise


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Label every node that occurs in edges with the least node of its component.

    Returns (node, component). Each round sends the least label seen to every neighbour and then jumps to
    the label of the label, so the number of rounds is logarithmic for paths as well as stars. Both
    aggregations combine on the map side, so a hub costs one row per task and not its degree; skew in the
    joins is left to adaptive execution. Every round is written to the shared folder. Self-loops and
    repeated edges are allowed; an edge with a null end is dropped.
    """
    e = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a IS NOT NULL AND b IS NOT NULL")
    both = materialise(e.where("a <> b").union(e.where("a <> b").select("b", "a")).distinct(), "cc-edges")
    loops = e.where("a = b").select(F.col("a").alias("node")).distinct()
    labels = materialise(
        both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("label")),
        "cc-labels",
    )
    while True:
        heard = (
            both.join(labels, both["b"] == labels["node"])
            .groupBy(F.col("a").alias("n"))
            .agg(F.min("label").alias("heard"))
        )
        hooked = labels.join(heard, labels["node"] == heard["n"], "left").select(
            "node", "label", F.least("label", F.coalesce("heard", "label")).alias("low")
        )
        # a root that hears of a smaller label takes it along for its whole tree
        roots = hooked.groupBy(F.col("label").alias("root")).agg(F.min("low").alias("best"))
        moved = hooked.join(roots, hooked["label"] == roots["root"]).select("node", "label", F.least("low", "best").alias("to"))
        after = materialise(moved, "cc-labels")
        jump = after.select(F.col("node").alias("via"), F.col("to").alias("further"))
        stepped = materialise(
            after.join(jump, after["to"] == jump["via"], "left").select(
                "node", F.least("to", F.coalesce("further", "to")).alias("label"), (F.col("label") != F.col("to")).alias("changed")
            ),
            "cc-labels",
        )
        labels = stepped.select("node", "label")
        if stepped.where("changed").isEmpty():
            break
    lone = loops.join(labels, "node", "left_anti").select("node", F.col("node").alias("component"))
    return labels.select("node", F.col("label").alias("component")).union(lone)
