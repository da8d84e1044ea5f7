"""Connected components by label propagation with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from focusmatch.runtime import drop_table, materialise


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Smallest reachable node for every node of an undirected edge list.

    Returns ``(node, component)``.  Rows with a null end and self loops add
    nothing beyond their node.  Each round takes the least label over the
    neighbours, then replaces every label by the label of its label, so a path
    of n nodes needs about log n rounds.  Both joins read written tables: their
    sides have exchanges of their own, which AQE splits where a node is a hub.
    """
    ends = edges.select(F.col(a).alias("node"), F.col(b).alias("other")).dropna()
    both = materialise(
        ends.unionByName(ends.select(F.col("other").alias("node"), F.col("node").alias("other"))).distinct(),
        "edges",
    )
    labels = materialise(
        both.groupBy("node").agg(F.min("other").alias("low")).select("node", F.least("node", "low").alias("component")),
        "labels",
    )
    while True:
        sent = both.join(labels.withColumnRenamed("node", "other"), "other").select("node", "component")
        spread = materialise(labels.unionByName(sent).groupBy("node").agg(F.min("component").alias("component")), "labels")
        up = spread.select(F.col("node").alias("component"), F.col("component").alias("above"))
        jumped = materialise(
            spread.join(up, "component", "left").select("node", F.least("component", "above").alias("component")), "labels"
        )
        before = labels.agg(F.count("*"), F.sum(F.xxhash64("node", "component").cast("decimal(38,0)"))).first()
        after = jumped.agg(F.count("*"), F.sum(F.xxhash64("node", "component").cast("decimal(38,0)"))).first()
        drop_table(labels)
        drop_table(spread)
        labels = jumped
        if tuple(before) == tuple(after):
            drop_table(both)
            return labels
