"""Similarity over a word tree by the share of words below the most specific common ancestor."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from focusmatch.runtime import materialise


def ancestors(tree: DataFrame) -> DataFrame:
    """``node, ancestor, depth`` with every node its own ancestor at depth 0.

    ``tree``: ``node, parent`` (null for roots).  A level is a join, so the number
    of joins is the height; a cycle adds nothing after it is closed.
    """
    steps = materialise(tree.where("parent is not null and node <> parent").select("node", "parent").distinct(), "tree")
    level = materialise(tree.select("node", F.col("node").alias("ancestor")).distinct(), "level")
    found, depth = [level.withColumn("depth", F.lit(0))], 0
    while True:
        depth += 1
        up = level.select("node", F.col("ancestor").alias("n")).join(steps.withColumnRenamed("node", "n"), "n").select("node", F.col("parent").alias("ancestor")).distinct()
        seen = found[0].select("node", "ancestor")
        for f in found[1:]:
            seen = seen.unionByName(f.select("node", "ancestor"))
        level = materialise(up.join(seen, ["node", "ancestor"], "left_anti"), "level")
        if not level.limit(1).count():
            break
        found.append(level.withColumn("depth", F.lit(depth)))
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out


def subtree_stats(tree: DataFrame) -> DataFrame:
    """``node, count, p``: nodes below and including each one, and their share of all."""
    total = tree.select("node").distinct().agg(F.count("*").alias("total"))
    counts = ancestors(tree).groupBy(F.col("ancestor").alias("node")).agg(F.count("*").alias("count"))
    return counts.crossJoin(F.broadcast(total)).select("node", "count", (F.col("count") / F.col("total")).alias("p"))  # one row


def tree_similarity(pairs: DataFrame, tree: DataFrame) -> DataFrame:
    """Add ``tree_sim`` to pairs ``x, y``: 2 ln p(common) / (ln p(x) + ln p(y)).

    The common ancestor of least share counts; equal nodes are 1, a share of 1 on
    top gives 0, and pairs with an unknown node or no common ancestor get null.
    """
    up, stats = materialise(ancestors(tree), "ancestors"), materialise(subtree_stats(tree), "stats")
    p = stats.select(F.col("node").alias("ancestor"), "p")
    left = pairs.select("x", "y").distinct().join(up.select(F.col("node").alias("x"), "ancestor"), "x")
    common = left.join(up.select(F.col("node").alias("y"), "ancestor"), ["y", "ancestor"]).join(p, "ancestor")
    least = common.groupBy("x", "y").agg(F.min("p").alias("p_common"))
    px, py = stats.select(F.col("node").alias("x"), F.col("p").alias("p_x")), stats.select(F.col("node").alias("y"), F.col("p").alias("p_y"))
    both = least.join(px, "x").join(py, "y")
    sim = F.when(F.col("x") == F.col("y"), 1.0).when(F.col("p_common") >= 1, 0.0).otherwise(2 * F.log("p_common") / (F.log("p_x") + F.log("p_y")))
    return pairs.join(both.select("x", "y", sim.alias("tree_sim")), ["x", "y"], "left")
