"""Step 3: similarity propagation over pairs of concepts.

A pair's neighbours are the pairs reached when both sides follow a relation of the
same label.  In a round a pair keeps its score and adds its neighbours', each
weighted by one over the number of neighbours of the pair the edge leaves.
Frames: scores ``task, small_id, big_id, s``; relations ``task, src, dst, rel``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from focusmatch.operators.rows import flood_rows
from focusmatch.runtime import drop_table, materialise

PAIR = ["task", "small_id", "big_id"]
#: Most pair edges that ``auto`` stores.
STORED = 20_000_000
#: Pair edges beyond which ``auto`` goes by rows of scores where it can.
BY_ROWS = 1_000_000
#: Most relations of a large side that ``factored`` broadcasts, each both ways.
FEW_RELATIONS = 300_000


def pair_graph(small_rel: DataFrame, big_rel: DataFrame) -> DataFrame:
    """``task, src_small, src_big, rel, dst_small, dst_big``: edges of the graph of pairs, stored."""
    a = small_rel.select("task", F.col("src").alias("src_small"), F.col("dst").alias("dst_small"), "rel").distinct()
    b = big_rel.select("task", F.col("src").alias("src_big"), F.col("dst").alias("dst_big"), "rel").distinct()
    return a.join(b, ["task", "rel"]).select("task", "src_small", "src_big", "rel", "dst_small", "dst_big")


def pair_edges(small_rel: DataFrame, big_rel: DataFrame) -> int:
    """Edges of the graph of pairs, counted without making them."""
    a = small_rel.select("task", "src", "dst", "rel").distinct().groupBy("task", "rel").agg(F.count("*").alias("n"))
    b = big_rel.select("task", "src", "dst", "rel").distinct().groupBy("task", "rel").agg(F.count("*").alias("m"))
    return a.join(b, ["task", "rel"]).agg(F.sum(F.col("n") * F.col("m"))).first()[0] or 0


def weighted(edges: DataFrame, scheme: str = "out_degree") -> DataFrame:
    """Add ``w``: one over the edges leaving the tail pair, or over those of the edge's label (``per_relation``)."""
    keys = ["task", "src_small", "src_big"] + ["rel"] * (scheme == "per_relation")
    out = edges.groupBy(*keys).agg(F.count("*").alias("out"))
    return edges.join(out, keys).withColumn("w", 1 / F.col("out")).drop("out")


def _messages_stored(edges: DataFrame):
    both = edges.select("task", F.col("src_small").alias("fs"), F.col("src_big").alias("fb"), F.col("dst_small").alias("small_id"), F.col("dst_big").alias("big_id"), "w").unionByName(
        edges.select("task", F.col("dst_small").alias("fs"), F.col("dst_big").alias("fb"), F.col("src_small").alias("small_id"), F.col("src_big").alias("big_id"), "w")
    )
    table = materialise(both, "messages")

    def send(scores: DataFrame) -> DataFrame:
        have = scores.select("task", F.col("small_id").alias("fs"), F.col("big_id").alias("fb"), "s")
        return have.join(table, ["task", "fs", "fb"]).select(*PAIR, (F.col("s") * F.col("w")).alias("s"))

    return send


def _messages_factored(small_rel: DataFrame, big_rel: DataFrame):
    """The same messages without the pair edges: along the small side's relations, then along the large side's.

    A pair's number of neighbours is the sum over labels of the product of both
    sides' out-degrees; it divides before forward steps and after backward ones.
    The first step sums per label, small end and large start, so what is stored is
    at most a row for each such triple.
    """
    a = materialise(small_rel.select("task", "src", "dst", "rel").distinct(), "small_rel")
    # the large side is shared by all tasks unless it has a task of its own
    own = ["task"] if "task" in big_rel.columns else []
    b = materialise(big_rel.select(*own, "src", "dst", "rel").distinct(), "big_rel")
    out_a = materialise(a.groupBy("task", F.col("src").alias("small_id"), "rel").agg(F.count("*").alias("n_a")), "out")
    out_b = materialise(b.groupBy(*own, F.col("src").alias("big_id"), "rel").agg(F.count("*").alias("n_b")), "out")

    def with_out(pairs: DataFrame) -> DataFrame:
        n = pairs.select(*PAIR).distinct().join(out_a, ["task", "small_id"]).join(out_b, [*own, "big_id", "rel"])
        n = n.groupBy(*PAIR).agg(F.sum(F.col("n_a") * F.col("n_b")).alias("out"))
        return pairs.join(n, PAIR)

    def step(pairs: DataFrame, start: str, end: str) -> DataFrame:
        half = pairs.join(a.select("task", F.col(start).alias("small_id"), F.col(end).alias("to_small"), "rel"), ["task", "small_id"])
        half = half.groupBy("task", "rel", F.col("to_small").alias("small_id"), "big_id").agg(F.sum("s").alias("s"))
        whole = half.join(b.select(*own, F.col(start).alias("big_id"), F.col(end).alias("to_big"), "rel"), [*own, "big_id", "rel"])
        return whole.groupBy("task", "small_id", F.col("to_big").alias("big_id")).agg(F.sum("s").alias("s"))

    def send(scores: DataFrame) -> DataFrame:
        forward = step(with_out(scores).withColumn("s", F.col("s") / F.col("out")), "src", "dst")
        back = with_out(step(scores, "dst", "src")).withColumn("s", F.col("s") / F.col("out"))
        return forward.select(*PAIR, "s").unionByName(back.select(*PAIR, "s"))

    return send


def _messages_beside(small_rel: DataFrame, big_rel: DataFrame):
    """The factored messages and the scores kept, summed, where tasks share a large side of up to ``FEW_RELATIONS``; None beyond that.

    Scores move once a round, to their new small concept, before they spread along the
    large side's relations, which every executor has: what they spread to is summed
    where it comes up and no exchange holds it.
    """
    if "task" in big_rel.columns:
        return None
    b = materialise(big_rel.select("src", "dst", "rel").distinct(), "big_rel")
    if b.count() > FEW_RELATIONS:
        drop_table(b)
        return None
    a = materialise(small_rel.select("task", "src", "dst", "rel").distinct(), "small_rel")

    def outs(rel: DataFrame, keys: list[str], name: str) -> DataFrame:
        n = rel.groupBy(*keys, "rel").agg(F.count("*").alias("n"))
        return n.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("rel", "n"))).alias(name))  # a concept's labels

    out_a = materialise(outs(a.withColumnRenamed("src", "small_id"), ["task", "small_id"], "n_a"), "out")
    out_b = materialise(outs(b.withColumnRenamed("src", "big_id"), ["big_id"], "n_b"), "out")
    ways = [(0, "src", "dst"), (1, "dst", "src")]
    edges = [b.select(F.lit(way).alias("way"), "rel", F.col(start).alias("big_id"), F.col(end).alias("to_big")) for way, start, end in ways]
    edges = materialise(edges[0].unionByName(edges[1]), "edges")
    common = F.transform(F.map_entries("n_a"), lambda e: e["value"] * F.coalesce(F.try_element_at("n_b", e["key"]), F.lit(0)))
    out = F.coalesce(F.aggregate(common, F.lit(0).cast("long"), lambda x, y: x + y), F.lit(0))

    def with_out(pairs: DataFrame, how: str) -> DataFrame:
        return pairs.join(out_a, ["task", "small_id"], how).join(F.broadcast(out_b), "big_id", how).withColumn("out", out).drop("n_a", "n_b")

    def send(scores: DataFrame, kept: DataFrame) -> DataFrame:
        ready = {0: with_out(scores, "inner").where("out > 0").withColumn("s", F.col("s") / F.col("out")), 1: scores}
        parts = kept.select("task", "small_id", F.lit(2).alias("way"), F.lit("").alias("rel"), "big_id", "s")
        for way, start, end in ways:
            moved = ready[way].join(a.select("task", F.col(start).alias("small_id"), F.col(end).alias("to_small"), "rel"), ["task", "small_id"])
            parts = parts.unionByName(moved.select("task", F.col("to_small").alias("small_id"), F.lit(way).alias("way"), "rel", "big_id", "s"))
        half = parts.repartition("task", "small_id").groupBy("task", "small_id", "way", "rel", "big_id").agg(F.sum("s").alias("s"))
        whole = half.join(F.broadcast(edges), ["way", "rel", "big_id"], "left").where("way = 2 or to_big is not null")
        whole = whole.select("task", "small_id", "way", F.coalesce("to_big", "big_id").alias("big_id"), "s")
        whole = with_out(whole, "left").withColumn("s", F.when(F.col("way") == 1, F.col("s") / F.col("out")).otherwise(F.col("s")))
        return whole.groupBy(*PAIR).agg(F.sum("s").alias("s"))

    return send


def flood(
    small_rel: DataFrame, big_rel: DataFrame, initial: DataFrame, rounds: int = 3, eps: float | None = None, normalise: str = "max", restart: str = "none",
    layout: str = "auto", delta: str = "max", scheme: str = "out_degree", pieces: DataFrame | None = None, damping: float = 0.1, senders: DataFrame | None = None, best: bool = False,
) -> DataFrame:
    """Scores after propagation: ``task, small_id, big_id, s``.

    ``normalise``: ``max`` divides by the task's largest score each round (without it
    scores only grow), ``component_max`` by the largest of the pair's piece (``pieces``:
    ``task, concept_id, piece_id`` of the large side), ``none`` leaves them.  ``restart``:
    ``base`` adds the initial score each round, ``mixed`` propagates their sum,
    ``damped`` takes the initial score and ``damping`` times what neighbours send, over
    the task's largest such sum, so that structure decides between near equals.
    ``layout``: ``stored`` keeps the pair edges, ``factored`` never makes them, ``auto``
    counts them first and keeps up to ``STORED`` of them.
    It stops after ``rounds``, or when no task's change (``delta``: ``max`` or ``l2``)
    exceeds ``eps``.  ``senders``: pairs that send in the first round in place of all.
    ``best``: only a small concept's best pairs are wanted, so others may be missing.

    A fixed number of rounds in the factored layout, or by ``auto`` with more than ``BY_ROWS`` pair
    edges, goes by rows of scores (``rows.py``) where workers can hold both sides' relations.
    """
    rows = restart == "none" and normalise in ("max", "none") and eps is None and senders is None and rounds > 0
    if layout == "auto":
        edges = pair_edges(small_rel, big_rel) if scheme == "out_degree" and "task" in big_rel.columns else 0
        layout = "stored" if scheme != "out_degree" or ("task" in big_rel.columns and edges <= STORED) else "factored"
        rows = rows and (layout == "factored" or edges > BY_ROWS)
    else:
        rows = rows and layout == "factored"
    if rows:
        found = flood_rows(small_rel, big_rel, initial, rounds, normalise == "max", best)
        if found is not None:
            return found
    whole = _messages_beside(small_rel, big_rel) if layout == "factored" and restart in ("none", "mixed") else None
    send = whole or _messages_factored(small_rel, big_rel) if layout == "factored" else _messages_stored(weighted(pair_graph(small_rel, big_rel), scheme))
    base = materialise(initial.select(*PAIR, F.col("s").cast("double").alias("s")).where("s <> 0"), "base")
    scores = base

    def settled(new: DataFrame, old: DataFrame) -> bool:
        if eps is None:
            return False
        gap = new.join(old.withColumnRenamed("s", "before"), PAIR, "full").select("task", F.abs(F.coalesce("s", F.lit(0.0)) - F.coalesce("before", F.lit(0.0))).alias("d"))
        size = F.max("d") if delta == "max" else F.sqrt(F.sum(F.col("d") * F.col("d")))
        largest = gap.groupBy("task").agg(size.alias("d")).agg(F.max("d")).first()[0]
        return largest is None or largest <= eps

    for turn in range(rounds):
        source = scores
        if restart == "mixed":
            source = materialise(scores.unionByName(base).groupBy(*PAIR).agg(F.sum("s").alias("s")), "mixed")
        if restart == "damped":
            sent = sent_table = materialise(send(source).groupBy(*PAIR).agg(F.sum("s").alias("s")), "sent")
            top = sent.groupBy("task").agg(F.max("s").alias("top"))
            sent = sent.join(F.broadcast(top), "task").select(*PAIR, (F.col("s") / F.col("top") * F.lit(damping)).alias("s"))  # one row a task
            old, scores = scores, materialise(base.unionByName(sent).groupBy(*PAIR).agg(F.sum("s").alias("s")), "scores")
            done = settled(scores, old)
            _forget(base, old, sent_table)
            if done:
                break
            continue
        first = senders.select(*PAIR, F.col("s").cast("double").alias("s")) if senders is not None and not turn else source
        if whole:
            new, raw = whole(first, source), None
        else:
            parts = source.unionByName(send(first))
            if restart == "base":
                parts = parts.unionByName(base)
            new, raw = parts.groupBy(*PAIR).agg(F.sum("s").alias("s")), None
        if normalise != "none":
            new = raw = materialise(new, "raw")
            keys = ["task"]
            if normalise == "component_max":
                new = new.join(pieces.select("task", F.col("concept_id").alias("big_id"), "piece_id"), ["task", "big_id"])
                keys = ["task", "piece_id"]
            top = new.groupBy(*keys).agg(F.max("s").alias("top"))
            new = new.join(F.broadcast(top) if normalise == "max" else top, keys).select(*PAIR, (F.col("s") / F.col("top")).alias("s"))
        new = materialise(new, "scores")
        old, scores = scores, new
        done = settled(scores, old)
        _forget(base, old, raw, source if restart == "mixed" else None)
        if done:
            break
    return scores


def _forget(base: DataFrame, *tables: DataFrame | None) -> None:
    """Delete the tables of a round that is over; the initial scores stay."""
    for df in tables:
        if df is not None and df is not base:
            drop_table(df)


def flood_once(small_rel: DataFrame, big_rel: DataFrame, initial: DataFrame, budget: int | None = None, normalise: str = "max", layout: str = "factored") -> DataFrame:
    """The first round alone, from pairs in the order of their similarity, high to low.

    As a round only adds what the pairs had before it, the order matters where it is cut: with
    ``budget`` only each task's so many best pairs send, and all keep their own scores.
    """
    if budget is None:
        return flood(small_rel, big_rel, initial, 1, None, normalise, layout=layout)
    from pyspark.sql import Window

    best = Window.partitionBy("task").orderBy(F.desc("s"), "small_id", "big_id")
    senders = initial.withColumn("k", F.row_number().over(best)).where(F.col("k") <= budget).drop("k")
    return flood(small_rel, big_rel, initial, 1, None, normalise, layout=layout, senders=materialise(senders, "senders"))
