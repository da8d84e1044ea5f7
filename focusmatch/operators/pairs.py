"""Similarity of every large-side label with every small-side label, above a threshold.

Frames: ``big`` has ``big_id, label``; ``small`` has ``task, small_id, label``; the
answer ``task, big_id, small_id, s`` holds the pairs with s > alpha.  Several rows
of one concept are its labels (languages, names): the best pair of labels counts.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from focusmatch.functions.similarity import SCORERS, allowed_operations, blend, edit_similarity, edit_similarity_over
from focusmatch.operators.tree import tree_similarity
from focusmatch.operators.walk import walk
from focusmatch.runtime import materialise

#: Most distinct small-side labels that are broadcast.
BROADCAST_LABELS = 50_000
#: Small labels that share a part of a label on average, beyond which pairs are found along a prefix tree.
CROWDED = 64
#: Most concepts of the large side that are broadcast to their labels' pairs.
FEW_CONCEPTS = 500_000


def distinct_labels(df: DataFrame, name: str) -> DataFrame:
    return df.where("label is not null").select(F.col("label").alias(name)).distinct()


def label_pairs(big: DataFrame, small: DataFrame, alpha: float, scorer: str | Callable[[Column, Column], Column] = "edit", strategy: str = "auto") -> DataFrame:
    """``big_label, small_label, s`` with s > alpha, over distinct labels of both sides.

    ``parts``: both sides meet by equal parts of labels, for edit similarity above a
    threshold that rules pairs out.  ``walk``: large labels go down the prefix tree of
    the small ones, for the same similarity.  ``nested``: every pair is looked at.  ``auto``
    takes parts where it can, and the walk where parts are shared by many small labels.  Small labels are counted: up to ``BROADCAST_LABELS``
    they, or their parts, go to every task and the large side is not shuffled.
    Beyond that ``parts`` shuffles both sides by part, and ``nested`` sends the small
    labels tile after tile, each of so many at most.
    """
    b, s = distinct_labels(big, "big_label"), materialise(distinct_labels(small, "small_label"), "labels")
    edit = scorer in ("edit", "complement")
    form = "reciprocal" if scorer == "edit" else "complement"
    ruled = edit and alpha > (0.5 if form == "reciprocal" else 0)
    n = s.count()
    few = n <= BROADCAST_LABELS
    if strategy == "auto":
        strategy = ("walk" if CROWDED < n <= BROADCAST_LABELS and _crowd(s, alpha, form) > CROWDED else "parts") if ruled else "nested"
    if strategy == "walk":
        return _by_walk(b, s, alpha, form)
    if strategy == "parts":
        both = _by_parts(b, s, alpha, form, few)
    else:
        meets = _near(alpha, form) if ruled else F.lit(True)
        tiles = max(1, -(-n // max(1, BROADCAST_LABELS // 2)))  # a hash deals them evenly enough for half to stay below the whole
        mine = lambda k: s if tiles == 1 or few else s.where(F.pmod(F.xxhash64("small_label"), F.lit(tiles)) == k)
        both = reduce(DataFrame.unionByName, [b.join(F.broadcast(mine(k)), meets) for k in range(1 if few else tiles)])
    score = edit_similarity_over(F.col("big_label"), F.col("small_label"), alpha, form) if edit else (SCORERS[scorer] if isinstance(scorer, str) else scorer)(F.col("big_label"), F.col("small_label"))
    found = both.select("big_label", "small_label", score.cast("double").alias("s")).where(F.col("s") > alpha)
    return found.distinct() if strategy == "parts" else found


def _near(alpha: float, form: str) -> Column:
    """Lengths at which the similarity can exceed alpha at all."""
    a, b = F.length("big_label"), F.length("small_label")
    return F.abs(a - b) <= allowed_operations(alpha, F.greatest(a, b), form)


def _by_walk(b: DataFrame, s: DataFrame, alpha: float, form: str) -> DataFrame:
    """All pairs above alpha, each once, with their operations."""
    labels = sorted(r.small_label for r in s.collect())  # few
    share = 1 / alpha - 1 if form == "reciprocal" else 1 - alpha
    dealt = b.repartition(int(b.sparkSession.conf.get("spark.sql.shuffle.partitions")), "big_label")
    met = dealt.mapInArrow(lambda batches: walk(batches, labels, share), "big_label string, small_label string, ops int")
    longest = F.greatest(F.length("big_label"), F.length("small_label"))
    d = F.when(longest == 0, F.lit(0.0)).otherwise(F.col("ops") / longest)
    return met.select("big_label", "small_label", "ops", (1 / (1 + d) if form == "reciprocal" else 1 - d).alias("s")).where(F.col("s") > alpha)


def _crowd(s: DataFrame, alpha: float, form: str) -> float:
    """Mean number of small labels that a part of a small label belongs to."""
    n = _parts(s, None, alpha, form)[0].groupBy("ls", "lb", "i", "part").agg(F.count("*").alias("n"))
    return n.agg(F.sum(F.col("n") * F.col("n")) / F.sum("n")).first()[0] or 0.0


def _by_parts(b: DataFrame, s: DataFrame, alpha: float, form: str, few: bool) -> DataFrame:
    """Candidates by equal parts, met on both sides."""
    small_parts, short, big_parts, long = _parts(s, b, alpha, form)
    if few:
        small_parts, short = F.broadcast(small_parts), F.broadcast(short)
    met = big_parts.join(small_parts, ["ls", "lb", "i", "part"]).select("big_label", "small_label")
    return met.unionByName(long.join(short, ["ls", "lb"]).select("big_label", "small_label"))


def _parts(s: DataFrame, b: DataFrame | None, alpha: float, form: str) -> tuple:
    """Equal parts of small labels, small labels too short for them, and (None without ``b``) the same of large ones: with k operations one of k + 1 even parts of the small label is whole in the large one.

    A part may be shifted by k places at most, so the large label gives its
    substrings of the part's length near the part's place.  The parts are cut for
    the k that the larger of both lengths allows, for every length within reach.
    Labels too short to be cut so meet by length alone.
    """
    share = 1 / alpha - 1 if form == "reciprocal" else 1 - alpha

    def with_lengths(df: DataFrame, label: str, own: str, other: str) -> DataFrame:
        n = F.col(own)
        reach = F.sequence(F.floor(n * (1 - min(share, 1))).cast("int"), F.ceil(n / (1 - share) if share < 1 else n * 2).cast("int") + 1)
        rows = df.withColumn(own, F.length(label)).withColumn(other, F.explode(reach)).where(F.col(other) >= 0)
        rows = rows.withColumn("k", F.greatest(allowed_operations(alpha, F.greatest("ls", "lb"), form), F.lit(0)))
        return rows.where(F.abs(F.col("ls") - F.col("lb")) <= F.col("k"))

    small = with_lengths(s, "small_label", "ls", "lb")
    edge = lambda i: F.floor(i * F.col("ls") / (F.col("k") + 1)).cast("int")
    cut = F.col("ls") >= F.col("k") + 1
    size = edge(F.col("i") + 1) - edge(F.col("i"))
    small_parts = small.where(cut).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("k")))).withColumn("part", F.substr("small_label", edge(F.col("i")) + 1, size))
    small_parts, short = small_parts.select("small_label", "ls", "lb", "i", "part"), small.where(~cut).select("small_label", "ls", "lb")
    if b is None:
        return small_parts, short, None, None
    big = with_lengths(b, "big_label", "lb", "ls")
    big_parts = big.where(cut).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("k"))))
    big_parts = big_parts.withColumn("at", F.explode(F.sequence(edge(F.col("i")) - F.col("k"), edge(F.col("i")) + F.col("k")))).where("at >= 0 and at < lb")
    big_parts = big_parts.withColumn("part", F.substr("big_label", F.col("at") + 1, size)).select("big_label", "ls", "lb", "i", "part")
    return small_parts, short, big_parts, big.where(~cut).select("big_label", "ls", "lb")


def pair_similarity(big: DataFrame, small: DataFrame, alpha: float, scorer: str | Callable = "edit", lang_policy: str = "any", strategy: str = "auto") -> DataFrame:
    """``task, big_id, small_id, s`` with s > alpha; ``lang_policy`` ``same`` compares labels of one language only (nulls never)."""
    pairs = label_pairs(big, small, alpha, scorer, strategy)
    lang = ["lang"] if lang_policy == "same" else []
    left = big.select("big_id", F.col("label").alias("big_label"), *lang)
    right = small.select("task", "small_id", F.col("label").alias("small_label"), *lang)
    if "ops" in pairs.columns:  # of a walk, so there are many: few concepts go to them, and none is merged that has one label
        n = [x.agg(F.count("*").alias("rows"), F.countDistinct(*keys).alias("concepts")).first() for x, keys in ((left, ["big_id"]), (right, ["task", "small_id"]))]
        right, left = (F.broadcast(x) if k.rows <= most else x for x, k, most in ((right, n[1], BROADCAST_LABELS), (left, n[0], FEW_CONCEPTS)))
        if all(k.rows == k.concepts for k in n):
            return pairs.join(right, "small_label").join(left, ["big_label", *lang]).select("task", "big_id", "small_id", "s")
    found = pairs.join(right, "small_label").join(left, ["big_label", *lang])
    return found.groupBy("task", "big_id", "small_id").agg(F.max("s").alias("s"))


#: Similarities down to which best pairs are sought, one after the other, for labels that have none yet.
STEPS = (1.0, 0.93)


def best_pairs(big: DataFrame, small: DataFrame, alpha: float, scorer: str | Callable = "edit", lang_policy: str = "any", places: int = 9) -> DataFrame:
    """Of :func:`pair_similarity` each small concept's best: ``task, small_id, big_id, score``, rounded; ties go to the smaller id.

    Concepts of one label are alike to all others, so labels are compared and only the least id of
    each large-side label is carried.  With edit similarity equal labels meet first, then those
    of few operations; what has its best above such a step cannot get a better one below it.
    """
    lang = ["lang"] if lang_policy == "same" else []
    least = big.where("label is not null").groupBy(F.col("label").alias("big_label"), *lang).agg(F.min("big_id").alias("big_id"))
    least = materialise(least, "least")
    labels = small.where("label is not null").select(F.col("label").alias("small_label"), *lang).distinct()
    left, done = materialise(labels, "labels"), []
    steps = [x for x in STEPS if x > alpha] if scorer == "edit" else []
    for step in [*steps, alpha]:
        if step == 1:
            pairs = left.select(F.col("small_label").alias("big_label"), "small_label", F.lit(1.0).alias("s")).distinct()
        else:
            pairs = label_pairs(least.withColumnRenamed("big_label", "label"), left.withColumnRenamed("small_label", "label"), step, scorer)
        met = pairs.join(least, "big_label") if not lang else pairs.join(least, "big_label").join(left, ["small_label", *lang])
        best = met.groupBy("small_label", *lang).agg(F.min(F.struct((-F.round("s", places)).alias("s"), "big_id")).alias("best"))
        if step > alpha:  # nothing that was not met comes as near, rounding included
            best = best.where(-F.col("best.s") > (0.5 if step == 1 else step + 10.0**-8))
        best = materialise(best, "best")
        done.append(best)
        if step > alpha:
            keys = F.col("small_label").eqNullSafe(F.col("known"))
            known = best.select(F.col("small_label").alias("known"), *[F.col(c).alias("known_" + c) for c in lang])
            for c in lang:
                keys = keys & F.col(c).eqNullSafe(F.col("known_" + c))
            left = materialise(left.join(known, keys, "left_anti"), "labels")
    best = reduce(DataFrame.unionByName, done)
    rows = small.select("task", "small_id", F.col("label").alias("small_label"), *lang).join(best, ["small_label", *lang])
    rows = rows.groupBy("task", "small_id").agg(F.min("best").alias("best"))
    return rows.select("task", "small_id", F.col("best.big_id").alias("big_id"), (-F.col("best.s")).alias("score"))


def focus_similarity(focus: DataFrame, small: DataFrame, scorer: str | Callable = "edit") -> DataFrame:
    """All pairs of a task's small and focus concepts, whatever their similarity: ``task, big_id, small_id, s``.

    ``focus``: ``task, big_id, label``.  Both sides are small after the focus is
    cut, and they meet by task.
    """
    score = SCORERS[scorer] if isinstance(scorer, str) else scorer
    left = focus.select("task", "big_id", F.col("label").alias("x"))
    both = left.join(small.select("task", "small_id", F.col("label").alias("y")), "task")
    s = (edit_similarity if scorer == "edit" else score)(F.col("x"), F.col("y"))
    return both.groupBy("task", "big_id", "small_id").agg(F.max(s).alias("s"))


def tree_pairs(big: DataFrame, small: DataFrame, tree: DataFrame, alpha: float, blended: bool = False) -> DataFrame:
    """``task, big_id, small_id, s`` with s > alpha by similarity over a word tree (``node, parent, word``).

    A label stands for the nodes that bear its word; of several the best pair counts.  With
    ``blended`` the edit similarity takes part, and alone where a label has no node.  Pairs are
    looked at all, so this is for labels of a counted number.
    """
    b, s = distinct_labels(big, "big_label"), materialise(distinct_labels(small, "small_label"), "labels")
    if s.count() > BROADCAST_LABELS:
        raise ValueError("a word tree compares every pair of labels, and the small side has too many")
    both = materialise(b.join(F.broadcast(s), F.lit(True)), "both")
    words = tree.where("word is not null").select("node", "word").distinct()
    nodes = both.join(words.select(F.col("word").alias("big_label"), F.col("node").alias("x")), "big_label").join(words.select(F.col("word").alias("small_label"), F.col("node").alias("y")), "small_label")
    found = tree_similarity(nodes.select("x", "y").distinct(), tree.select("node", "parent"))
    best = nodes.join(found, ["x", "y"]).groupBy("big_label", "small_label").agg(F.max("tree_sim").alias("t"))
    if blended:
        best = both.join(best, ["big_label", "small_label"], "left").withColumn("t", blend(edit_similarity(F.col("big_label"), F.col("small_label")), F.col("t")))
    best = best.where(F.col("t") > alpha)
    rows = best.join(small.select("task", "small_id", F.col("label").alias("small_label")), "small_label").join(big.select("big_id", F.col("label").alias("big_label")), "big_label")
    return rows.groupBy("task", "big_id", "small_id").agg(F.max("t").alias("s"))
