"""The experiment's tables and figures over the rebuilt tasks."""

from __future__ import annotations

import time
from collections.abc import Iterable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch import workloads as W
from focusmatch.functions.similarity import gauss
from focusmatch.operators import matchers as M, measures as Q
from focusmatch.operators.graph import profile
from focusmatch.runtime import materialise

PAPER_MATCHERS = ("lexical", "one_pass", "focused_one_pass", "focused_flood")


def _union(frames: Iterable[DataFrame]) -> DataFrame:
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


def run_task(spark: SparkSession, sf_dir: str, name: str, matcher: str = "focused_flood", p: M.Settings = M.Settings(), level: int = 1) -> DataFrame:
    """Matches of one task: ``task, small_id, big_id, score, rank``."""
    task = next(t for t in W.TASKS + W.POOL if t.name == name)
    pair = W.load_pair(spark, sf_dir, task.pair, [task], level)
    return M.MATCHERS[matcher](pair.small, pair.big, p)


def run_pair(pair: W.Pair, matcher: str = "focused_flood", p: M.Settings = M.Settings()) -> DataFrame:
    """Matches of all tasks of a pair in one batch."""
    return M.MATCHERS[matcher](pair.small, pair.big, p)


def report_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Concepts, languages and degree of the large ontologies and of those the tasks are cut from."""
    return _union(profile(o) for pair in W.PAIRS for o in W.big_and_source(spark, sf_dir, pair)).distinct()


def report_tasks(pairs: Iterable[W.Pair]) -> DataFrame:
    return _union(W.task_profile(p) for p in pairs)


def report_focus(pairs: Iterable[W.Pair], p: M.Settings = M.Settings()) -> DataFrame:
    """Focus size and ratio of every task, and the mean of every pair and of all."""
    rows = _union(Q.focus_ratio(M.find_focus(x.small, x.big, p).focus, x.big.concepts.count()).withColumn("pair", F.lit(x.name)) for x in pairs)
    return rows.rollup("pair", "task").agg(F.avg("n_focus").alias("n_focus"), F.avg("ratio").alias("ratio"))


def report_accuracy(pairs: Iterable[W.Pair], p: M.Settings = M.Settings(), names: Iterable[str] = PAPER_MATCHERS) -> DataFrame:
    """``pair, matcher, task, n_found, n_right, n_gold, precision, recall, f1``."""
    return materialise(
        _union(Q.accuracy(materialise(M.MATCHERS[n](x.small, x.big, p), "found"), x.gold).select(F.lit(x.name).alias("pair"), F.lit(n).alias("matcher"), "*") for x in pairs for n in names), "accuracy"
    )


def report_overall(accuracy: DataFrame) -> DataFrame:
    """Precision, recall and F1 of each pair and matcher, tasks weighted by their gold."""
    return Q.overall(accuracy, ["pair", "matcher"])


def report_times(spark: SparkSession, sf_dir: str, pairs: Iterable[str] = W.PAIRS, p: M.Settings = M.Settings()) -> DataFrame:
    """Seconds of steps 1, 2 and 3 of every task on its own, with the share of step 2.

    Each step is forced by writing what it makes; the ontologies are built before.
    """
    rows = []
    for name in pairs:
        big, source = W.big_and_source(spark, sf_dir, name)
        for task in (t for t in W.TASKS if t.pair == name):
            seeds = materialise(W.seeds_of(source, [task]), "seeds")
            small = W.small_batch(source, seeds)
            timer = Q.StepTimer()
            found = timer.run("step1", lambda: materialise(M.lexical_pairs(small, big, p), "pairs"))
            steps = timer.run("step2", lambda: M.find_focus(small, big, p, found))
            timer.run("step3", lambda: M.focused_match(small, big, p, steps=steps))
            s = timer.seconds
            rows.append((name, task.name, s["step1"], s["step2"], s["step3"], sum(s.values())))
    out = spark.createDataFrame(rows, "pair string, task string, step1 double, step2 double, step3 double, total double")
    return out.withColumn("share", F.col("step2") / F.col("total"))


def report_elapsed(pairs: Iterable[W.Pair], p: M.Settings = M.Settings(), names: Iterable[str] = PAPER_MATCHERS) -> dict[tuple[str, str], float]:
    """Seconds of every matcher over a pair's batch of tasks."""
    out = {}
    for x in pairs:
        for n in names:
            began = time.time()
            M.MATCHERS[n](x.small, x.big, p).write.format("noop").mode("overwrite").save()
            out[x.name, n] = time.time() - began
    return out


def gauss_curve(spark: SparkSession, sigmas: Iterable[float], low: float = -4.0, high: float = 4.0, steps: int = 80) -> DataFrame:
    xs = spark.range(steps + 1).select((F.lit(low) + F.col("id") * ((high - low) / steps)).alias("x"))
    return _union(xs.select(F.lit(float(s)).alias("sigma"), "x", gauss(F.col("x"), sigma=s).alias("y")) for s in sigmas)


def sweep(pair: W.Pair, grid: dict[str, list], base: M.Settings = M.Settings(), fine: str = "flood") -> DataFrame:
    """Overall accuracy and focus size for every value of every parameter in ``grid``, one changed at a time."""
    n, rows, shared = pair.big.concepts.count(), [], {}
    for name, values in grid.items():
        for v in values:
            p = replace(base, **{name: v})
            key = (p.alpha, p.scorer, p.lang_policy)  # the costly first step is shared where these agree
            if key not in shared:
                shared[key] = materialise(M.lexical_pairs(pair.small, pair.big, p), "pairs")
            steps = M.find_focus(pair.small, pair.big, p, shared[key])
            found = M.focused_match(pair.small, pair.big, p, fine, steps)
            size = Q.focus_ratio(steps.focus, n).agg(F.avg("n_focus").alias("n_focus"), F.avg("ratio").alias("ratio"))
            score = Q.overall(Q.accuracy(found, pair.gold))
            rows.append(score.crossJoin(F.broadcast(size)).select(F.lit(name).alias("parameter"), F.lit(str(v)).alias("value"), "*"))  # one row each
    return _union(rows)


def choose_settings(spark: SparkSession, sf_dir: str, grid: Iterable[M.Settings], fine: str = "flood") -> list[tuple[M.Settings, float, int]]:
    """Every setting with its F1 over the pool and the pool's gold, best first, earlier ones of the grid before equal later ones.

    Only the pool is looked at: its seeds are of no task, so what is chosen here may be reported on the tasks.
    """
    pairs = [W.load_pair(spark, sf_dir, name, [t for t in W.WIDE_POOL if t.pair == name]) for name in ("wd", "cd")]
    kept, out = {}, []
    for p in grid:
        rows = []
        for x in pairs:
            key = (x.name, p.alpha, p.scorer)
            if key not in kept:
                kept[key] = materialise(M.lexical_pairs(x.small, x.big, p), "pairs")
            focus = (*key, p.beta, p.gamma, p.tau, p.sigma, p.radius, p.influencers)
            if focus not in kept:
                kept[focus] = M.find_focus(x.small, x.big, p, kept[key])
            rows.append(Q.accuracy(M.focused_match(x.small, x.big, p, fine, kept[focus]), x.gold))
        score = Q.overall(_union(rows)).first()
        out.append((p, round(score.f1, 6), sum(x.gold.count() for x in pairs)))
    return sorted(out, key=lambda r: -r[1])


def work_counters(pair: W.Pair, steps: M.Steps) -> DataFrame:
    """One row: pairs a nested comparison would look at, pairs above alpha, and edges of the pair graph with and without the focus."""
    from focusmatch.operators.flooding import pair_graph

    size = lambda df, rel: df.groupBy(*rel).agg(F.count("*").alias("n"))
    small = size(pair.small.relations, ["task", "rel"])
    whole = small.join(size(pair.big.relations, ["rel"]).withColumnRenamed("n", "m"), "rel").agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("edges_without"))
    inside = pair_graph(pair.small.relations, steps.focus_relations).agg(F.count("*").alias("edges_with"))
    both = pair.small.concepts.agg(F.count("*").alias("a")).crossJoin(pair.big.concepts.agg(F.count("*").alias("b"))).select((F.col("a") * F.col("b")).alias("compared"))
    return both.crossJoin(steps.pairs.agg(F.count("*").alias("over_alpha"))).crossJoin(whole).crossJoin(inside)  # one row each
