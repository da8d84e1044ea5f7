"""Graph primitives on relation frames."""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame, functions as F

from focusmatch.model import Ontology
from focusmatch.plans.components import connected_components
from focusmatch.runtime import drop_table, materialise


#: Keys a source has on average, beyond which neighbourhoods are sought once for all keys.
SHARED = 2


def undirected(relations: DataFrame) -> DataFrame:
    """``a, b`` both ways for every related pair, once, without loops."""
    one = relations.where("src <> dst").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    return one.unionByName(one.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()


def average_degree(o: Ontology) -> DataFrame:
    """One row: ``vertices, edges, degree`` with degree = edges / vertices (0 for none)."""
    v, e = o.concepts.agg(F.count("*").alias("vertices")), o.relations.agg(F.count("*").alias("edges"))
    return v.crossJoin(F.broadcast(e)).withColumn("degree", F.when(F.col("vertices") > 0, F.col("edges") / F.col("vertices")).otherwise(0.0))  # one row each


def neighbourhood(edges: DataFrame, radius: int = 2, sources: DataFrame | None = None, targets: DataFrame | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """Pairs at exact distance 1..radius: ``*keys, a, b, dist``.

    ``edges``: undirected ``a, b``.  With ``sources`` (``*keys, a``) only pairs from
    them; with ``targets`` (``*keys, b``) only pairs to them, applied to every hop's
    answer and, at the last hop, before the join, so that the far side of a hub is
    read only where it counts.  An absent pair is farther off.

    Distances do not depend on the keys: where keys share most of their sources
    (counted) every pair is sought once for all of them and dealt out at last.
    """
    keys = list(keys)
    if keys and sources is not None and targets is not None:
        own = sources.select(*keys, "a").distinct()
        n = own.agg(F.count("*").alias("rows"), F.countDistinct("a").alias("nodes")).first()
        if n.rows > SHARED * n.nodes:
            once = neighbourhood(edges, radius, own.select("a").distinct(), targets.select("b").distinct())
            return once.join(sources.select(*keys, "a"), "a").join(targets.select(*keys, "b"), [*keys, "b"], "left_semi").select(*keys, "a", "b", "dist")
    start = sources.select(*keys, "a") if sources is not None else edges.select("a").distinct()
    reach = materialise(start.join(edges, "a").select(*keys, "a", "b").withColumn("dist", F.lit(1)), "hop")
    near = [reach]
    for d in range(2, radius + 1):
        step = edges.select(F.col("a").alias("m"), F.col("b").alias("far"))
        if targets is not None and d == radius:
            wanted = targets.select(*keys, F.col("b").alias("far"))
            step = step.join(wanted, "far")
            far = near[-1].select(*keys, "a", F.col("b").alias("m")).join(step, [*keys, "m"])
        else:
            far = near[-1].select(*keys, "a", F.col("b").alias("m")).join(step, "m")
        far = far.where("a <> far").select(*keys, "a", F.col("far").alias("b")).distinct()
        seen = reduce(DataFrame.unionByName, near).select(*keys, "a", "b")
        near.append(materialise(far.join(seen, [*keys, "a", "b"], "left_anti").withColumn("dist", F.lit(d)), "hop"))
    out = reduce(DataFrame.unionByName, near)
    return out.join(targets.select(*keys, "b"), [*keys, "b"], "left_semi").select(*keys, "a", "b", "dist") if targets is not None else out


def distance(edges: DataFrame, a: str, b: str, cap: int | None = None) -> int | None:
    """Hops of a shortest path, or None if there is none (with ``cap``: none of at most so many hops)."""
    if a == b:
        return 0
    spark = edges.sparkSession
    seen = materialise(spark.createDataFrame([(a,)], "v string"), "front")
    front = seen
    for d in count(1) if cap is None else range(1, cap + 1):
        new = front.join(edges.withColumnRenamed("a", "v"), "v").select(F.col("b").alias("v")).distinct().join(seen, "v", "left_anti")
        front = materialise(new, "front")
        if front.where(F.col("v") == b).limit(1).count():
            return d
        if not front.limit(1).count():
            return None
        old, seen = seen, materialise(seen.unionByName(front), "seen")
        if old is not front:
            drop_table(old) if d > 1 else None
    return None


def induced(relations: DataFrame, keep: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Relations with both ends in ``keep`` (``*keys, concept_id``)."""
    keys = list(keys)
    left = keep.select(*keys, F.col("concept_id").alias("src"))
    right = keep.select(*keys, F.col("concept_id").alias("dst"))
    both = relations.join(left, [*[k for k in keys if k in relations.columns], "src"])
    return both.join(right, [*keys, "dst"]).select(*keys, *[c for c in relations.columns if c not in keys])


def connected_pieces(concepts: DataFrame, relations: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """``*keys, concept_id, piece_id``: maximal connected parts, named after their least concept."""
    keys = list(keys)
    mark: Column = F.concat_ws("\x1f", *keys, "v") if keys else F.col("v")
    ends = relations.select(F.concat_ws("\x1f", *keys, "src").alias("a"), F.concat_ws("\x1f", *keys, "dst").alias("b"))
    found = connected_components(ends)
    nodes = concepts.select(*keys, F.col("concept_id").alias("v")).distinct().withColumn("node", mark)
    return nodes.join(found, "node", "left").select(*keys, F.col("v").alias("concept_id"), F.coalesce(F.substring_index("component", "\x1f", -1), "v").alias("piece_id"))


def piece_degrees(pieces: DataFrame, relations: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """``*keys, piece_id, n_vertices, n_edges, degree`` of every piece; relations are those inside pieces."""
    keys = list(keys)
    v = pieces.groupBy(*keys, "piece_id").agg(F.count("*").alias("n_vertices"))
    e = relations.join(pieces.select(*keys, F.col("concept_id").alias("src"), "piece_id"), [*keys, "src"]).groupBy(*keys, "piece_id").agg(F.count("*").alias("n_edges"))
    both = v.join(e, [*keys, "piece_id"], "left").withColumn("n_edges", F.coalesce("n_edges", F.lit(0)))
    return both.withColumn("degree", F.col("n_edges") / F.col("n_vertices"))


def with_super_and_sub(relations: DataFrame, seeds: DataFrame, depth: int | None = 1, keys: tuple[str, ...] = ()) -> DataFrame:
    """``*keys, concept_id``: the seeds and their super- and sub-concepts along taxonomic relations.

    ``depth`` levels up and down each on its own way; None follows them to the end.
    """
    keys = list(keys)
    tree = relations.where("family = 'taxonomic' and src <> dst").select("src", "dst").distinct()
    ways = {"up": tree.select(F.col("src").alias("v"), F.col("dst").alias("w")), "down": tree.select(F.col("dst").alias("v"), F.col("src").alias("w"))}
    seen = seeds.select(*keys, F.col("concept_id").alias("v")).distinct()
    out = [seen]
    for step in ways.values():
        front, known, level = seen, seen, 0
        while depth is None or level < depth:
            front = front.join(step, "v").select(*keys, F.col("w").alias("v")).distinct()
            level += 1
            if depth is None:
                front = materialise(front.join(known, [*keys, "v"], "left_anti"), "level")
                if not front.limit(1).count():
                    break
                known = materialise(known.unionByName(front), "known")
            out.append(front)
    return reduce(DataFrame.unionByName, out).distinct().withColumnRenamed("v", "concept_id")


def extract_source(o: Ontology, seeds: DataFrame, depth: int | None = 1, keys: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """Concepts and relations of the small ontologies around seeds: ``*keys`` and the columns of each."""
    keep = materialise(with_super_and_sub(o.relations, seeds, depth, keys), "kept")
    return keep.join(o.concepts, "concept_id").select(*keys, *o.concepts.columns), induced(o.relations, keep, keys)


def profile(o: Ontology) -> DataFrame:
    """One row: name, concepts, relations, languages, degree."""
    langs = o.concepts.agg(F.count("*").alias("concepts"), F.concat_ws(",", F.array_sort(F.collect_set("lang"))).alias("langs"))  # few languages
    edges = o.relations.agg(F.count("*").alias("relations"))
    return langs.crossJoin(F.broadcast(edges)).select(
        F.lit(o.name).alias("ontology"), "concepts", "relations", "langs",
        F.round(F.when(F.col("concepts") > 0, F.col("relations") / F.col("concepts")).otherwise(0.0), 6).alias("degree"),
    )
