"""The experiment's 25 tasks rebuilt on the given tables, in three pairs of ontologies.

A task's small ontology is cut out around seeds and its labels are misspelt here
and there; its gold is the identity of the concepts, where the large one has them.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql import Window

from focusmatch.model import Ontology
from focusmatch.operators.graph import extract_source, induced
from focusmatch.operators.matchers import Small
from focusmatch.runtime import materialise
from focusmatch.sources import builders as B

#: Shortest label of a seed.
SEED_LENGTH = 6


@dataclass(frozen=True)
class Task:
    name: str
    seeds: int
    slice: str

    @property
    def pair(self) -> str:
        return self.name.split("_")[0]

    @property
    def purpose(self) -> str:
        return self.name.split("_")[1]


# fixed values: seeds of each task are the matches of its counterpart
TASKS = [
    Task(*x)
    for x in [
        ("wd_p_de", 14, "de"), ("wd_p_es", 23, "es"), ("wd_p_mix", 28, "mix"), ("wd_p_deep", 21, "deep"), ("wd_p_fr", 35, "fr"), ("wd_p_en", 21, "en"), ("wd_r_en", 61, "en"), ("wd_r_es", 87, "es"),
        ("wm_p_de", 30, "de"), ("wm_p_es", 17, "es"), ("wm_p_mix", 29, "mix"), ("wm_p_deep", 15, "deep"), ("wm_p_fr", 23, "fr"), ("wm_p_en", 30, "en"), ("wm_r_en", 61, "en"), ("wm_r_es", 77, "es"),
        ("cd_p_de", 141, "de"), ("cd_p_es", 58, "es"), ("cd_p_mix", 231, "mix"), ("cd_p_deep", 10, "deep"), ("cd_r_tree1", 10, "tree:the"), ("cd_r_tree2", 24, "tree:and"), ("cd_r_tree3", 38, "tree:que"), ("cd_r_fr", 62, "fr"), ("cd_r_es", 58, "es"),
    ]
]
PAIRS = ("wd", "wm", "cd")
#: Seeds for choosing thresholds; no task has them.
POOL = [Task("wd_t_de", 6, "de"), Task("wd_t_fr", 7, "fr"), Task("wd_t_en", 15, "en")]
#: The same pool as a whole, for two pairs: all seeds that no task may have, by language.
WIDE_POOL = [Task(f"{pair}_t_{lang}", 1000, lang) for pair in ("wd", "cd") for lang in ("de", "en", "es", "fr")]


def tables(spark: SparkSession, sf_dir: str, *names: str) -> list[DataFrame]:
    return [spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names]


def big_and_source(spark: SparkSession, sf_dir: str, pair: str) -> tuple[Ontology, Ontology]:
    """The large ontology of a pair and the one its small ontologies are cut from."""
    documents, pages, conversations, benchmark = tables(spark, sf_dir, "documents", "pages", "conversations", "benchmark")
    if pair == "wd":
        return B.documents_lexicon(documents), B.pages_lexicon(pages)
    if pair == "cd":
        big = B.documents_lexicon(documents)
        return big, B.talk_lexicon(conversations, benchmark, big)
    return many(spark, sf_dir, B.documents_lexicon(documents, 1)), B.pages_lexicon(pages)


def many(spark: SparkSession, sf_dir: str, every: Ontology) -> Ontology:
    """The large ontology of many domains: ``every`` word of the documents, talk, warehouse and events."""
    names = ("region", "nation", "supplier", "customer", "part", "lineitem")
    warehouse = B.warehouse_ontology(dict(zip(names, tables(spark, sf_dir, *names))))
    talk = B.talk_lexicon(*tables(spark, sf_dir, "conversations", "benchmark"), every)
    big = B.union_ontology("many", every, talk, warehouse, B.event_ontology(tables(spark, sf_dir, "events")[0]))
    return Ontology(materialise(big.concepts, "many"), materialise(big.relations, "many"), "many")


def _in_slice(name: str) -> Column:
    if name == "mix":
        return F.lit(True)
    if name == "deep":
        return F.col("n_up") >= 3
    if name.startswith("tree:"):
        return F.col("label").startswith(name[5:])
    return F.col("lang") == name


def seeds_of(source: Ontology, tasks: list[Task]) -> DataFrame:
    """``task, concept_id``: the first by md5 of the eligible concepts; all, where a slice has fewer.

    ``p`` and ``r`` tasks draw from different halves of the hashes, the pool from a part of its own.
    """
    up = prefix_ancestors(source)
    rows = source.concepts.where(F.length("label") >= SEED_LENGTH).join(up, "concept_id", "left").na.fill(0, ["n_up"]).withColumn("key", F.md5("concept_id"))
    head = F.substring("key", 1, 2)
    halves = {"p": (head != "00") & (head < "80"), "r": head >= "80", "t": head == "00"}
    # a row can be a seed of several tasks, so it lists them
    listed = F.array_compact(F.array(*[F.when(halves[t.purpose] & _in_slice(t.slice), F.struct(F.lit(t.name).alias("task"), F.lit(t.seeds).alias("most"))) for t in tasks]))
    rows = rows.select("concept_id", "key", F.explode(listed).alias("t")).select("concept_id", "key", "t.task", "t.most")
    order = Window.partitionBy("task").orderBy("key")
    # a literal limit lets Spark keep so many rows a task before it shuffles and sorts
    return rows.withColumn("k", F.row_number().over(order)).where(F.col("k") <= max(t.seeds for t in tasks)).where("k <= most").select("task", "concept_id")


def prefix_ancestors(o: Ontology) -> DataFrame:
    """``concept_id, n_up``: how many ancestors a word has along ``narrows``, counted to three."""
    up = materialise(o.relations.where("rel = 'narrows'").select(F.col("src").alias("v"), F.col("dst").alias("w")), "up")
    level, found = up.select(F.col("v").alias("concept_id"), "w"), []
    for _ in range(3):
        found.append(level.select("concept_id"))
        level = level.join(up.select(F.col("v").alias("w"), F.col("w").alias("next")), "w").select("concept_id", F.col("next").alias("w"))
    return reduce(DataFrame.unionByName, found).groupBy("concept_id").agg(F.count("*").cast("int").alias("n_up"))


def small_batch(source: Ontology, seeds: DataFrame, level: int = 1) -> Small:
    """The tasks' small ontologies, misspelt at ``level``; 3 is level 1 with labels exchanged as well."""
    concepts, relations = extract_source(source, seeds, 1, ("task",))
    concepts = concepts.select("task", F.col("concept_id").alias("small_id"), B.perturbed(F.col("concept_id"), F.col("label"), min(level, 2) if level != 3 else 1).alias("label"), "lang")
    if level == 3:
        concepts = B.exchanged(concepts)
    return Small(materialise(concepts, "small"), materialise(relations.select("task", "src", "dst", "rel"), "small_rel"))


def gold_of(seeds: DataFrame, big: Ontology) -> DataFrame:
    """``task, small_id, big_id``: seeds that the large ontology has."""
    return seeds.join(big.concepts.select("concept_id"), "concept_id", "left_semi").select("task", F.col("concept_id").alias("small_id"), F.col("concept_id").alias("big_id"))


@dataclass
class Pair:
    name: str
    big: Ontology
    source: Ontology
    seeds: DataFrame
    small: Small
    gold: DataFrame


def load_pair(spark: SparkSession, sf_dir: str, pair: str, tasks: list[Task] | None = None, level: int = 1) -> Pair:
    """All tasks of a pair at once: one scan of the large ontology serves them all."""
    chosen = tasks if tasks is not None else [t for t in TASKS if t.pair == pair]
    big, source = big_and_source(spark, sf_dir, pair)
    seeds = materialise(seeds_of(source, chosen), "seeds")
    return Pair(pair, big, source, seeds, small_batch(source, seeds, level), materialise(gold_of(seeds, big), "gold"))


def warehouse_tasks(spark: SparkSession, sf_dir: str, level: int = 1) -> Pair:
    """Tasks on the star schema: ``wh_region_<k>`` (a region, its nations and their suppliers) and ``wh_parts`` (the nouns and names of parts).

    Labels like those of suppliers differ by a digit, so spelling tells little; the gold is the identity of the concepts.
    """
    names = ("region", "nation", "supplier", "customer", "part", "lineitem")
    whole = B.warehouse_ontology(dict(zip(names, tables(spark, sf_dir, *names))))
    big = Ontology(materialise(whole.concepts, "warehouse"), materialise(whole.relations, "warehouse"), "warehouse")
    down = big.relations.where("rel in ('located_in', 'narrows')").select(F.col("src").alias("v"), F.col("dst").alias("w"))
    regions = big.concepts.where("kind = 'region'").select(F.concat(F.lit("wh_"), F.replace("concept_id", F.lit(":"), F.lit("_"))).alias("task"), "concept_id")
    nations = regions.join(down, F.col("concept_id") == F.col("w")).select("task", F.col("v").alias("concept_id"))
    suppliers = nations.join(down.where("startswith(v, 'supplier:')"), F.col("concept_id") == F.col("w")).select("task", F.col("v").alias("concept_id"))
    parts = big.concepts.where("kind in ('noun', 'name')").select(F.lit("wh_parts").alias("task"), "concept_id")
    kept = materialise(reduce(DataFrame.unionByName, [regions, nations, suppliers, parts]), "kept")
    concepts = kept.join(big.concepts, "concept_id").select("task", F.col("concept_id").alias("small_id"), B.perturbed(F.col("concept_id"), F.col("label"), level).alias("label"), "lang")
    inside = induced(big.relations, kept, ("task",))
    small = Small(materialise(concepts, "small"), materialise(inside.select("task", "src", "dst", "rel"), "small_rel"))
    return Pair("wh", big, big, kept, small, kept.select("task", F.col("concept_id").alias("small_id"), F.col("concept_id").alias("big_id")))


def task_profile(pair: Pair) -> DataFrame:
    """``task, n_matches, n_concepts, n_relations, degree`` of every small ontology."""
    v = pair.small.concepts.groupBy("task").agg(F.count("*").alias("n_concepts"))
    e = pair.small.relations.groupBy("task").agg(F.count("*").alias("n_relations"))
    g = pair.gold.groupBy("task").agg(F.count("*").alias("n_matches"))
    rows = v.join(e, "task", "left").join(g, "task", "left").na.fill(0)
    return rows.select("task", "n_matches", "n_concepts", "n_relations", (F.col("n_relations") / F.col("n_concepts")).alias("degree"))


def prefix_tree(o: Ontology) -> DataFrame:
    """``node, parent``: the prefix tree of a lexicon with a root of its own."""
    up = o.relations.where("rel = 'narrows'").select(F.col("src").alias("concept_id"), F.col("dst").alias("parent"))
    rows = o.concepts.select("concept_id").join(up, "concept_id", "left").select(F.col("concept_id").alias("node"), F.coalesce("parent", F.lit("root")).alias("parent"))
    return rows.unionByName(rows.sparkSession.createDataFrame([("root", None)], "node string, parent string"))


__all__ = ["PAIRS", "POOL", "TASKS", "Pair", "Task", "load_pair", "prefix_tree", "seeds_of", "small_batch", "task_profile"]
