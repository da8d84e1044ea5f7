"""Ontologies and alignments on disk."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.model import CONCEPTS, RELATIONS, Ontology

_DDL = {"concepts": ", ".join(f"{c} {t}" for c, t in CONCEPTS.items()), "relations": ", ".join(f"{c} {t}" for c, t in RELATIONS.items())}


def read_ontology(spark: SparkSession, path: str, fmt: str = "parquet", name: str = "") -> Ontology:
    """From ``path/concepts`` and ``path/relations`` in parquet, orc, json or csv."""
    read = {k: spark.read.format(fmt).option("header", True).schema(ddl).load(f"{path}/{k}") for k, ddl in _DDL.items()}
    return Ontology.of(read["concepts"], read["relations"], name)


def write_ontology(o: Ontology, path: str, fmt: str = "parquet") -> None:
    writer = o.concepts.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(f"{path}/concepts")
    writer = o.relations.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(f"{path}/relations")


def save_bucketed(o: Ontology, table: str, buckets: int) -> None:
    """Tables whose joins on concept ids need no exchange: concepts by id, relations by source."""
    o.concepts.write.mode("overwrite").bucketBy(buckets, "concept_id").sortBy("concept_id").saveAsTable(f"{table}_concepts")
    o.relations.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(f"{table}_relations")


# fixed values: predicates of the usual vocabularies and the relation they mean
PREDICATES = {"subClassOf": ("narrows", "taxonomic"), "broader": ("narrows", "taxonomic"), "seeAlso": ("related", "associative"), "related": ("related", "associative")}


def read_triples(spark: SparkSession, path: str, name: str = "") -> Ontology:
    """From lines of subject, predicate and object: labels make concepts, known predicates relations; other lines are left out."""
    line = spark.read.text(path).select(F.trim("value").alias("v"))
    parts = line.select(
        F.regexp_extract("v", r"^<([^>]*)>\s+<[^>]*>\s", 1).alias("s"), F.regexp_extract("v", r"^<[^>]*>\s+<(?:[^>]*[/#])?([^>/#]*)>\s", 1).alias("p"),
        F.regexp_extract("v", r"^<[^>]*>\s+<[^>]*>\s+<([^>]*)>", 1).alias("o"), F.regexp_extract("v", r'^<[^>]*>\s+<[^>]*>\s+"((?:[^"\\]|\\.)*)"', 1).alias("text"),
        F.regexp_extract("v", r'"@([A-Za-z-]+)\s*\.?$', 1).alias("lang"),
    ).where("s <> ''")
    concepts = parts.where("p in ('label', 'prefLabel')").select(F.col("s").alias("concept_id"), F.col("text").alias("label"), F.when(F.col("lang") != "", F.col("lang")).alias("lang"))
    edges = parts.where((F.col("o") != "") & F.col("p").isin(*PREDICATES))
    rel, family = (F.create_map(*[F.lit(x) for p, v in PREDICATES.items() for x in (p, v[k])])[F.col("p")] for k in (0, 1))
    return Ontology.of(concepts, edges.select(F.col("s").alias("src"), F.col("o").alias("dst"), rel.alias("rel"), family.alias("family")), name)


def write_alignment(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)
