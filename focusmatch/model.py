"""An ontology is a pair of lazy frames: concepts and the relations among them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

CONCEPTS = {"concept_id": "string", "ontology": "string", "label": "string", "lang": "string", "kind": "string", "n": "bigint"}
RELATIONS = {"src": "string", "dst": "string", "rel": "string", "family": "string", "weight": "double"}
FAMILIES = ("taxonomic", "associative")


def _shaped(df: DataFrame, shape: dict[str, str], needed: int) -> DataFrame:
    missing = [c for c in list(shape)[:needed] if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {missing}")
    return df.select(*[(F.col(c) if c in df.columns else F.lit(None)).cast(t).alias(c) for c, t in shape.items()])


@dataclass(frozen=True)
class Ontology:
    """Concepts by id; relations as directed, labelled edges.

    Missing optional columns become nulls and extra ones are dropped, so sources of
    any shape with an id (and src, dst) fit.
    """

    concepts: DataFrame
    relations: DataFrame
    name: str = ""

    @classmethod
    def of(cls, concepts: DataFrame, relations: DataFrame, name: str = "") -> Ontology:
        shaped = _shaped(concepts, CONCEPTS, 1)
        shaped = shaped.withColumn("label", F.coalesce("label", F.lit(""))).withColumn("ontology", F.coalesce("ontology", F.lit(name)))
        edges = _shaped(relations, RELATIONS, 2).where("src is not null and dst is not null")
        edges = edges.withColumn("rel", F.coalesce("rel", F.lit("related"))).withColumn("family", F.coalesce("family", F.lit("associative")))
        return cls(shaped.where("concept_id is not null"), edges.withColumn("weight", F.coalesce("weight", F.lit(1.0))), name)

    @classmethod
    def from_rows(cls, spark: SparkSession, concepts: list[tuple[str, str]], relations: list[tuple[str, str, str]], name: str = "", family: str = "associative") -> Ontology:
        """From (id, label) and (src, dst, rel) rows."""
        return cls.of(
            spark.createDataFrame(concepts, "concept_id string, label string"),
            spark.createDataFrame([(*r, family) for r in relations], "src string, dst string, rel string, family string"),
            name,
        )

    def rolled_up(self, parents: DataFrame) -> Ontology:
        """Relation labels replaced by their parents' (``rel, parent_rel``, at most some hundred rows)."""
        up = self.relations.join(F.broadcast(parents), "rel", "left")
        return Ontology(self.concepts, up.withColumn("rel", F.coalesce("parent_rel", "rel")).select(*RELATIONS), self.name)
