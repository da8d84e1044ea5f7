"""The worked example: two ontologies about cars and travel, with a given similarity matrix."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from focusmatch.model import Ontology
from focusmatch.operators.matchers import Settings, Small

# fixed values: concepts, relations and the matrix of the example
SMALL = ["Automobile", "Manufacturer", "Information", "Model"]
BIG = ["Car", "Manufacturer", "Description", "Model", "City", "Name", "Information"]
SMALL_EDGES = [("Automobile", "Manufacturer"), ("Automobile", "Information"), ("Automobile", "Model")]
BIG_EDGES = [("Car", "Manufacturer"), ("Car", "Description"), ("Car", "Model"), ("City", "Name"), ("City", "Information")]
MATRIX = {
    "Car": (1, 0.27, 0.05, 0.24), "Manufacturer": (0.27, 1, 0.29, 0.31), "Description": (0.05, 0.04, 0.45, 0.19), "Model": (0.37, 0.31, 0.24, 1),
    "City": (0.26, 0.23, 0.23, 0.22), "Name": (0.31, 0.31, 0.26, 0.34), "Information": (0.14, 0.23, 1, 0.24),
}
#: Thresholds of the example; scores are not normalised in it.
SETTINGS = Settings(alpha=0.3, beta=0.4, gamma=0.05, normalise=False, initial="over")


def ontologies(spark: SparkSession, one_label: bool = True) -> tuple[Small, Ontology]:
    """Both ontologies; with ``one_label`` all relations are alike, else each has a label of its own."""
    rel = lambda edges: [(a, b, "related" if one_label else f"has{b}") for a, b in edges]
    big = Ontology.from_rows(spark, [(c, c) for c in BIG], rel(BIG_EDGES), "travel")
    concepts = spark.createDataFrame([("toy", c, c) for c in SMALL], "task string, small_id string, label string")
    relations = spark.createDataFrame([("toy", *r) for r in rel(SMALL_EDGES)], "task string, src string, dst string, rel string")
    return Small(concepts, relations), big


def given_pairs(spark: SparkSession, alpha: float = 0.3) -> DataFrame:
    """The matrix's cells above alpha."""
    rows = [("toy", big, small, float(s)) for big, cells in MATRIX.items() for small, s in zip(SMALL, cells) if s > alpha]
    return spark.createDataFrame(rows, "task string, big_id string, small_id string, s double")
