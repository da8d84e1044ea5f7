"""Streaming forms: scoring new concepts, event graphs by window, and a focus kept up to date."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.types import StructType

from focusmatch.functions.similarity import edit_similarity_over, fold
from focusmatch.operators.candidates import quantised
from focusmatch.operators.graph import neighbourhood, undirected
from focusmatch.operators.influence import influences, relevance, total_influence
from focusmatch.operators.pairs import BROADCAST_LABELS
from focusmatch.runtime import delete, exists, materialise


def stream_candidates(concepts: DataFrame, small: DataFrame, alpha: float, beta: float) -> DataFrame:
    """Score a stream of concepts (``big_id, label``) against a static small ontology (``task, small_id, label``).

    Stateless: each concept is compared as it comes.  Scores are not normalised, as
    a stream has no largest one (:func:`running_top` keeps the largest so far).  Small sides of up to
    ``BROADCAST_LABELS`` labels go to every task; a larger one is joined as any static table.
    """
    packed = small.groupBy("task").agg(F.collect_list("label").alias("labels"))  # one row a small ontology
    rows = concepts.join(F.broadcast(packed) if small.count() <= BROADCAST_LABELS else packed, F.lit(True))
    scores = F.transform("labels", lambda y: F.coalesce(edit_similarity_over(F.col("label"), y, alpha), F.lit(0.0)))
    total = quantised(F.aggregate(scores, F.lit(0.0), lambda s, v: s + v))
    return rows.select("task", F.col("big_id").alias("concept_id"), total.alias("s")).where(F.col("s") > beta)


def stream_words(texts: DataFrame, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """``big_id, label`` of the words of a stream of texts."""
    words = F.array_distinct(F.filter(F.regexp_extract_all(fold(F.coalesce(F.col(text_col), F.lit(""))), F.lit("[a-z]+"), F.lit(0)), lambda w: F.length(w) >= 3))
    return texts.select(F.coalesce(lang_col, F.lit("und")).alias("lang"), F.explode(words).alias("label")).select(F.concat_ws(":", "lang", "label").alias("big_id"), "label")


def _marked(events: DataFrame, late: str | None) -> DataFrame:
    """Rows later than ``late`` are dropped; None keeps the watermark that the stream has already."""
    return events if late is None else events.withWatermark("ts", late)


def windowed_event_graph(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str | None = "2 hours") -> DataFrame:
    """Event types of one user in one window, as pairs: ``window, user_id, src, dst``."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    kinds = _marked(events, late).groupBy(w, "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("kinds"))  # a handful of types
    pairs = F.flatten(F.transform("kinds", lambda a: F.transform(F.filter("kinds", lambda b: b > a), lambda b: F.struct(a.alias("src"), b.alias("dst")))))
    return kinds.select("window", "user_id", F.explode(pairs).alias("p")).select("window", "user_id", "p.src", "p.dst")


def stream_sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = "1 hour") -> DataFrame:
    """``user_id, started, ended, n`` of sessions as they close."""
    w = F.session_window("ts", gap)
    rows = _marked(events, late).groupBy("user_id", w).agg(F.count("*").alias("n"), F.min("ts").alias("started"), F.max("ts").alias("ended"))
    return rows.select("user_id", "started", "ended", "n")


def deduplicated(events: DataFrame, key: str = "event_id", late: str | None = "1 hour") -> DataFrame:
    """The first row of every key within the watermark."""
    return _marked(events, late).dropDuplicatesWithinWatermark([key])


def running_top(scores: DataFrame) -> DataFrame:
    """``task, top`` whenever a task's largest score so far grows; ``scores``: a stream of ``task, concept_id, s``.

    The state is one number a task, kept by the engine and so through restarts.
    """

    def grow(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else None
        top = max([float(b["s"].max()) for b in batches] + ([before] if before is not None else []))
        if before is None or top > before:
            state.update((top,))
            yield pd.DataFrame({"task": [key[0]], "top": [top]})

    return scores.groupBy("task").applyInPandasWithState(grow, "task string, top double", "top double", "append", "NoTimeout")


def read_stream(spark: SparkSession, path: str, fmt: str = "parquet", schema: StructType | str | None = None, per_batch: int | None = None) -> DataFrame:
    """A folder as a stream of files in the schema given, else that of what it holds; ``fmt`` ``rate`` makes rows of its own."""
    reader = spark.readStream.format(fmt)
    if fmt == "rate":
        return reader.option("rowsPerSecond", per_batch or 1).load()
    if per_batch:
        reader = reader.option("maxFilesPerTrigger", per_batch)
    return reader.schema(schema or spark.read.format(fmt).load(path).schema).load(path)


class FocusKeeper:
    """Scores and relevance of a growing large ontology, in tables under ``folder``.

    A batch of new concepts (``big_id, label``) is scored and put in place of rows of the same id;
    then relevance is taken anew for the concepts that the batch touches, those within
    ``radius`` of it, and for no others.  A batch writes a new version of both tables and then its number,
    so one that is repeated, by a restart as well, changes nothing and one that was cut off is done again.
    """

    def __init__(self, spark: SparkSession, folder: str, small: DataFrame, relations: DataFrame, alpha: float = 0.8, sigma: float = 1.0, radius: int = 2):
        self.spark, self.folder, self.small, self.alpha, self.sigma, self.radius = spark, folder, small, alpha, sigma, radius
        self.edges = materialise(undirected(relations), "edges")

    def version(self) -> int:
        """Number of the last batch that was taken in; -1 before the first."""
        path = f"{self.folder}/done"
        return self.spark.read.parquet(path).agg(F.max("number")).first()[0] if exists(self.spark, path) else -1

    def table(self, name: str, schema: str) -> DataFrame:
        """``scores`` or ``relevance`` after the last batch."""
        at = self.version()
        return self.spark.createDataFrame([], schema) if at < 0 else self.spark.read.parquet(f"{self.folder}/{name}-{at}")

    def scores(self) -> DataFrame:
        return self.table("scores", "task string, concept_id string, s double")

    def relevance(self) -> DataFrame:
        return self.table("relevance", "task string, concept_id string, s double, phi double, r double")

    def take(self, batch: DataFrame, number: int) -> None:
        before = self.version()
        if number <= before or batch.isEmpty():
            return
        ids = batch.select(F.col("big_id").alias("concept_id")).distinct()
        new = materialise(stream_candidates(batch.dropDuplicates(["big_id"]), self.small, self.alpha, 0.0), "new")
        known = self.scores().join(ids, "concept_id", "left_anti")
        self._write(known.select("task", "concept_id", "s").unionByName(new), "scores", number)
        scores = self.spark.read.parquet(f"{self.folder}/scores-{number}")
        # a concept that lost its score touches as well
        touched = ids.select(F.col("concept_id").alias("a")).crossJoin(F.broadcast(self.small.select("task").distinct()))  # one row a small ontology
        round_them = neighbourhood(self.edges, self.radius, touched, None, ("task",)).select("task", F.col("b").alias("a"))
        touched = materialise(touched.unionByName(round_them).distinct(), "touched")
        mine = scores.join(touched.withColumnRenamed("a", "concept_id"), ["task", "concept_id"], "left_semi")
        near = neighbourhood(self.edges, self.radius, touched, scores.select("task", F.col("concept_id").alias("b")), ("task",))
        fresh = relevance(mine, total_influence(influences(scores, near, self.sigma)), False)
        rest = self.relevance().join(touched.withColumnRenamed("a", "concept_id"), ["task", "concept_id"], "left_anti")
        self._write(rest.select("task", "concept_id", "s", "phi", "r").unionByName(fresh), "relevance", number)
        self.spark.createDataFrame([(number,)], "number long").coalesce(1).write.mode("append").parquet(f"{self.folder}/done")
        for name in ("scores", "relevance"):
            if before >= 0:
                delete(self.spark, f"{self.folder}/{name}-{before}")

    def _write(self, df: DataFrame, name: str, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{self.folder}/{name}-{number}")


def keep_focus(concepts: DataFrame, refresh: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Hand every batch of new concepts and its number to ``refresh``, such as :meth:`FocusKeeper.take`, which knows a repeated one by its number."""
    return concepts.writeStream.option("checkpointLocation", checkpoint).foreachBatch(refresh).trigger(availableNow=True).start()
