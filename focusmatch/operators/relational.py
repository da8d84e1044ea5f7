"""Relational operators around the methods that Spark has no single call for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, values: list[str], tie: str) -> DataFrame:
    """``left`` with the ``values`` of the latest right row of the same key that is not later (``right_`` names), nulls if none.

    Both sides are put in one order per key and the last right row is carried along,
    so it takes one shuffle and no range join.  Of equal times the larger ``tie`` is
    the latest.
    """
    carried = F.struct(F.col(at).alias("_at"), *values)
    kept = left.columns
    a = left.select(F.struct(*kept).alias("_row"), F.col(by).alias("_by"), F.col(at).alias("_t"), F.lit(1).alias("_side"), F.col(tie).alias("_tie"), F.lit(None).cast(right.select(carried.alias("x")).schema[0].dataType).alias("_right"))
    b = right.select(F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.col(by).alias("_by"), F.col(at).alias("_t"), F.lit(0).alias("_side"), F.col(tie).alias("_tie"), carried.alias("_right"))
    order = Window.partitionBy("_by").orderBy("_t", "_side", "_tie").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = a.unionByName(b).withColumn("_last", F.last("_right", ignorenulls=True).over(order)).where("_side = 1")
    return rows.select(*[F.col("_row").getField(c).alias(c) for c in kept], F.col("_last._at").alias(f"right_{at}"), *[F.col("_last").getField(v).alias(f"right_{v}") for v in values])


def sessions(events: DataFrame, by: str, at: str, gap_seconds: int) -> DataFrame:
    """``by, started, ended, n``: runs of a key's events with less than the gap between neighbours."""
    w = F.session_window(at, f"{gap_seconds} seconds")
    return events.groupBy(by, w).agg(F.count("*").alias("n"), F.min(at).alias("started"), F.max(at).alias("ended")).select(by, "started", "ended", "n")


def hash_sample(df: DataFrame, key: str, share: float) -> DataFrame:
    """Rows whose key's md5 falls into the share, the same rows in every engine and at every size."""
    return df.where(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 8), 16, 10).cast("long") < int(share * (1 << 32)))


def top_per_key(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    """The k first rows of every key; Spark keeps k rows a key before the shuffle."""
    return df.withColumn("_k", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_k") <= k).drop("_k")


def label_quantiles(pairs: DataFrame, shares: list[float]) -> DataFrame:
    """``share, s``: quantiles of pair similarities, for choosing thresholds on a sample."""
    q = F.percentile_approx("s", shares, 10_000)
    return pairs.agg(q.alias("q")).select(F.explode(F.arrays_zip(F.array(*map(F.lit, shares)).alias("share"), F.col("q").alias("s"))).alias("x")).select("x.share", "x.s")
