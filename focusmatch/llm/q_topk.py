"""op4: the five nearest vectors of every fiftieth one, exactly."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm.topk import quantised, top_k
from focusmatch.runtime import materialise


def op4_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five best of every fiftieth vector: see :func:`quantised` for vectors left out and :func:`top_k` for ties and repeats."""
    vectors = materialise(quantised(spark.read.parquet(f"{sf_dir}/embeddings.parquet")), "vectors")
    found = top_k(vectors.where("vec_id % 50 = 0"), vectors, 5)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "score")


ORACLE = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(256 * cast(x as double))) as e
  from embeddings
  where vec_id is not null and embedding is not null
    and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
),
s as (
  select q.vec_id as query_id, c.vec_id, cast(list_dot_product(q.e, c.e) as bigint) as score
  from v q join v c on q.vec_id <> c.vec_id
  where q.vec_id % 50 = 0
),
r as (select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank from s)
select query_id, rank, vec_id, score from r where rank <= 5
"""

QUERIES = {"op4_exact_top_k": op4_exact_top_k}
ORACLES = {"op4_exact_top_k": ORACLE}
