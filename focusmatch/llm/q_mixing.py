"""op5: how often every document is drawn when sources are mixed by temperature."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm import mixing as M
from focusmatch.runtime import materialise

ENTROPY, REPEATS = 0.97, 4.0


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often every document is drawn: a null source is one of its own, a document without words takes part in its block
    alone, repeated ids share their fate, and no rows give none."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    counted = materialise(docs.select("doc_id", "source", M.word_count(F.col("text")).alias("n_tokens")), "counted")
    return M.draw(counted, M.mixing_plan(counted, entropy=ENTROPY, repeats=REPEATS))


_HALVE = """
bisect(k, low, high) as (
  select 0, cast(0 as double), cast(1 as double)
  union all
  select k + 1,
    case when {holds} = {up} then (low + high) / 2 else low end,
    case when {holds} = {up} then high else (low + high) / 2 end
  from bisect, (select list(share) as p from shares where share > 0) where k < {steps}
)"""
_P = "list_transform(p, lambda x: pow(x, (low + high) / 2))"
_H = f"(ln(list_sum({_P})) - list_sum(list_transform(p, lambda x: pow(x, (low + high) / 2) * (low + high) / 2 * ln(x))) / list_sum({_P}))"
_SEEN = f"(list_max(list_transform(p, lambda x: pow(x, (low + high) / 2) / x)) / list_sum({_P}))"

ORACLE = f"""
with recursive counted as (
  select doc_id, source, cast(coalesce(len(list_filter(regexp_split_to_array(text, '[ \\t\\n\\x0B\\f\\r]+'), lambda w: w <> '')), 0) as bigint) as n_tokens from documents
),
sums as (select source, count(*) as docs, sum(n_tokens) as tokens from counted group by source),
shares as (select *, tokens / (select sum(tokens) from sums) as share from sums),
{_HALVE.format(holds=f"({_H} >= {ENTROPY} * ln(len(p)))", up="true", steps=M.STEPS).replace("bisect", "by_entropy")},
{_HALVE.format(holds=f"({_SEEN} <= {REPEATS})", up="false", steps=M.STEPS).replace("bisect", "by_repeats")},
chosen as (select greatest((select low from by_entropy where k = {M.STEPS}), (select high from by_repeats where k = {M.STEPS})) as t),
powers as (select shares.*, case when share > 0 then pow(share, t) else 0 end as w from shares, chosen),
plan as (
  select source, docs, tokens, greatest(1, least({M.MOST_BLOCKS}, cast(ceil(docs / {M.BLOCK_DOCS}) as bigint))) as blocks,
    cast(floor(round(w / (select sum(w) from powers), {M.PLACES}) * cast((select sum(tokens) from sums) as double)) as bigint) as quota
  from powers
),
keyed as (
  select c.*, md5('d|' || coalesce(cast(doc_id as varchar), '') || '|0') as key, p.blocks,
    case when tokens > 0 then quota // tokens else 0 end as passes, case when tokens > 0 then quota % tokens else 0 end as rest
  from counted c join plan p on c.source is not distinct from p.source
),
placed as (select *, cast(('0x' || key[1:8]) as bigint) % blocks as block from keyed),
blocks as (
  select source, block, sum(n_tokens) as n, any_value(rest) as rest,
    sum(sum(n_tokens)) over (partition by source order by md5('b|' || coalesce(source, '') || '|' || block || '|0'), block rows unbounded preceding) as upto
  from placed group by source, block
),
final as (
  select p.*, b.upto <= b.rest as whole, case when b.upto > b.rest and b.upto - b.n < b.rest then b.rest - b.upto + b.n end as room,
    sum(p.n_tokens) over (partition by p.source, p.block order by p.key, p.n_tokens range unbounded preceding) as so_far
  from placed p join blocks b on p.source is not distinct from b.source and p.block = b.block
)
select doc_id, source, n_tokens, block, md5('b|' || coalesce(source, '') || '|' || block || '|0') as turn, cast(passes + case when room is null then cast(whole as int) else cast(so_far <= room as int) end as integer) as copies from final
"""

QUERIES = {"op5_source_mixing": op5_source_mixing}
ORACLES = {"op5_source_mixing": ORACLE}
