"""op8: a verdict for the url of every page."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch.llm import urls as U

RULES = {"com/en/": "block", "example.com/en/7": "allow", "net/de/": "allow", "example.net/de/8": "block", "org/es/": "block"}


def page_outcomes(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """Outcome of every page whose path ends in the id of a labelled document: bad if of low quality or toxic."""
    path = U.path_of(F.col("url"))
    named = pages.select(U.host_of(F.col("url")).alias("host"), F.try_to_number(F.regexp_extract(path, r"^/[a-z]+/([0-9]{1,18})", 1), F.lit("9" * 18)).cast("long").alias("doc_id"))
    bad = F.greatest(1 - F.col("quality"), "toxic")
    one = labels.groupBy("doc_id").agg(F.max(bad).alias("bad"))
    return named.where("doc_id is not null").join(one, "doc_id").select("host", "bad")


def op8_url_reputation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A verdict for every page: see :func:`focusmatch.llm.urls.judge` for nulls, repeats and hosts without outcomes."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return U.judge(pages, page_outcomes(pages, labels), RULES).select("page_id", "host", "path", "rule", "verdict")


def _level(name: str, above: str, keys: str) -> str:
    """SQL of one level: its cells with the prior mean from above, the prior's weight, and the posterior."""
    source = f"(select {keys}, sum(n) as n, sum(bad) as bad from hosts group by {keys})"
    join = f"cross join {above}" if name == "suffix" else f"join {above}_p using ({keys.rpartition(', ')[0]})"
    return f"""
{name}_c as (select c.*, a.mean from {source} c {join.replace(above, above + ' a', 1) if name == 'suffix' else join.replace(above + '_p', above + '_p a')}),
{name}_s as (
  select sum(n * power(bad / n - mean, 2)) as b, sum(mean * (1 - mean)) as c, sum(n) as pages,
         sum(n * mean * (1 - mean)) as spread, count(*) as k from {name}_c
),
{name}_w as (
  select case when b - c > 0 and pages > k
    then greatest({U.LIGHTEST}, least({U.HEAVIEST}, (spread / pages) * (pages - k) / (b - c) - 1)) else {U.HEAVIEST} end as w from {name}_s
),
{name}_r as (select x.*, (w * mean + bad) / (w + n) as rate, w + n as total from {name}_c x cross join {name}_w),
{name}_p as (select {keys}, rate as mean, rate - {U.BOUND} * sqrt(rate * (1 - rate) / (total + 1)) as low from {name}_r)"""


_BARE = "regexp_replace(host, ':[0-9]*$', '')"
_LAST = f"array_to_string(list_slice(string_split({_BARE}, '.'), -{{}}, -1), '.')"
_IS_TWO = f"{_LAST.format(2)} in (" + ", ".join(f"'{x}'" for x in U.TWO_LABELS) + ")"
_IS_ADDRESS = f"regexp_matches({_BARE}, '^[0-9]{{1,3}}([.][0-9]{{1,3}}){{3}}$')"
_CUT = f"""
    case when {_IS_ADDRESS} then {_BARE} when {_IS_TWO} then {_LAST.format(3)} else {_LAST.format(2)} end as domain,
    case when {_IS_ADDRESS} then '' when {_IS_TWO} then {_LAST.format(2)} else {_LAST.format(1)} end as suffix"""

ORACLE = (
    r"""
with parts as (
  select page_id,
    coalesce(case when url like '%://%' then translate(regexp_extract(url, '^.*?://([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') end, '') as host,
    coalesce(case when url like '%://%' then regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's') end, '') as path
  from pages
),
one as (select doc_id, max(greatest(1 - quality, toxic)) as bad from labels group by doc_id),
known as (
  select host, cast(count(*) as double) as n, cast(sum(bad) as double) as bad
  from parts join one on try_cast(regexp_extract(path, '^/[a-z]+/([0-9]{1,18})', 1) as bigint) = doc_id
  where bad is not null group by host
),
hosts as (select host, n, bad, @cut from known),
top as (select sum(bad) / sum(n) as mean from hosts),""".replace("@cut", _CUT)
    + ",".join([_level("suffix", "top", "suffix"), _level("domain", "suffix", "suffix, domain"), _level("host", "domain", "suffix, domain, host")])
    + ",\nrules(rule, verdict) as (values "
    + ", ".join(f"('{r}', '{v}')" for r, v in RULES.items())
    + f"""),
new as (
  select host, coalesce(d.mean, s.mean, t.mean) as m,
    case when d.mean is not null then h.w / (h.w + 1) when s.mean is not null then h.w / (h.w + 1) * dw.w / (dw.w + 1) else h.w / (h.w + 1) * dw.w / (dw.w + 1) * sw.w / (sw.w + 1) end as keeps
  from (select host, {_CUT} from (select distinct host from parts) where host not in (select host from host_p)) x
  left join domain_p d using (suffix, domain) left join suffix_p s using (suffix) cross join top t cross join host_w h cross join domain_w dw cross join suffix_w sw
),
bounds as (select host, low from host_p union all select host, m - {U.BOUND} * sqrt(m * (1 - m) * (1 - keeps)) from new),
fits as (
  select p.page_id, p.host, p.path, r.rule, r.verdict,
    row_number() over (partition by p.page_id order by length(r.rule) desc) as k
  from parts p join rules r on (p.host = split_part(r.rule, '/', 1) or ends_with(p.host, '.' || split_part(r.rule, '/', 1)))
    and starts_with(p.path, substr(r.rule, strpos(r.rule, '/')))
)
select p.page_id, p.host, p.path, f.rule,
  coalesce(f.verdict, case when h.low > {U.LIMIT} then 'block' else 'allow' end) as verdict
from parts p left join fits f on f.page_id = p.page_id and f.k = 1 left join bounds h on h.host = p.host
"""
)

QUERIES = {"op8_url_reputation": op8_url_reputation}
ORACLES = {"op8_url_reputation": ORACLE}
