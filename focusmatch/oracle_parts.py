"""SQL of the parts that the queries' SQL is put together from."""

from __future__ import annotations

from focusmatch.functions.similarity import ACCENTED, PLAIN
from focusmatch.operators.matchers import Settings
from focusmatch.workloads import POOL, SEED_LENGTH, TASKS, Task

P = Settings()


def fold(x: str) -> str:
    return f"replace(translate(lower({x}), '{ACCENTED}', '{PLAIN}'), 'ß', 'ss')"


def lexicon(name: str, source: str, min_count: int, min_docs: int) -> str:
    """CTEs ``{name}_c`` (concepts) and ``{name}_r`` (relations) from ``source`` (doc, lang, text)."""
    n = name
    return f"""
{n}_w as materialized (
  select doc, coalesce(lang, 'und') as lang, list_filter(regexp_extract_all({fold("coalesce(text, '')")}, '[a-z]+'), lambda w: length(w) >= 3) as words from {source}
),
{n}_c as materialized (
  select lang || ':' || word as concept_id, word as label, lang, count(*) as n from (select lang, unnest(words) as word from {n}_w) group by lang, word having count(*) >= {min_count}
),
{n}_up as (
  select c.lang, c.label, arg_max(p.label, length(p.label)) as up from (select lang, label, unnest(range(3, length(label))) as k from {n}_c) c
  join {n}_c p on p.lang = c.lang and p.label = left(c.label, c.k) group by c.lang, c.label
),
{n}_np as (select distinct doc, lang, words[i] as a, words[i + 1] as b from (select doc, lang, words, unnest(range(1, len(words))) as i from {n}_w)),
{n}_pr as (
  select lang || ':' || a as src, lang || ':' || b as dst from {n}_np where a <> b group by lang, a, b having count(*) >= {min_docs}
),
{n}_r as materialized (
  select lang || ':' || label as src, lang || ':' || up as dst, 'narrows' as rel, 'taxonomic' as family from {n}_up
  union all
  select src, dst, 'precedes', 'associative' from {n}_pr where src in (select concept_id from {n}_c) and dst in (select concept_id from {n}_c)
)"""


DOCUMENTS = lexicon("d", "(select doc_id as doc, lang, text from documents)", 2, 3)
_BARE = r"regexp_replace(coalesce(html, ''), '<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'gs')"
_TEXT = rf"regexp_replace(regexp_replace({_BARE}, '<[^>]*>', ' ', 'g'), '&[a-zA-Z]+;', ' ', 'g')"
PAGES = lexicon("p", f"(select page_id as doc, nullif(regexp_extract(coalesce(html, ''), '<html lang=\"([a-z]+)\"', 1), '') as lang, {_TEXT} as text from pages)", 2, 2)

def talk(lexicon_c: str = "d_c") -> str:
    """CTEs ``t_c`` and ``t_r`` of conversations and benchmark items, their languages by the lexicon given."""
    return f"""
t_x as (
  select doc, min(text) as text from (
    select 'c:' || conv_id || ':' || turn || ':' || role as doc, text from conversations union all select 'b:' || item_id, text from benchmark) group by doc
),
t_h as (
  select doc, c.lang, count(*) as n from (select doc, unnest(list_filter(regexp_extract_all({fold("coalesce(text, '')")}, '[a-z]+'), lambda w: length(w) >= 3)) as word from t_x) x
  join {lexicon_c} c on c.label = x.word group by doc, c.lang
),
t_l as (select doc, lang from t_h qualify row_number() over (partition by doc order by n desc, lang) = 1),""" + lexicon("t", "(select t_x.doc, text, lang from t_x left join t_l using (doc))", 1, 2)


TALK = talk()

_w = [
    ("region", "r_regionkey", "r_name", "region", "region"), ("nation", "n_nationkey", "n_name", "nation", "nation"), ("supplier", "s_suppkey", "s_name", "supplier", "supplier"),
    ("customer", "c_custkey", "c_name", "customer", "customer"), ("part", "p_partkey", "p_name", "part", "part"), ("name", "p_name", "p_name", "name", "part"),
    ("noun", "split_part(p_name, ' ', -1)", "split_part(p_name, ' ', -1)", "noun", "part"), ("brand", "p_brand", "p_brand", "brand", "part"), ("type", "p_type", "p_type", "type", "part"),
    ("segment", "c_mktsegment", "c_mktsegment", "segment", "customer"),
]
_e = [
    ("'nation:' || n_nationkey", "'region:' || n_regionkey", "located_in", "taxonomic", "nation"), ("'supplier:' || s_suppkey", "'nation:' || s_nationkey", "located_in", "taxonomic", "supplier"),
    ("'customer:' || c_custkey", "'nation:' || c_nationkey", "located_in", "taxonomic", "customer"), ("'part:' || p_partkey", "'name:' || p_name", "narrows", "taxonomic", "part"),
    ("'name:' || p_name", "'noun:' || split_part(p_name, ' ', -1)", "narrows", "taxonomic", "part"), ("'part:' || p_partkey", "'brand:' || p_brand", "has_brand", "associative", "part"),
    ("'part:' || p_partkey", "'type:' || p_type", "has_type", "associative", "part"), ("'customer:' || c_custkey", "'segment:' || c_mktsegment", "in_segment", "associative", "customer"),
    ("'supplier:' || l_suppkey", "'part:' || l_partkey", "supplies", "associative", "lineitem"),
]
WAREHOUSE = (
    "\nw_c as (" + " union all ".join(f"select distinct '{p}:' || {k} as concept_id, cast({v} as varchar) as label, '{kind}' as kind from {t} where {k} is not null" for p, k, v, kind, t in _w)
    + "),\nw_r as (" + " union all ".join(f"select distinct {a} as src, {b} as dst, '{rel}' as rel, '{fam}' as family from {t} where {a} is not null and {b} is not null" for a, b, rel, fam, t in _e) + ")"
)
_H = "lower(regexp_extract({}, '^[A-Za-z]+://([^/?#:]+)', 1))"
WEB = f"""
h_l as (
  select distinct host, t from (select {_H.format('url')} as host, {_H.format('href')} as t from (select url, unnest(regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1)) as href from pages))
  where host <> '' and t <> '' and host <> t
),
h_h as (select distinct host from (select {_H.format('url')} as host from pages union all select t from h_l) where host <> ''),
h_d as (select host, array_to_string(list_slice(string_split(host, '.'), -2, -1), '.') as domain from h_h),
h_c as (select 'host:' || host as concept_id from h_h union all select distinct 'domain:' || domain from h_d),
h_r as (
  select 'host:' || host as src, 'domain:' || domain as dst, 'narrows' as rel, 'taxonomic' as family from h_d
  union all select 'host:' || host, 'host:' || t, 'links_to', 'associative' from h_l
)"""
EVENTS = """
e_s as (select event_type, lag(event_type) over (partition by user_id order by ts, event_id) as before from events),
e_r as (select before as src, event_type as dst, count(*) as n from e_s where before is not null and before <> event_type group by all)"""


def _slice(name: str) -> str:
    if name == "mix":
        return "true"
    if name == "deep":
        return "n_up >= 3"
    return f"starts_with(label, '{name[5:]}')" if name.startswith("tree:") else f"lang = '{name}'"


_HALF = {"p": "(left(key, 2) <> '00' and left(key, 2) < '80')", "r": "left(key, 2) >= '80'", "t": "left(key, 2) = '00'"}


def small(tasks: list[Task], c: str = "p") -> str:
    """CTEs ``seeds``, ``small_c``, ``small_r`` and ``gold`` of tasks cut from lexicon ``c``."""
    union = " union all ".join(f"select '{t.name}' as task, {t.seeds} as most, concept_id, key from keyed where {_HALF[t.purpose]} and {_slice(t.slice)}" for t in tasks)
    return f"""
nar as (select src as v, dst as w from {c}_r where rel = 'narrows'),
ups as (
  select v, count(*) as n_up from (select v from nar union all select a.v from nar a join nar b on a.w = b.v union all select a.v from nar a join nar b on a.w = b.v join nar x on b.w = x.v) group by v
),
keyed as (select c.*, coalesce(n_up, 0) as n_up, md5(concept_id) as key from {c}_c c left join ups on v = concept_id where length(label) >= {SEED_LENGTH}),
seeds as materialized (select task, concept_id from ({union}) qualify row_number() over (partition by task order by key) <= most),
tax as (select distinct src, dst from {c}_r where family = 'taxonomic' and src <> dst),
kept as materialized (
  select task, concept_id from seeds
  union select task, dst from seeds join tax on src = concept_id
  union select task, src from seeds join tax on dst = concept_id
),
small_c as materialized (
  select task, k.concept_id as small_id, lang,
    case when substr(md5(k.concept_id), 3, 1) in ('0', '1', '2', '3') then left(label, length(label) // 2) || substr(label, length(label) // 2 + 2) else label end as label
  from kept k join {c}_c c on c.concept_id = k.concept_id
),
small_r as materialized (
  select a.task, r.src, r.dst, r.rel from {c}_r r join kept a on a.concept_id = r.src join kept b on b.concept_id = r.dst and a.task = b.task
),
gold as (select task, concept_id as small_id, concept_id as big_id from seeds where concept_id in (select concept_id from d_c))"""


WD, WM, CD = ([t for t in TASKS if t.pair == p] for p in ("wd", "wm", "cd"))
BASE = f"{DOCUMENTS},{PAGES},{small(WD)}"
#: The large ontology of many domains, under the names of the others' large one.
MANY = (
    lexicon("x", "(select doc_id as doc, lang, text from documents)", 1, 3) + "," + talk("x_c") + "," + WAREHOUSE + "," + EVENTS
    + """,
d_c as materialized (
  select concept_id, min(label) as label, min(lang) as lang from (
    select concept_id, label, lang from x_c union all select concept_id, label, lang from t_c union all select concept_id, label, null from w_c
    union all select distinct 'event:' || event_type, event_type, null from events where event_type is not null) group by concept_id
),
d_r as materialized (
  select distinct src, dst, rel, family from (
    select src, dst, rel, family from x_r union all select src, dst, rel, family from t_r union all select src, dst, rel, family from w_r
    union all select 'event:' || src, 'event:' || dst, 'precedes', 'associative' from e_r)
)"""
)
BASES = {"wd": BASE, "wm": f"{MANY},{PAGES},{small(WM)}", "cd": f"{DOCUMENTS},{TALK},{small(CD, 't')}"}
POOL_BASE = f"{DOCUMENTS},{PAGES},{small(POOL)}"

SIM = "1 / (1 + levenshtein(x, y) / greatest(length(x), length(y)))"
PAIRS = f"""
lab as materialized (
  select x, y, {SIM} as s from (select distinct label as x from d_c), (select distinct label as y from small_c)
  where abs(length(x) - length(y)) <= ceil(greatest(length(x), length(y)) * (1 / {P.alpha} - 1)) and {SIM} > {P.alpha}
),
pairs as materialized (
  select task, b.concept_id as big_id, small_id, max(s) as s from lab join small_c m on m.label = y join d_c b on b.label = x group by all
),
raw as (select task, big_id as concept_id, round(sum(s), 9) as s from pairs group by all),
scored as materialized (select task, concept_id, round(s / max(s) over (partition by task), 9) as s from raw),
cand as materialized (select * from scored where s > {P.beta})"""


def near(sources: str = "cand", lenders: str = "scored") -> str:
    return f"""
und as materialized (select src as a, dst as b from d_r where src <> dst union select dst, src from d_r where src <> dst),
hop1 as materialized (select task, a, b from und join {sources} on concept_id = a),
hop2 as materialized (
  select distinct h.task, h.a, u.b from hop1 h join und u on u.a = h.b join {lenders} l on l.task = h.task and l.concept_id = u.b and l.s > 0
  where h.a <> u.b and not exists (select 1 from hop1 g where g.task = h.task and g.a = h.a and g.b = u.b)
),
near as materialized (
  select h.task, h.a, h.b, 1 as dist from hop1 h join {lenders} l on l.task = h.task and l.concept_id = h.b and l.s > 0 union all select task, a, b, 2 from hop2
),
phi as (select n.task, a as i, b as j, s * exp(-dist * dist) as phi from near n join {lenders} l on l.task = n.task and l.concept_id = b),
tot as (select task, i as concept_id, round(sum(phi), 9) as phi from phi group by all),
rel0 as (select c.task, c.concept_id, c.s, coalesce(phi, 0) as phi, round(c.s * coalesce(phi, 0), 9) as r from cand c left join tot using (task, concept_id)),
rel as materialized (select task, concept_id, s, phi, case when max(r) over (partition by task) > 0 then round(r / max(r) over (partition by task), 9) else 0 end as r from rel0)"""


NEAR = near()
FOCUS = f"""
kept_b as materialized (select task, concept_id from rel where r >= {P.gamma}),
inside as materialized (select a.task, d_r.src, d_r.dst, d_r.rel from d_r join kept_b a on a.concept_id = src join kept_b b on b.concept_id = dst and a.task = b.task),
both_w as (select task, src as a, dst as b from inside union select task, dst, src from inside),
reach(task, v, w) as (select task, concept_id, concept_id from kept_b union select r.task, r.v, e.b from reach r join both_w e on e.task = r.task and e.a = r.w),
piece as materialized (select task, v as concept_id, min(w) as piece_id from reach group by all),
pstat as (
  select task, piece_id, count(*) as n_vertices, coalesce(max(e), 0) as n_edges from piece left join (
    select i.task, piece_id, count(*) as e from inside i join piece q on q.task = i.task and q.concept_id = i.src group by all) using (task, piece_id) group by all
),
dsm as (select task, coalesce(max(e), 0) / count(*) as d_small from small_c left join (select task, count(*) as e from small_r group by task) using (task) group by task),
fpiece as (select task, piece_id from pstat join dsm using (task) where round(abs(n_edges / n_vertices - d_small), 9) <= {P.tau}),
focus as materialized (select task, concept_id from piece join fpiece using (task, piece_id)),
focus_r as materialized (select i.* from inside i join focus a on a.task = i.task and a.concept_id = src join focus b on b.task = i.task and b.concept_id = dst)"""

GRAPH = """
pg as materialized (
  select a.task, a.src as src_small, b.src as src_big, rel, a.dst as dst_small, b.dst as dst_big
  from (select distinct * from small_r) a join (select distinct * from focus_r) b using (task, rel)
),
pw as materialized (select *, 1 / count(*) over (partition by task, src_small, src_big) as w from pg),
msg as materialized (
  select task, src_small as fs, src_big as fb, dst_small as small_id, dst_big as big_id, w from pw
  union all select task, dst_small, dst_big, src_small, src_big, w from pw
),
f0 as materialized (select p.task, p.small_id, p.big_id, p.s from pairs p join focus f on f.task = p.task and f.concept_id = p.big_id)"""


#: All pairs of small and focus concepts as the start, whatever their similarity.
GRAPH_ALL = GRAPH[: GRAPH.index("f0 as")] + f"""f0 as materialized (
  select c.task, small_id, f.concept_id as big_id, {SIM} as s from focus f join (select concept_id, label as x from d_c) using (concept_id) join (select task, small_id, label as y from small_c) c on c.task = f.task
)"""


def settled(most: int, eps: float) -> str:
    """CTE ``fx``: the first of ``f1`` to ``f{most}`` that changes by ``eps`` at most, else the last."""
    gaps = " union all ".join(
        f"select {i} as k, max(abs(coalesce(a.s, 0) - coalesce(b.s, 0))) as d from f{i} a full join f{i - 1} b using (task, small_id, big_id)" for i in range(1, most + 1)
    )
    rows = " union all ".join(f"select {i} as k, * from f{i}" for i in range(1, most + 1))
    return f"""
gaps as materialized ({gaps}),
fx as materialized (select task, small_id, big_id, s from ({rows}) where k = (select coalesce(min(k) filter (where d <= {eps}), {most}) from gaps))"""


def rounds(k: int) -> str:
    return "".join(
        f""",
g{i} as (
  select task, small_id, big_id, sum(s) as s from (select * from f{i - 1} union all
    select m.task, m.small_id, m.big_id, f.s * m.w from f{i - 1} f join msg m on m.task = f.task and m.fs = f.small_id and m.fb = f.big_id) group by all
),
f{i} as materialized (select task, small_id, big_id, s / max(s) over (partition by task) as s from g{i})"""
        for i in range(1, k + 1)
    )


#: Sides of the factored form.
SIDES = """
oa as (select task, src as small_id, rel, count(*) as n from (select distinct * from small_r) group by all),
ob as (select src as big_id, rel, count(*) as n from (select distinct src, dst, rel from d_r) group by all),
sr as (select distinct task, src, dst, rel from small_r),
br as (select distinct src, dst, rel from d_r)"""


def wide(k: int, source: str = "pairs") -> str:
    """CTEs of a round over the whole large ontology, without pair edges: ``w{k}`` from ``source``."""
    return f"""
outs{k} as (select task, small_id, big_id, sum(oa.n * ob.n) as n from (select distinct task, small_id, big_id from {source}) join oa using (task, small_id) join ob using (big_id, rel) group by all),
fwd{k} as (
  select p.task, sr.dst as small_id, br.dst as big_id, sum(p.s / o.n) as s from {source} p join outs{k} o using (task, small_id, big_id)
  join sr on sr.task = p.task and sr.src = p.small_id join br on br.src = p.big_id and br.rel = sr.rel group by all
),
bck0{k} as materialized (
  select p.task, sr.src as small_id, br.src as big_id, sum(p.s) as s from {source} p
  join sr on sr.task = p.task and sr.dst = p.small_id join br on br.dst = p.big_id and br.rel = sr.rel group by all
),
bck{k} as (
  select b.task, b.small_id, b.big_id, b.s / o.n as s from bck0{k} b join (
    select task, small_id, big_id, sum(oa.n * ob.n) as n from (select distinct task, small_id, big_id from bck0{k}) join oa using (task, small_id) join ob using (big_id, rel) group by all
  ) o using (task, small_id, big_id)
),
wide0{k} as (select task, small_id, big_id, sum(s) as s from (select task, small_id, big_id, s from {source} union all select * from fwd{k} union all select * from bck{k}) group by all),
w{k} as materialized (select task, small_id, big_id, s / max(s) over (partition by task) as s from wide0{k})"""


WIDE = f"{SIDES},{wide(1)},\nwide as (select * from w1)"


def ranked(source: str, name: str = "m") -> str:
    return f"""
{name}_k as (select task, small_id, big_id, round(s, 9) as score from {source}),
{name} as materialized (select *, cast(row_number() over (partition by task, small_id order by score desc, big_id) as integer) as rank from {name}_k)"""


def accuracy(source: str, name: str = "acc") -> str:
    return f"""
{name}_f as (select distinct task, small_id, big_id from {source} semi join (select distinct task, small_id from gold) using (task, small_id)),
{name}_g as (select task, count(*) as n_gold from (select distinct * from gold) group by task),
{name}_n as (select task, count(*) as n_found, count(g.big_id) as n_right from {name}_f f left join (select distinct * from gold) g using (task, small_id, big_id) group by task),
{name} as materialized (
  select task, coalesce(n_found, 0) as n_found, coalesce(n_right, 0) as n_right, n_gold,
    case when coalesce(n_found, 0) > 0 then n_right / n_found else 0.0 end as precision, coalesce(n_right, 0) / n_gold as recall
  from {name}_g left join {name}_n using (task)
)"""


F1 = "case when precision > 0 and recall > 0 then 2 / (1 / recall + 1 / precision) else 0.0 end"


def damped_rounds(k: int, damping: float) -> str:
    return "".join(
        f""",
d{i} as (
  select m.task, m.small_id, m.big_id, sum(f.s * m.w) as s from f{i - 1} f join msg m on m.task = f.task and m.fs = f.small_id and m.fb = f.big_id group by all
),
f{i} as materialized (
  select task, small_id, big_id, sum(s) as s from (select * from f0 union all
    select task, small_id, big_id, s / max(s) over (partition by task) * {damping} from d{i}) group by all
)"""
        for i in range(1, k + 1)
    )


#: The focus where nothing is cut: all candidates.
OPEN_FOCUS = """
focus as materialized (select task, concept_id from cand),
focus_r as materialized (select a.task, d_r.src, d_r.dst, d_r.rel from d_r join focus a on a.concept_id = src join focus b on b.concept_id = dst and a.task = b.task)"""
