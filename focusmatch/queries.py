"""Every method, baseline, measure and report as a query on the given tables, and its SQL.

Task queries run all tasks of a pair in one batch: the eight ``wd`` tasks under the plain
names, the ``wm`` and ``cd`` tasks under names that end so.  What several queries share
is cut once a session, for as long as tables and files stay; :func:`forget` drops it.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, functions as F

from focusmatch import oracle_parts as O, toy, workloads as W
from focusmatch.functions import similarity as S
from focusmatch.model import Ontology
from focusmatch.operators import candidates as C, flooding as P, graph as G, influence as I, matchers as M, measures as Q, pairs as L, relational as R, tree as T
from focusmatch.operators.selection import select_matches
from focusmatch.runtime import exists, given_within, materialise, signature
from focusmatch.sources import builders as B

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
_KEPT: dict[tuple, object] = {}


def forget() -> None:
    _KEPT.clear()


def _once(spark: SparkSession, sf: str, name: str, make: Callable):
    """What ``make`` gives, made anew where the tables were rewritten or files it rests on are gone."""
    key = (spark.sparkContext.applicationId, sf, name)
    now = signature(spark, sf)
    if key in _KEPT:
        made, seen, paths = _KEPT[key]
        if seen == now and all(exists(spark, p) for p in paths):
            return made
    with given_within() as paths:
        made = make()
    _KEPT[key] = made, now, [p for p in paths if exists(spark, p)]
    return made


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _r(*names: str) -> dict:
    return {n: F.round(n, 6) for n in names}


def documents(spark: SparkSession, sf: str) -> Ontology:
    return _once(spark, sf, "documents", lambda: B.documents_lexicon(*W.tables(spark, sf, "documents")))


def documents_every(spark: SparkSession, sf: str) -> Ontology:
    return _once(spark, sf, "documents every", lambda: B.documents_lexicon(*W.tables(spark, sf, "documents"), 1))


def talk(spark: SparkSession, sf: str) -> Ontology:
    return _once(spark, sf, "talk", lambda: B.talk_lexicon(*W.tables(spark, sf, "conversations", "benchmark"), documents(spark, sf)))


def pages(spark: SparkSession, sf: str) -> Ontology:
    return _once(spark, sf, "pages", lambda: B.pages_lexicon(*W.tables(spark, sf, "pages")))


def warehouse(spark: SparkSession, sf: str) -> Ontology:
    names = ("region", "nation", "supplier", "customer", "part", "lineitem")
    return B.warehouse_ontology(dict(zip(names, W.tables(spark, sf, *names))))


def pair_of(spark: SparkSession, sf: str, name: str = "wd") -> W.Pair:
    def make() -> W.Pair:
        if name == "wm":
            big, source = W.many(spark, sf, documents_every(spark, sf)), pages(spark, sf)
        elif name == "cd":
            big, source = documents(spark, sf), talk(spark, sf)
        else:
            big, source = documents(spark, sf), pages(spark, sf)
        seeds = materialise(W.seeds_of(source, [t for t in W.TASKS if t.pair == name]), "seeds")
        return W.Pair(name, big, source, seeds, W.small_batch(source, seeds), materialise(W.gold_of(seeds, big), "gold"))

    return _once(spark, sf, name, make)


def wd(spark: SparkSession, sf: str) -> W.Pair:
    return pair_of(spark, sf)


def steps(spark: SparkSession, sf: str, pair: str = "wd") -> M.Steps:
    return _once(spark, sf, f"steps {pair}", lambda: M.find_focus(pair_of(spark, sf, pair).small, pair_of(spark, sf, pair).big))


def _with(parts: str, tail: str, recursive: bool = False) -> str:
    return f"with {'recursive ' if recursive else ''}{parts.lstrip()}\n{tail}"


# --- ontologies ---------------------------------------------------------------------------------------------------


def _profile_sql(c: str, r: str, name: str, langs: str) -> str:
    return f"select '{name}' as ontology, (select count(*) from {c}) as concepts, (select count(*) from {r}) as relations, {langs} as langs, round((select count(*) from {r}) / (select count(*) from {c}), 6) as degree"


def _langs(c: str) -> str:
    return f"(select array_to_string(list_sort(list(distinct lang)), ',') from {c})"


@query(
    _with(
        f"{O.DOCUMENTS},{O.PAGES},{O.TALK},{O.WAREHOUSE},{O.WEB},{O.EVENTS},\ne_c as (select distinct event_type from events where event_type is not null)",
        " union all ".join(
            [_profile_sql("d_c", "d_r", "documents", _langs("d_c")), _profile_sql("p_c", "p_r", "pages", _langs("p_c")), _profile_sql("t_c", "t_r", "talk", _langs("t_c")),
             _profile_sql("w_c", "w_r", "warehouse", "''"), _profile_sql("h_c", "h_r", "web", "''"), _profile_sql("e_c", "e_r", "events", "''")]
        ),
    )
)
def ontology_profile(spark, sf):
    d = documents(spark, sf)
    every = [d, pages(spark, sf), talk(spark, sf), warehouse(spark, sf), B.web_ontology(*W.tables(spark, sf, "pages")), B.event_ontology(*W.tables(spark, sf, "events"))]
    out = G.profile(every[0])
    for o in every[1:]:
        out = out.unionByName(G.profile(o))
    return out


@query(_with(O.WAREHOUSE, "select concept_id, label, kind from w_c"))
def warehouse_concepts(spark, sf):
    return warehouse(spark, sf).concepts.select("concept_id", "label", "kind")


@query(_with(O.WAREHOUSE, "select src, dst, rel, family from w_r"))
def warehouse_relations(spark, sf):
    return warehouse(spark, sf).relations.select("src", "dst", "rel", "family")


@query(_with(O.DOCUMENTS, "select concept_id, label, lang, n from d_c"))
def lexicon_concepts(spark, sf):
    return documents(spark, sf).concepts.select("concept_id", "label", "lang", "n")


@query(_with(O.DOCUMENTS, "select src, dst from d_r where rel = 'precedes'"))
def lexicon_precedes(spark, sf):
    return documents(spark, sf).relations.where("rel = 'precedes'").select("src", "dst")


@query(_with(O.DOCUMENTS, "select src, dst from d_r where rel = 'narrows'"))
def lexicon_narrows(spark, sf):
    return documents(spark, sf).relations.where("rel = 'narrows'").select("src", "dst")


@query(_with(f"{O.DOCUMENTS},{O.TALK}", "select concept_id, label, lang, n from t_c"))
def talk_concepts(spark, sf):
    return talk(spark, sf).concepts.select("concept_id", "label", "lang", "n")


@query(_with(O.WEB, "select src, dst, rel, family from h_r"))
def web_links(spark, sf):
    return B.web_ontology(*W.tables(spark, sf, "pages")).relations.select("src", "dst", "rel", "family")


@query(_with(O.EVENTS, "select src, dst, n from e_r"))
def event_graph(spark, sf):
    return B.event_steps(*W.tables(spark, sf, "events"))


@query(_with(f"{O.DOCUMENTS},{O.PAGES}", "select 'documents' as ontology, (select count(*) from d_c) as vertices, (select count(*) from d_r) as edges, round((select count(*) from d_r) / (select count(*) from d_c), 6) as degree union all select 'pages', (select count(*) from p_c), (select count(*) from p_r), round((select count(*) from p_r) / (select count(*) from p_c), 6)"))
def average_degree(spark, sf):
    rows = [G.average_degree(o).withColumn("ontology", F.lit(o.name)) for o in (documents(spark, sf), pages(spark, sf))]
    return rows[0].unionByName(rows[1]).withColumns(_r("degree"))


@query(_with(O.DOCUMENTS, "select a, b from (select src as a, dst as b from d_r where src <> dst union select dst, src from d_r where src <> dst)"))
def undirected_edges(spark, sf):
    return G.undirected(documents(spark, sf).relations)


# --- small ontologies ---------------------------------------------------------------------------------------------


@query(_with(O.BASE, "select task, small_id, label from small_c"))
def extract_source_depth1(spark, sf):
    return wd(spark, sf).small.concepts.select("task", "small_id", "label")


@query(_with(O.BASE, "select task, src, dst, rel from small_r"))
def extract_source_relations(spark, sf):
    return wd(spark, sf).small.relations


_ALL = """
,up(task, v) as (select task, concept_id from seeds union select task, dst from up join tax on src = v),
down(task, v) as (select task, concept_id from seeds union select task, src from down join tax on dst = v)"""


@query(_with(O.BASE + _ALL, "select task, v as concept_id from up union select task, v from down", True))
def extract_source_all(spark, sf):
    p = wd(spark, sf)
    return G.with_super_and_sub(p.source.relations, p.seeds, None, ("task",))


_TASKS_SQL = """select c.task, coalesce(g, 0) as n_matches, c.n as n_concepts, coalesce(r.n, 0) as n_relations, round(coalesce(r.n, 0) / c.n, 6) as degree
from (select task, count(*) as n from small_c group by task) c left join (select task, count(*) as n from small_r group by task) r using (task) left join (select task, count(*) as g from gold group by task) using (task)"""


@query(_with(O.BASE, _TASKS_SQL))
def report_tasks(spark, sf):
    return W.task_profile(wd(spark, sf)).withColumns(_r("degree"))


@query(_with(O.BASE, "select task, small_id, big_id from gold"))
def gold_alignment(spark, sf):
    return wd(spark, sf).gold


# --- similarities -------------------------------------------------------------------------------------------------


def _names(spark, sf) -> DataFrame:
    labels = W.tables(spark, sf, "part")[0].select("p_name").distinct()
    return labels.select(F.col("p_name").alias("x")).join(F.broadcast(labels.select(F.col("p_name").alias("y"))), F.lit(True))  # 64 names by 64


_NAMES = "select distinct p_name as x from part) a, (select distinct p_name as y from part) b"


@query(f"select x, y, round(levenshtein(x, y) / greatest(length(x), length(y)), 6) as d from ({_NAMES}")
def edit_distance_pairs(spark, sf):
    return _names(spark, sf).select("x", "y", F.round(S.edit_distance(F.col("x"), F.col("y")), 6).alias("d"))


@query(f"select x, y, round({O.SIM}, 6) as s from ({_NAMES}")
def edit_similarity_pairs(spark, sf):
    return _names(spark, sf).select("x", "y", F.round(S.edit_similarity(F.col("x"), F.col("y")), 6).alias("s"))


@query(f"select x, y, round(1 - levenshtein(x, y) / greatest(length(x), length(y)), 6) as s from ({_NAMES}")
def edit_complement_pairs(spark, sf):
    return _names(spark, sf).select("x", "y", F.round(S.edit_similarity(F.col("x"), F.col("y"), "complement"), 6).alias("s"))


_GRAMS = "list_distinct(list_transform(range(1, greatest(length({0}) - 2, 1) + 1), lambda k: substr({0}, k, 3)))"


@query(f"select x, y, round(len(list_intersect({_GRAMS.format('x')}, {_GRAMS.format('y')})) / len(list_distinct(list_concat({_GRAMS.format('x')}, {_GRAMS.format('y')}))), 6) as s from ({_NAMES}")
def gram_similarity_pairs(spark, sf):
    return _names(spark, sf).select("x", "y", F.round(S.gram_similarity(F.col("x"), F.col("y")), 6).alias("s"))


@query(f"select x, y, round(len(list_intersect(string_split(x, ' '), string_split(y, ' '))) / len(list_distinct(list_concat(string_split(x, ' '), string_split(y, ' ')))), 6) as s from ({_NAMES}")
def token_similarity_pairs(spark, sf):
    return _names(spark, sf).select("x", "y", F.round(S.token_similarity(F.col("x"), F.col("y")), 6).alias("s"))


@query("select least(a.label, b.label) as x, greatest(a.label, b.label) as y, round(avg(list_cosine_similarity(cast(a.embedding as double[]), cast(b.embedding as double[]))), 6) as s from embeddings a, embeddings b where a.vec_id < b.vec_id group by all")
def vector_pairs(spark, sf):
    # the mean cosine over all pairs of two labels needs no pairs: it follows from each label's sum of unit vectors
    e = W.tables(spark, sf, "embeddings")[0].select("label", F.col("embedding").cast("array<double>").alias("e"))
    size = F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, v: s + v * v))
    unit = e.select("label", F.posexplode("e").alias("k", "v"), size.alias("size")).select("label", "k", (F.col("v") / F.col("size")).alias("v"))
    sums = unit.groupBy("label", "k").agg(F.sum("v").alias("v"), F.count("*").alias("n"))
    other = sums.select(F.col("label").alias("y"), "k", F.col("v").alias("w"), F.col("n").alias("m"))
    rows = sums.withColumnRenamed("label", "x").join(other, "k").where("x <= y").groupBy("x", "y").agg(F.sum(F.col("v") * F.col("w")).alias("dot"), F.first("n").alias("n"), F.first("m").alias("m"))
    same = F.col("x") == F.col("y")  # a vector's product with itself is 1 and makes no pair
    s = F.when(same, F.try_divide(F.col("dot") - F.col("n"), F.col("n") * (F.col("n") - 1))).otherwise(F.col("dot") / (F.col("n") * F.col("m")))
    return rows.select("x", "y", F.round(s, 6).alias("s")).where("s is not null")


def _places(spark, sf) -> DataFrame:
    rel = warehouse(spark, sf).relations.where("rel = 'located_in'")
    nodes = rel.select(F.col("src").alias("node")).unionByName(rel.select(F.col("dst").alias("node"))).distinct()
    up = rel.select(F.col("src").alias("node"), F.col("dst").alias("parent"))
    tree = nodes.join(up, "node", "left").select("node", F.coalesce("parent", F.lit("root")).alias("parent"))
    return tree.unionByName(spark.createDataFrame([("root", None)], "node string, parent string"))


_TREE = (
    O.WAREHOUSE
    + """,
lo as (select src, dst from w_r where rel = 'located_in'),
tree as (select n as node, coalesce(dst, 'root') as parent from (select src as n from lo union select dst from lo) left join lo on src = n union all select 'root', null),
anc(node, ancestor) as (select node, node from tree union select a.node, t.parent from anc a join tree t on t.node = a.ancestor where t.parent is not null),
stat as (select ancestor as node, count(*) as count, count(*) / (select count(*) from tree) as p from anc group by ancestor),
nn as (select a.node as x, b.node as y from tree a, tree b where starts_with(a.node, 'nation') and starts_with(b.node, 'nation')),
com as (select x, y, min(p) as pc from nn join anc a on a.node = x join anc b on b.node = y and a.ancestor = b.ancestor join stat on stat.node = a.ancestor group by x, y),
tsim as (select x, y, case when x = y then 1.0 when pc >= 1 then 0.0 else 2 * ln(pc) / (ln(sx.p) + ln(sy.p)) end as t from com join stat sx on sx.node = x join stat sy on sy.node = y)"""
)


@query(_with(_TREE, "select node, count, round(p, 9) as p from stat", True))
def tree_stats(spark, sf):
    return T.subtree_stats(_places(spark, sf)).withColumn("p", F.round("p", 9))


def _nation_pairs(spark, sf) -> DataFrame:
    n = W.tables(spark, sf, "nation")[0].select(F.concat_ws(":", F.lit("nation"), F.col("n_nationkey").cast("string")).alias("x"), F.col("n_name").alias("lx"))
    return n.join(F.broadcast(n.select(F.col("x").alias("y"), F.col("lx").alias("ly"))), F.lit(True))  # 25 nations by 25


@query(_with(_TREE, "select x, y, round(t, 6) as tree_sim from tsim", True))
def tree_similarity_pairs(spark, sf):
    return T.tree_similarity(_nation_pairs(spark, sf), _places(spark, sf)).select("x", "y", F.round("tree_sim", 6).alias("tree_sim"))


_ES = "(1 / (1 + levenshtein(a.n_name, b.n_name) / greatest(length(a.n_name), length(b.n_name))))"


@query(_with(_TREE, f"select x, y, round(case when {_ES} = 1 or t = 1 then 1 else ({_ES} + t) / 2 end, 6) as s from tsim join nation a on x = 'nation:' || a.n_nationkey join nation b on y = 'nation:' || b.n_nationkey", True))
def blended_pairs(spark, sf):
    both = T.tree_similarity(_nation_pairs(spark, sf), _places(spark, sf))
    return both.select("x", "y", F.round(S.blend(S.edit_similarity(F.col("lx"), F.col("ly")), F.col("tree_sim")), 6).alias("s"))


# --- step 1 -------------------------------------------------------------------------------------------------------

_ONE = f"{O.BASE},{O.PAIRS}"


@query(_with(_ONE, "select task, big_id, small_id, round(s, 6) as s from pairs"))
def pair_scores_over_alpha(spark, sf):
    return steps(spark, sf).pairs.withColumns(_r("s"))


@query(_with(_ONE, "select task, big_id, small_id, round(s, 6) as s from pairs"))
def pair_scores_nested(spark, sf):
    p = wd(spark, sf)
    return L.pair_similarity(M.big_labels(p.big), p.small.concepts, M.Settings().alpha, strategy="nested").withColumns(_r("s"))


@query(_with(_ONE, "select task, concept_id, round(s, 6) as s from raw"))
def candidate_scores_raw(spark, sf):
    return C.scores_against(steps(spark, sf).pairs, False).withColumns(_r("s"))


@query(_with(_ONE, "select task, concept_id, round(s, 6) as s from scored"))
def candidate_scores_norm(spark, sf):
    return steps(spark, sf).scores.withColumns(_r("s"))


@query(_with(_ONE, "select task, concept_id, round(s, 6) as s from cand"))
def candidates(spark, sf):
    return steps(spark, sf).candidates.withColumns(_r("s"))


# --- step 2 -------------------------------------------------------------------------------------------------------

_TWO = f"{_ONE},{O.NEAR}"
_THREE = f"{_TWO},{O.FOCUS}"


def _hops(spark, sf) -> DataFrame:
    s, p = steps(spark, sf), wd(spark, sf)
    return G.neighbourhood(materialise(G.undirected(p.big.relations), "und"), 2, s.candidates.select("task", F.col("concept_id").alias("a")), s.scores.where("s > 0").select("task", F.col("concept_id").alias("b")), ("task",))


@query(_with(_TWO, "select task, a, b from near where dist = 1"))
def hop1(spark, sf):
    return _hops(spark, sf).where("dist = 1").drop("dist")


@query(_with(_TWO, "select task, a, b from near where dist = 2"))
def hop2_exact(spark, sf):
    return _hops(spark, sf).where("dist = 2").drop("dist")


@query(
    """select cast(sigma as double) as sigma, round(x, 6) as x, round(exp(-power(x / sigma, 2)), 6) as y
from (select unnest([0.5, 1.0, 2.0]) as sigma), (select distinct (l_quantity - 25) / 6.25 as x from lineitem where l_quantity is not null)"""
)
def gauss_curve(spark, sf):
    """The decay at the places that quantities of lines have, from -4 to 4 around their middle."""
    (lines,) = W.tables(spark, sf, "lineitem")
    xs = lines.where("l_quantity is not null").select(((F.col("l_quantity") - 25) / 6.25).alias("x")).distinct()
    at = xs.select("x", F.explode(F.array(*[F.lit(sigma) for sigma in (0.5, 1.0, 2.0)])).alias("sigma"))
    return at.select("sigma", F.round("x", 6).alias("x"), F.round(S.gauss(F.col("x") / F.col("sigma")), 6).alias("y"))


@query(_with(_TWO, "select task, i, j, round(phi, 6) as phi from phi"))
def influence_pairs(spark, sf):
    return I.influences(steps(spark, sf).scores.where("s > 0"), _hops(spark, sf)).withColumns(_r("phi"))


@query(_with(_TWO, "select task, concept_id, round(s, 6) as s, round(phi, 6) as phi, round(r, 6) as r from rel"))
def relevance(spark, sf):
    return steps(spark, sf).relevance.withColumns(_r("s", "phi", "r"))


@query(_with(_TWO, f"select task, concept_id from rel where r >= {O.P.gamma}"))
def retained(spark, sf):
    return steps(spark, sf).retained


@query(_with(f"{_ONE.replace('select * from scored where s > 0.0', 'select * from scored where s > 0.3')},{O.near('cand', 'cand')}", "select task, concept_id, round(r, 6) as r from rel"))
def relevance_candidates_only(spark, sf):
    p = wd(spark, sf)
    s = M.find_focus(p.small, p.big, M.Settings(beta=0.3, influencers="candidates"), steps(spark, sf).pairs)
    return s.relevance.select("task", "concept_id", F.round("r", 6).alias("r"))


@query(_with(_THREE, "select task, concept_id, piece_id from piece", True))
def pieces(spark, sf):
    return steps(spark, sf).pieces


@query(_with(_THREE, "select task, piece_id, n_vertices, n_edges, round(n_edges / n_vertices, 6) as degree from pstat", True))
def piece_degrees(spark, sf):
    return steps(spark, sf).extra["stats"].withColumns(_r("degree"))


@query(_with(_THREE, "select task, concept_id from focus", True))
def focus_concepts(spark, sf):
    return steps(spark, sf).focus


@query(_with(_THREE, "select task, src, dst, rel from focus_r", True))
def focus_relations(spark, sf):
    return steps(spark, sf).focus_relations.select("task", "src", "dst", "rel")


@query(_with(_THREE, "select task, count(*) as n_focus, round(count(*) / (select count(*) from d_c), 6) as ratio from focus group by task", True))
def focus_ratio(spark, sf):
    return Q.focus_ratio(steps(spark, sf).focus, wd(spark, sf).big.concepts.count()).withColumns(_r("ratio"))


@query(_with(_THREE, "select task, count(*) as n_focus, round(count(*) / (select count(*) from d_c), 6) as ratio from focus group by task union all select 'mean', round(avg(n), 6), round(avg(n / (select count(*) from d_c)), 6) from (select count(*) as n from focus group by task)", True).replace("count(*) as n_focus", "round(count(*), 6) as n_focus"))
def report_focus(spark, sf):
    return _focus_report(spark, sf, "wd")


# --- step 3 -------------------------------------------------------------------------------------------------------

_FOUR = f"{_THREE},{O.GRAPH}"


def _base(spark, sf) -> DataFrame:
    s = steps(spark, sf)
    return s.pairs.join(s.focus.withColumnRenamed("concept_id", "big_id"), ["task", "big_id"], "left_semi")


@query(_with(_FOUR, "select task, src_small, src_big, rel, dst_small, dst_big from pg", True))
def pair_graph(spark, sf):
    return P.pair_graph(wd(spark, sf).small.relations, steps(spark, sf).focus_relations)


@query(_with(_FOUR, "select task, src_small, src_big, rel, dst_small, dst_big, round(w, 6) as w from pw", True))
def pair_weights(spark, sf):
    return P.weighted(pair_graph(spark, sf)).withColumns(_r("w"))


@query(_with(f"{_FOUR}{O.rounds(1)}", "select task, small_id, big_id, round(s, 6) as s from f1", True))
def flood_once(spark, sf):
    return P.flood_once(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf)).withColumns(_r("s"))


@query(_with(f"{_FOUR}{O.rounds(3)}", "select task, small_id, big_id, round(s, 6) as s from f3", True))
def flood_k3(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), 3).withColumns(_r("s"))


@query(ORACLES["flood_k3"])
def flood_factored_k3(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), 3, layout="factored").withColumns(_r("s"))


# --- matchers -----------------------------------------------------------------------------------------------------

_BEST = "select task, small_id, big_id, round(score, 6) as score, rank from m where rank = 1"
_LEX = f"{_ONE},{O.ranked('pairs')}"
_PASS = f"{_ONE},{O.WIDE},{O.ranked('wide')}"
_FP = f"{_FOUR}{O.rounds(1)},{O.ranked('f1')}"
_FF = f"{_FOUR}{O.rounds(3)},{O.ranked('f3')}"


def _found(spark, sf, name: str, pair: str = "wd") -> DataFrame:
    p = pair_of(spark, sf, pair)
    if name.startswith("focused"):
        make = lambda: M.focused_match(p.small, p.big, M.Settings(), "flood" if name.endswith("flood") else "one_pass", steps(spark, sf, pair))
    else:
        make = lambda: M.MATCHERS[name](p.small, p.big)
    return _once(spark, sf, f"match {name} {pair}", lambda: materialise(make(), "matches"))


@query(_with(_LEX, _BEST))
def match_lexical(spark, sf):
    return _found(spark, sf, "lexical").withColumns(_r("score"))


@query(_with(_PASS, _BEST))
def match_one_pass(spark, sf):
    return _found(spark, sf, "one_pass").withColumns(_r("score"))


@query(_with(_FP, _BEST, True))
def match_focused_one_pass(spark, sf):
    return _found(spark, sf, "focused_one_pass").withColumns(_r("score"))


@query(_with(_FF, _BEST, True))
def match_focused_flood(spark, sf):
    return _found(spark, sf, "focused_flood").withColumns(_r("score"))


@query(_with(_PASS, _BEST))
def match_full_flood_k1(spark, sf):
    p = wd(spark, sf)
    return M.full_flood_match(p.small, p.big, M.Settings(rounds=1)).withColumns(_r("score"))


@query(_with(_LEX, "select task, small_id, big_id, round(score, 6) as score, rank from m where rank <= 3"))
def topk_matches(spark, sf):
    return select_matches(steps(spark, sf).pairs, "top", k=3).withColumns(_r("score"))


@query(_with(_LEX, "select task, small_id, big_id, round(score, 6) as score, rank from m where rank = 1 qualify true and (task, small_id, big_id) in (select task, small_id, big_id from (select *, row_number() over (partition by task, big_id order by score desc, small_id) as k from m_k) where k = 1)".replace("qualify true and", "and")))
def mutual_matches(spark, sf):
    return select_matches(steps(spark, sf).pairs, "mutual").withColumns(_r("score"))


@query(_with(_LEX, "select task, small_id, big_id, round(score, 6) as score, rank from (select *, max(score) over (partition by task, small_id) as top from m) where round(top - score, 9) <= 0.02"))
def delta_matches(spark, sf):
    return select_matches(steps(spark, sf).pairs, "delta", delta=0.02).withColumns(_r("score"))


_GREEDY = f"""{_ONE},
ord as materialized (select task, small_id, big_id, round(s, 9) as score, row_number() over (partition by task order by round(s, 9) desc, small_id, big_id) as k from pairs),
pick(task, k, smalls, bigs, small_id, big_id, score, got) as (
  select distinct task, cast(0 as bigint), cast([] as varchar[]), cast([] as varchar[]), cast(null as varchar), cast(null as varchar), cast(null as double), false from ord
  union all
  select p.task, o.k,
    case when list_contains(p.smalls, o.small_id) or list_contains(p.bigs, o.big_id) then p.smalls else list_append(p.smalls, o.small_id) end,
    case when list_contains(p.smalls, o.small_id) or list_contains(p.bigs, o.big_id) then p.bigs else list_append(p.bigs, o.big_id) end,
    o.small_id, o.big_id, o.score, not (list_contains(p.smalls, o.small_id) or list_contains(p.bigs, o.big_id))
  from pick p join ord o on o.task = p.task and o.k = p.k + 1
)"""


@query(_with(_GREEDY, "select task, small_id, big_id, round(score, 6) as score, cast(1 as integer) as rank from pick where got", True))
def one_to_one(spark, sf):
    return select_matches(steps(spark, sf).pairs, "one_to_one").withColumns(_r("score"))


@query(
    _with(
        f"{_FF.replace('m as materialized', 'm as materialized')},{O.ranked('pairs', 'x')}",
        """select 'both' as found_by, task, small_id, big_id from (select task, small_id, big_id from m where rank = 1 intersect select task, small_id, big_id from x where rank = 1)
union all select 'lexical', task, small_id, big_id from (select task, small_id, big_id from x where rank = 1 except select task, small_id, big_id from m where rank = 1)
union all select 'focused', task, small_id, big_id from (select task, small_id, big_id from m where rank = 1 except select task, small_id, big_id from x where rank = 1)""",
        True,
    )
)
def matcher_agreement(spark, sf):
    a, b = (_found(spark, sf, n).select("task", "small_id", "big_id") for n in ("lexical", "focused_flood"))
    parts = {"both": a.intersect(b), "lexical": a.exceptAll(b), "focused": b.exceptAll(a)}
    out = None
    for name, df in parts.items():
        df = df.select(F.lit(name).alias("found_by"), "*")
        out = df if out is None else out.unionByName(df)
    return out


_TUNED = f"{_TWO},{O.FOCUS.replace(f'r >= {O.P.gamma}', f'r >= {M.TUNED.gamma}')},{O.GRAPH}{O.damped_rounds(M.TUNED.rounds, M.TUNED.damping)},{O.ranked(f'f{M.TUNED.rounds}')}"


def _tuned(spark, sf, pair: str) -> DataFrame:
    p = pair_of(spark, sf, pair)
    make = lambda: M.focused_match(p.small, p.big, M.TUNED, steps=M.find_focus(p.small, p.big, M.TUNED, steps(spark, sf, pair).pairs))
    return _once(spark, sf, f"match tuned {pair}", lambda: materialise(make(), "matches")).withColumns(_r("score"))


def _overall_tuned(spark, sf, pair: str) -> DataFrame:
    return Q.overall(Q.accuracy(_tuned(spark, sf, pair), pair_of(spark, sf, pair).gold)).withColumns(_r("precision", "recall", "f1"))


@query(_with(_TUNED, _BEST, True))
def match_focused_tuned(spark, sf):
    return _tuned(spark, sf, "wd")


@query(
    _with(
        f"{_TUNED},{O.accuracy('(select * from m where rank = 1)')}",
        f"select round(precision, 6) as precision, round(recall, 6) as recall, round({O.F1}, 6) as f1 from (select sum(n_gold * precision) / sum(n_gold) as precision, sum(n_gold * recall) / sum(n_gold) as recall from acc)",
        True,
    )
)
def overall_tuned(spark, sf):
    return _overall_tuned(spark, sf, "wd")


# --- measures and reports -----------------------------------------------------------------------------------------

_KINDS = {"lexical": "lx", "one_pass": "op", "focused_one_pass": "fp", "focused_flood": "ff"}
_ACC = (
    f"{_FOUR}{O.rounds(3)},{O.WIDE},{O.ranked('pairs', 'lx')},{O.ranked('wide', 'op')},{O.ranked('f1', 'fp')},{O.ranked('f3', 'ff')}"
    + "".join(f",{O.accuracy(f'(select * from {c} where rank = 1)', f'{c}a')}" for c in _KINDS.values())
    + ",\naccs as materialized (" + " union all ".join(f"select '{k}' as matcher, * from {c}a" for k, c in _KINDS.items()) + ")"
)


def _accuracies(spark, sf, pair: str = "wd") -> DataFrame:
    out = None
    for name in _KINDS:
        rows = Q.accuracy(_found(spark, sf, name, pair), pair_of(spark, sf, pair).gold).select(F.lit(name).alias("matcher"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query(_with(_ACC, f"select matcher, task, n_found, n_right, n_gold, round(precision, 6) as precision, round(recall, 6) as recall, round({O.F1}, 6) as f1 from accs", True))
def precision_recall_f1(spark, sf):
    return _accuracies(spark, sf).withColumns(_r("precision", "recall", "f1"))


@query(_with(_ACC, f"select matcher, round(precision, 6) as precision, round(recall, 6) as recall, round({O.F1}, 6) as f1 from (select matcher, sum(n_gold * precision) / sum(n_gold) as precision, sum(n_gold * recall) / sum(n_gold) as recall from accs group by matcher)", True))
def overall_weighted(spark, sf):
    return Q.overall(_accuracies(spark, sf), ["matcher"]).withColumns(_r("precision", "recall", "f1"))


@query(_with(_ACC, "select coalesce(matcher, 'all') as matcher, coalesce(left(task, 4), 'all') as purpose, sum(n_right) as n_right, sum(n_gold) as n_gold from accs group by rollup (matcher, left(task, 4))", True))
def report_rollup(spark, sf):
    rows = _accuracies(spark, sf).withColumn("purpose", F.substring("task", 1, 4)).rollup("matcher", "purpose").agg(F.sum("n_right").alias("n_right"), F.sum("n_gold").alias("n_gold"))
    return rows.na.fill("all", ["matcher", "purpose"])


@query(
    _with(
        _THREE,
        " union all ".join(
            f"select g.task, '{n}' as stage, count(t.concept_id) as kept, count(*) as n_gold from (select distinct task, big_id from gold) g left join (select distinct task, concept_id from {t}) t on t.task = g.task and t.concept_id = g.big_id group by g.task"
            for n, t in (("candidates", "cand"), ("retained", "kept_b"), ("focus", "focus"))
        ),
        True,
    )
)
def gold_coverage(spark, sf):
    s, g = steps(spark, sf), wd(spark, sf).gold
    rows = [Q.gold_coverage(g, df, n) for n, df in (("candidates", s.candidates), ("retained", s.retained), ("focus", s.focus))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


# --- the other two pairs -------------------------------------------------------------------------------------------


def _by_pair(name: str, sql: str, make: Callable[[SparkSession, str, str], DataFrame], recursive: bool = True) -> None:
    """The query ``name`` on the tasks of the pairs ``wm`` and ``cd``; its SQL on the base of either."""
    for pair in ("wm", "cd"):
        QUERIES[f"{name}_{pair}"] = lambda spark, sf, pair=pair: make(spark, sf, pair)
        ORACLES[f"{name}_{pair}"] = sql.replace(_with(O.BASE, "", recursive).rstrip(), _with(O.BASES[pair], "", recursive).rstrip())


for _name in _KINDS:
    _by_pair(f"match_{_name}", ORACLES[f"match_{_name}"], lambda spark, sf, pair, n=_name: _found(spark, sf, n, pair).withColumns(_r("score")), _name.startswith("focused"))
_by_pair("precision_recall_f1", ORACLES["precision_recall_f1"], lambda spark, sf, pair: _accuracies(spark, sf, pair).withColumns(_r("precision", "recall", "f1")))
_by_pair("overall_weighted", ORACLES["overall_weighted"], lambda spark, sf, pair: Q.overall(_accuracies(spark, sf, pair), ["matcher"]).withColumns(_r("precision", "recall", "f1")))
_by_pair("match_focused_tuned", ORACLES["match_focused_tuned"], _tuned)
_by_pair("overall_tuned", ORACLES["overall_tuned"], _overall_tuned)
_by_pair("report_tasks", ORACLES["report_tasks"], lambda spark, sf, pair: W.task_profile(pair_of(spark, sf, pair)).withColumns(_r("degree")), False)
_by_pair("gold_alignment", ORACLES["gold_alignment"], lambda spark, sf, pair: pair_of(spark, sf, pair).gold, False)
_by_pair("focus_concepts", ORACLES["focus_concepts"], lambda spark, sf, pair: steps(spark, sf, pair).focus)


def _focus_report(spark, sf, pair: str) -> DataFrame:
    one = Q.focus_ratio(steps(spark, sf, pair).focus, pair_of(spark, sf, pair).big.concepts.count())
    rows = one.rollup("task").agg(F.round(F.avg("n_focus"), 6).alias("n_focus"), F.round(F.avg("ratio"), 6).alias("ratio"))
    return rows.withColumn("task", F.coalesce("task", F.lit("mean")))


_by_pair("report_focus", ORACLES["report_focus"], _focus_report)


# --- propagation as published, options and ablations ----------------------------------------------------------------

#: Threshold and most rounds at which these queries stop.
SETTLE, MOST = 0.1, 40
_SETTLED = f"{_FOUR}{O.rounds(MOST)},{O.settled(MOST, SETTLE)}"
_ALL_PAIRS = f"{_THREE},{O.GRAPH_ALL}{O.rounds(MOST)},{O.settled(MOST, SETTLE)},{O.ranked('fx')}"


@query(_with(_SETTLED, "select task, small_id, big_id, round(s, 6) as s from fx", True))
def flood_converged(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), MOST, SETTLE).withColumns(_r("s"))


@query(_with(_ALL_PAIRS, _BEST, True))
def match_focused_flood_all_pairs(spark, sf):
    p = wd(spark, sf)
    return _once(spark, sf, "match all pairs", lambda: materialise(M.focused_match(p.small, p.big, replace(M.PUBLISHED, rounds=MOST, eps=SETTLE), steps=steps(spark, sf)), "matches")).withColumns(_r("score"))


@query(
    _with(
        f"{_ALL_PAIRS},{O.accuracy('(select * from m where rank = 1)')}",
        f"select round(precision, 6) as precision, round(recall, 6) as recall, round({O.F1}, 6) as f1 from (select sum(n_gold * precision) / sum(n_gold) as precision, sum(n_gold * recall) / sum(n_gold) as recall from acc)",
        True,
    )
)
def overall_all_pairs(spark, sf):
    return Q.overall(Q.accuracy(match_focused_flood_all_pairs(spark, sf), wd(spark, sf).gold)).withColumns(_r("precision", "recall", "f1"))


@query(_with(f"{_ONE},{O.SIDES},{O.wide(1)},{O.wide(2, 'w1')},{O.wide(3, 'w2')},{O.ranked('w3')}", _BEST))
def match_full_flood_k3(spark, sf):
    p = wd(spark, sf)
    return M.full_flood_match(p.small, p.big).withColumns(_r("score"))


_BUDGET = 50
_SENDERS = f"""{_FOUR},
snd as (select task, small_id, big_id, s from f0 qualify row_number() over (partition by task order by s desc, small_id, big_id) <= {_BUDGET}),
b1 as (select task, small_id, big_id, sum(s) as s from (select * from f0 union all select m.task, m.small_id, m.big_id, f.s * m.w from snd f join msg m on m.task = f.task and m.fs = f.small_id and m.fb = f.big_id) group by all)"""


@query(_with(_SENDERS, "select task, small_id, big_id, round(s / max(s) over (partition by task), 6) as s from b1", True))
def flood_once_budget(spark, sf):
    return P.flood_once(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), _BUDGET).withColumns(_r("s"))


@query(_with(_FOUR, "select task, src_small, src_big, rel, dst_small, dst_big, round(1 / count(*) over (partition by task, src_small, src_big, rel), 6) as w from pg", True))
def pair_weights_per_relation(spark, sf):
    return P.weighted(pair_graph(spark, sf), "per_relation").withColumns(_r("w"))


@query(_with(f"{_FOUR}{O.damped_rounds(3, 0.05)}", "select task, small_id, big_id, round(s, 6) as s from f3", True))
def flood_damped_k3(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), 3, restart="damped", damping=0.05).withColumns(_r("s"))


_LITERAL = """
l1 as (select task, small_id, big_id, sum(s) as s from (select * from f0 union all select m.task, m.small_id, m.big_id, f.s * m.w from f0 f join msg m on m.task = f.task and m.fs = f.small_id and m.fb = f.big_id) group by all),
l2 as (select task, small_id, big_id, sum(s) as s from (select * from l1 union all select m.task, m.small_id, m.big_id, f.s * m.w from l1 f join msg m on m.task = f.task and m.fs = f.small_id and m.fb = f.big_id) group by all)"""


@query(_with(f"{_FOUR},{_LITERAL}", "select task, small_id, big_id, round(s, 6) as s from l2", True))
def flood_unnormalised_k2(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), 2, normalise="none").withColumns(_r("s"))


@query(_with(f"{_FOUR},{_LITERAL}", "select l1.task, small_id, big_id, round(s / max(s) over (partition by l1.task, piece_id), 6) as s from l1 join piece on piece.task = l1.task and concept_id = big_id", True))
def flood_by_piece(spark, sf):
    st = steps(spark, sf)
    return P.flood(wd(spark, sf).small.relations, st.focus_relations, _base(spark, sf), 1, normalise="component_max", pieces=st.pieces).withColumns(_r("s"))


@query(_with(f"{_FOUR},{_LITERAL.split('l2 as')[0].rstrip().rstrip(',')},\nrb as (select task, small_id, big_id, sum(s) as s from (select * from l1 union all select * from f0) group by all)", "select task, small_id, big_id, round(s / max(s) over (partition by task), 6) as s from rb", True))
def flood_restart_base(spark, sf):
    return P.flood(wd(spark, sf).small.relations, steps(spark, sf).focus_relations, _base(spark, sf), 1, restart="base").withColumns(_r("s"))


@query(_with(_LEX, "select task, small_id, big_id, round(score, 6) as score, rank from m where score > 0.9"))
def threshold_matches(spark, sf):
    return select_matches(steps(spark, sf).pairs, "threshold", 0.9).withColumns(_r("score"))


@query(_with(_LEX, "select task, small_id, big_id, round(score, 6) as score, rank from m where rank = 1 and score > 0.9"))
def best_over_threshold(spark, sf):
    return select_matches(steps(spark, sf).pairs, "best_threshold", 0.9).withColumns(_r("score"))


@query(ORACLES["one_to_one"])
def stable_matches(spark, sf):
    return select_matches(steps(spark, sf).pairs, "stable").withColumns(_r("score"))


@query(_with(_ONE, f"select task, concept_id, round(s, 6) as s from scored where s > 0.3"))
def candidates_one_call(spark, sf):
    p = wd(spark, sf)
    return C.candidates(M.big_labels(p.big), p.small.concepts, M.Settings().alpha, 0.3).withColumns(_r("s"))


@query(_with(_ONE, "select b.concept_id, round(coalesce(r.s, 0), 6) as s from d_c b left join (select big_id as concept_id, sum(s) as s from pairs where task = 'wd_p_en' group by big_id) r using (concept_id)"))
def fold_scores(spark, sf):
    p = wd(spark, sf)
    return C.fold_scores(M.big_labels(p.big), p.small.concepts.where("task = 'wd_p_en'"), M.Settings().alpha).withColumns(_r("s"))


@query(_with(_ONE.replace("join d_c b on b.label = x group", "join d_c b on b.label = x and b.lang = m.lang group"), "select task, big_id, small_id, round(s, 6) as s from pairs"))
def pair_scores_same_language(spark, sf):
    p = wd(spark, sf)
    return L.pair_similarity(M.big_labels(p.big), p.small.concepts, M.Settings().alpha, lang_policy="same").withColumns(_r("s"))


_COMPLEMENT = _ONE.replace(O.SIM, "1 - levenshtein(x, y) / greatest(length(x), length(y))").replace(f"ceil(greatest(length(x), length(y)) * (1 / {O.P.alpha} - 1))", "greatest(length(x), length(y)) * 0.2001")


@query(_with(_COMPLEMENT, "select task, big_id, small_id, round(s, 6) as s from pairs"))
def pair_scores_complement(spark, sf):
    p = wd(spark, sf)
    return L.pair_similarity(M.big_labels(p.big), p.small.concepts, M.Settings().alpha, "complement").withColumns(_r("s"))


_SIGMA = _TWO.replace("s * exp(-dist * dist) as phi", "s * exp(-dist * dist / 4.0) as phi")


@query(_with(_SIGMA, "select task, concept_id, round(phi, 6) as phi, round(r, 6) as r from rel"))
def relevance_sigma2(spark, sf):
    p = wd(spark, sf)
    return M.find_focus(p.small, p.big, M.Settings(sigma=2.0), steps(spark, sf).pairs).relevance.select("task", "concept_id", F.round("phi", 6).alias("phi"), F.round("r", 6).alias("r"))


_HOP1 = _THREE.replace("union all select task, a, b, 2 from hop2", "")


@query(_with(_HOP1, "select task, concept_id from focus", True))
def ablate_second_hop(spark, sf):
    p = wd(spark, sf)
    return M.find_focus(p.small, p.big, replace(M.Settings(), **M.ABLATIONS["second_hop"]), steps(spark, sf).pairs).focus


@query(_with(_THREE.replace("where r >= ", "where s >= "), "select task, concept_id from focus", True))
def ablate_influence(spark, sf):
    p = wd(spark, sf)
    return M.find_focus(p.small, p.big, replace(M.Settings(), **M.ABLATIONS["influence"]), steps(spark, sf).pairs).focus


@query(_with(_THREE.replace(f" where round(abs(n_edges / n_vertices - d_small), 9) <= {O.P.tau}", ""), "select task, concept_id from focus", True))
def ablate_degree_gate(spark, sf):
    p = wd(spark, sf)
    return M.find_focus(p.small, p.big, replace(M.Settings(), **M.ABLATIONS["degree_gate"]), steps(spark, sf).pairs).focus


_GRID = (0.0, 0.001, 0.01, 0.05, 0.2)


@query(_with(_TWO, "select cast(g as double) as gamma, task, count(*) as kept from rel, (select unnest([" + ", ".join(map(str, _GRID)) + "]) as g) where r >= g group by all"))
def sweep_gamma(spark, sf):
    grid = spark.createDataFrame([(g,) for g in _GRID], "gamma double")
    return steps(spark, sf).relevance.join(F.broadcast(grid), F.col("r") >= F.col("gamma")).groupBy("gamma", "task").agg(F.count("*").alias("kept"))  # five rows


@query(_with(_ONE, "select cast(g as double) as beta, task, count(*) as kept from scored, (select unnest([" + ", ".join(map(str, _GRID)) + "]) as g) where s > g group by all"))
def sweep_beta(spark, sf):
    grid = spark.createDataFrame([(g,) for g in _GRID], "beta double")
    return steps(spark, sf).scores.join(F.broadcast(grid), F.col("s") > F.col("beta")).groupBy("beta", "task").agg(F.count("*").alias("kept"))  # five rows


@query(
    _with(
        _FOUR,
        """select (select sum(a.n * b.m) from (select count(*) as n from d_c) x, (select count(*) as n from small_c) a, (select count(*) as m from d_c) b) as compared, (select count(*) from pairs) as over_alpha,
  (select sum(a.n * b.n) from (select rel, count(*) as n from small_r group by rel) a join (select rel, count(*) as n from d_r group by rel) b using (rel)) as edges_without, (select count(*) from pg) as edges_with""",
        True,
    )
)
def work_counters(spark, sf):
    from focusmatch.reports import work_counters as count

    return count(wd(spark, sf), steps(spark, sf))


# --- tasks on the star schema ---------------------------------------------------------------------------------------

_WH = f"""{O.WAREHOUSE},
d_c as materialized (select concept_id, label, cast(null as varchar) as lang, kind from w_c),
d_r as materialized (select distinct src, dst, rel, family from w_r),
dn as (select src as v, dst as w from d_r where rel in ('located_in', 'narrows')),
rg as (select 'wh_' || replace(concept_id, ':', '_') as task, concept_id from d_c where kind = 'region'),
nt as (select task, v as concept_id from rg join dn on w = concept_id),
kept as materialized (
  select * from rg union all select * from nt union all select task, v from nt join dn on w = concept_id where starts_with(v, 'supplier:')
  union all select 'wh_parts', concept_id from d_c where kind in ('noun', 'name')
),
small_c as materialized (
  select task, concept_id as small_id, lang,
    case when substr(md5(concept_id), 3, 1) in ('0', '1', '2', '3') then left(label, length(label) // 2) || substr(label, length(label) // 2 + 2) else label end as label from kept join d_c using (concept_id)
),
small_r as materialized (select a.task, r.src, r.dst, r.rel from d_r r join kept a on a.concept_id = r.src join kept b on b.concept_id = r.dst and a.task = b.task),
gold as (select task, concept_id as small_id, concept_id as big_id from kept)"""
_WH_ONE = f"{_WH},{O.PAIRS}"


def wh(spark: SparkSession, sf: str) -> W.Pair:
    return _once(spark, sf, "wh", lambda: W.warehouse_tasks(spark, sf))


@query(_with(_WH, _TASKS_SQL))
def report_tasks_wh(spark, sf):
    return W.task_profile(wh(spark, sf)).withColumns(_r("degree"))


@query(_with(f"{_WH_ONE},{O.ranked('pairs')}", _BEST))
def match_lexical_wh(spark, sf):
    return M.lexical_match(wh(spark, sf).small, wh(spark, sf).big).withColumns(_r("score"))


@query(_with(f"{_WH_ONE},{O.NEAR},{O.FOCUS},{O.GRAPH}{O.rounds(3)},{O.ranked('f3')}", _BEST, True))
def match_focused_flood_wh(spark, sf):
    return M.focused_match(wh(spark, sf).small, wh(spark, sf).big).withColumns(_r("score"))


# --- worked example -----------------------------------------------------------------------------------------------

_TOY = "m(big, small, s) as (values " + ", ".join(f"('{b}', '{a}', cast({v} as double))" for b, cells in toy.MATRIX.items() for a, v in zip(toy.SMALL, cells)) + "),\n" + (
    "e(a, b) as (values " + ", ".join(f"('{a}', '{b}')" for a, b in toy.BIG_EDGES) + "),\nu as (select a, b from e union select b, a from e),\n"
    "c0 as (select big, sum(case when s > 0.3 then s else 0 end) as s from m group by big),\nc as (select * from c0 where s > 0.4),\n"
    "h as (select a, b, 1 as d from u union all select x.a, y.b, 2 from u x join u y on x.b = y.a where x.a <> y.b),\n"
    "r0 as (select c.big, c.s * sum(o.s * exp(-d * d)) as r from c join h on h.a = c.big join c0 o on o.big = h.b group by c.big, c.s),\nr as (select big, r / (select max(r) from r0) as r from r0)"
)


def _toy_steps(spark) -> M.Steps:
    small, big = toy.ontologies(spark)
    return M.find_focus(small, big, toy.SETTINGS, toy.given_pairs(spark))


@query(_with(_TOY, "select big as concept_id, round(s, 6) as s from c"))
def toy_candidates(spark, sf):
    return _toy_steps(spark).candidates.select("concept_id", F.round("s", 6).alias("s"))


@query(_with(_TOY, "select big as concept_id, round(r, 6) as r from r"))
def toy_relevance(spark, sf):
    return _toy_steps(spark).relevance.select("concept_id", F.round("r", 6).alias("r"))


@query(_with(_TOY, "select big as concept_id from r where r >= 0.05"))
def toy_focus(spark, sf):
    return _toy_steps(spark).focus.select("concept_id")


@query("select * from (values ('Automobile', 'Car'), ('Manufacturer', 'Manufacturer'), ('Information', 'Description'), ('Model', 'Model')) t(small_id, big_id)")
def toy_matches(spark, sf):
    small, big = toy.ontologies(spark)
    return M.focused_match(small, big, toy.SETTINGS, steps=_toy_steps(spark)).select("small_id", "big_id")


# --- relational operators around ----------------------------------------------------------------------------------


@query(
    """select p.event_id, p.user_id, p.ts, v.ts as right_ts, v.event_id as right_event_id from events p left join lateral (
  select ts, event_id from events v where v.event_type = 'view' and v.user_id = p.user_id and v.ts <= p.ts order by ts desc, event_id desc limit 1) v on true
where p.event_type = 'purchase'"""
)
def asof_events(spark, sf):
    e = W.tables(spark, sf, "events")[0].select("event_id", "user_id", "ts", "event_type")
    cut = lambda kind: e.where(F.col("event_type") == kind).select("event_id", "user_id", "ts")
    return R.as_of(cut("purchase"), cut("view"), "user_id", "ts", ["event_id"], "event_id")


@query(
    """with g as (select user_id, ts, case when ts < lag(ts) over w + interval 6 hour then 0 else 1 end as new from events window w as (partition by user_id order by ts)),
s as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from g)
select user_id, min(ts) as started, max(ts) as ended, count(*) as n from s group by user_id, k"""
)
def session_events(spark, sf):
    return R.sessions(W.tables(spark, sf, "events")[0], "user_id", "ts", 6 * 3600)


@query("select event_type, cast(json_extract(props, '$.k') as integer) as k, count(*) as n, round(sum(value), 4) as total from events group by all")
def json_props(spark, sf):
    e = W.tables(spark, sf, "events")[0].withColumn("k", F.from_json("props", "k int")["k"])
    return e.groupBy("event_type", "k").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("select event_id, user_id from events where cast('0x' || left(md5(cast(user_id as varchar)), 8) as bigint) < cast(floor(0.1 * 4294967296) as bigint)")
def hash_sampled_events(spark, sf):
    return R.hash_sample(W.tables(spark, sf, "events")[0], "user_id", 0.1).select("event_id", "user_id")


def _events(spark, sf) -> DataFrame:
    return W.tables(spark, sf, "events")[0]


@query(
    """select event_id, rank() over w as rank, dense_rank() over w as dense, ntile(4) over v as quarter, round(percent_rank() over w, 6) as percent, round(cume_dist() over w, 6) as cume,
  lead(event_id) over v as following, first_value(event_id) over v as first, nth_value(event_id, 2) over (partition by event_type order by user_id, event_id rows between unbounded preceding and unbounded following) as second
from events window w as (partition by event_type order by user_id), v as (partition by event_type order by user_id, event_id)"""
)
def rank_family(spark, sf):
    from pyspark.sql import Window

    w, v = Window.partitionBy("event_type").orderBy("user_id"), Window.partitionBy("event_type").orderBy("user_id", "event_id")
    whole = v.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _events(spark, sf).select(
        "event_id", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.ntile(4).over(v).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("percent"),
        F.round(F.cume_dist().over(w), 6).alias("cume"), F.lead("event_id").over(v).alias("following"), F.first("event_id").over(v).alias("first"), F.nth_value("event_id", 2).over(whole).alias("second"),
    )


@query(
    """select event_id, count(*) over (partition by user_id order by epoch(ts) range between 86400 preceding and current row) as day_before,
  count(*) over (partition by user_id order by ts, event_id rows between 2 preceding and 1 following) as around from events"""
)
def window_frames(spark, sf):
    from pyspark.sql import Window

    return _events(spark, sf).select(
        "event_id", F.expr("count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row)").alias("day_before"),
        F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 1)).alias("around"),
    )


@query("select event_id, user_id, event_type from events order by user_id desc, event_id limit 25 offset 50")
def page_of_events(spark, sf):
    return _events(spark, sf).orderBy(F.desc("user_id"), "event_id").offset(50).limit(25).select("event_id", "user_id", "event_type")


@query(
    "select coalesce(event_type, 'all') as event_type, coalesce(month, 'all') as month, count(*) as n from (select event_type, strftime(ts, '%Y-%m') as month from events) group by cube (event_type, month)"
)
def cube_events(spark, sf):
    rows = _events(spark, sf).withColumn("month", F.date_format("ts", "yyyy-MM")).cube("event_type", "month").agg(F.count("*").alias("n"))
    return rows.na.fill("all", ["event_type", "month"])


@query("select coalesce(l_returnflag, '-') as flag, coalesce(l_linestatus, '-') as status, count(*) as n, sum(l_quantity) as quantity from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def grouping_sets_lines(spark, sf):
    rows = W.tables(spark, sf, "lineitem")[0].groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))
    return rows.select(F.coalesce("l_returnflag", F.lit("-")).alias("flag"), F.coalesce("l_linestatus", F.lit("-")).alias("status"), "n", "quantity")


@query("select l_returnflag as flag, count(*) filter (where l_linestatus = 'F') as f, count(*) filter (where l_linestatus = 'O') as o from lineitem group by l_returnflag")
def pivot_lines(spark, sf):
    rows = W.tables(spark, sf, "lineitem")[0].groupBy(F.col("l_returnflag").alias("flag")).pivot("l_linestatus", ["F", "O"]).count()
    return rows.select("flag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@query("select event_type, count(distinct user_id) as users, true as near from events group by event_type")
def approximate_users(spark, sf):
    rows = _events(spark, sf).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("about"))
    return rows.select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 0.1 * F.col("users") + 1).alias("near"))


_LANGS = "(select nullif(lang, 'fr') as lang, count(*) as n from documents group by 1)"


@query(f"select a.lang, a.n, b.n as m from {_LANGS} a join {_LANGS} b on a.lang is not distinct from b.lang")
def null_safe_join(spark, sf):
    one = W.tables(spark, sf, "documents")[0].groupBy(F.nullif("lang", F.lit("fr")).alias("lang")).agg(F.count("*").alias("n"))
    return one.alias("a").join(one.alias("b"), F.col("a.lang").eqNullSafe(F.col("b.lang"))).select("a.lang", "a.n", F.col("b.n").alias("m"))


@query("select n.n_name, c.c_custkey, c.c_acctbal from nation n, lateral (select c_custkey, c_acctbal from customer where c_nationkey = n.n_nationkey order by c_acctbal desc, c_custkey limit 3) c")
def lateral_top_customers(spark, sf):
    nation, customer = W.tables(spark, sf, "nation", "customer")
    n = nation.alias("n")
    mine = customer.where(F.col("c_nationkey") == F.col("n.n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(3).select("c_custkey", "c_acctbal")
    return n.lateralJoin(mine).select("n_name", "c_custkey", "c_acctbal")


_SUBQUERIES = """select c_custkey, c_acctbal from customer c where c_acctbal > (select avg(c_acctbal) from customer d where d.c_nationkey = c.c_nationkey)
  and exists (select 1 from orders where o_custkey = c_custkey) and c_nationkey in (select n_nationkey from nation where n_regionkey = 1) and c_custkey not in (select o_custkey from orders where o_orderpriority = '1-URGENT' and o_custkey is not null)"""


@query(_SUBQUERIES)
def subqueries(spark, sf):
    for name, df in zip(("customer", "orders", "nation"), W.tables(spark, sf, "customer", "orders", "nation")):
        df.createOrReplaceTempView(f"focusmatch_{name}")
    sql = _SUBQUERIES
    for name in ("customer", "orders", "nation"):
        sql = sql.replace(f"from {name}", f"from focusmatch_{name}")
    return spark.sql(sql)


@query(_with(_ONE, "select task, round(min(s), 6) as low, round(quantile_disc(s, 0.5), 6) as middle, round(max(s), 6) as high from pairs group by task"))
def pair_quantiles(spark, sf):
    rows = steps(spark, sf).pairs.groupBy("task").agg(F.min("s").alias("low"), F.percentile_approx("s", 0.5, 1_000_000).alias("middle"), F.max("s").alias("high"))
    return rows.withColumns(_r("low", "middle", "high"))


@query("select user_id, array_to_string(list_sort(list(event_type || '=' || n)), ',') as kinds, sum(n) as n from (select user_id, event_type, count(*) as n from events group by all) group by user_id")
def map_of_types(spark, sf):
    one = _events(spark, sf).groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))  # five types
    line = F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k).cast("string"))), ",")
    return one.select("user_id", line.alias("kinds"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, v: s + v).alias("n"))


@query("select event_type, count(*) as n from events where event_type in ('click', 'purchase') group by event_type")
def sampled_by_type(spark, sf):
    return _events(spark, sf).sampleBy("event_type", {"click": 1.0, "purchase": 1.0}, 1).groupBy("event_type").agg(F.count("*").alias("n"))


@query("select 'host:' || a.host as a, count(*) as reached from (select distinct url as u, lower(regexp_extract(url, '^[A-Za-z]+://([^/?#:]+)', 1)) as host from pages) a group by a.host")
def pages_by_host(spark, sf):
    host = B.host_of(F.col("url"))
    return W.tables(spark, sf, "pages")[0].select("url", F.concat(F.lit("host:"), host).alias("a")).distinct().groupBy("a").agg(F.count("*").alias("reached"))
