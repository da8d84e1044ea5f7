"""The approaches compared, each for a batch of tasks against one large ontology."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, functions as F

from focusmatch.functions.similarity import radius_for
from focusmatch.model import Ontology
from focusmatch.operators import candidates as C, flooding as P, focus as X, graph as G, influence as I, pairs as S
from focusmatch.operators.selection import PLACES, select_matches
from focusmatch.runtime import materialise


@dataclass(frozen=True)
class Settings:
    """Every threshold and choice.

    Thresholds come from the tuning pool alone.  By default propagation starts from the pairs above ``alpha`` and
    takes three rounds; :data:`PUBLISHED` starts from all pairs and goes on until it settles.
    ``radius`` ``"auto"`` is the least beyond which no single influence reaches ``tolerance``.  ``scorer``: a
    name of ``SCORERS``, ``tree`` or ``blend`` (with the word tree given to the matcher), or ``given`` (with the pairs given).
    """

    alpha: float = 0.8
    beta: float = 0.0
    gamma: float = 0.01
    tau: float | None = 0.75
    sigma: float = 1.0
    radius: int | str = 2
    tolerance: float = 1.3e-4
    rounds: int = 3
    eps: float | None = None
    normalise: bool = True
    normalise_relevance: bool = True
    normalise_flood: str = "max"
    restart: str = "none"
    damping: float = 0.1
    influencers: str = "all"
    initial: str = "over"
    scorer: str = "edit"
    lang_policy: str = "any"
    select: str = "best"
    threshold: float = 0.0
    use_influence: bool = True
    use_focus: bool = True
    budget: int | None = None
    layout: str = "auto"


#: Propagation as published: all pairs have their similarity at first, and rounds go on until none changes by more than the threshold.
PUBLISHED = Settings(initial="all", rounds=100, eps=1e-3)

#: Best of a grid on the tuning pool alone (``reports.choose_settings``): no candidate is cut by its relevance, the
#: degree gate stays, and structure decides between labels that are nearly as alike.
TUNED = Settings(gamma=0.0, restart="damped", damping=0.05)


@dataclass
class Small:
    """A batch of small ontologies: concepts (``task, small_id, label``) and relations (``task, src, dst, rel``)."""

    concepts: DataFrame
    relations: DataFrame


@dataclass
class Steps:
    """Frames of one run, for reports."""

    pairs: DataFrame
    scores: DataFrame
    candidates: DataFrame
    relevance: DataFrame
    retained: DataFrame
    pieces: DataFrame
    focus: DataFrame
    focus_relations: DataFrame
    extra: dict = field(default_factory=dict)


def big_labels(big: Ontology) -> DataFrame:
    return big.concepts.select(F.col("concept_id").alias("big_id"), "label", "lang")


def lexical_pairs(small: Small, big: Ontology, p: Settings, tree: DataFrame | None = None, given: DataFrame | None = None) -> DataFrame:
    """``task, big_id, small_id, s`` above alpha by the scorer asked for.

    ``tree``: word taxonomy (``node, parent, word``) of the scorers ``tree`` and ``blend``;
    ``given``: the similarities themselves, of which those above alpha are taken.
    """
    if p.scorer == "given":
        return given.select("task", "big_id", "small_id", "s").where(F.col("s") > p.alpha)
    if p.scorer in ("tree", "blend"):
        return S.tree_pairs(big_labels(big), small.concepts, tree, p.alpha, p.scorer == "blend")
    return S.pair_similarity(big_labels(big), small.concepts, p.alpha, p.scorer, p.lang_policy)


def starting_pairs(small: Small, big: Ontology, p: Settings) -> DataFrame:
    """What propagation over the whole large ontology starts from; ``initial`` ``all`` makes every pair, as many as both sides multiply to."""
    return lexical_pairs(small, big, replace(p, alpha=0.0) if p.initial == "all" else p)


def find_focus(small: Small, big: Ontology, p: Settings = Settings(), pairs: DataFrame | None = None) -> Steps:
    """Steps 1 and 2: candidates, relevance, and the focus."""
    pairs = materialise(lexical_pairs(small, big, p) if pairs is None else pairs, "pairs")
    scores = materialise(C.scores_against(pairs, p.normalise), "scored")
    cands = materialise(C.select_candidates(scores, p.beta), "candidates")
    if p.use_influence:
        lenders = (scores if p.influencers == "all" else cands).where("s > 0")
        edges = materialise(G.undirected(big.relations), "undirected")
        radius = radius_for(p.tolerance, p.sigma) if p.radius == "auto" else p.radius
        rel = I.relevance(cands, I.total_within(cands, lenders, edges, radius, p.sigma), p.normalise_relevance)
        rel = materialise(rel, "relevance")
        retained = materialise(I.retain_relevant(rel, p.gamma).select("task", "concept_id"), "retained")
    else:
        rel = cands.withColumns({"phi": F.lit(1.0), "r": F.col("s")}).select("task", "concept_id", "s", "phi", "r")
        retained = materialise(rel.where(F.col("r") >= p.gamma).select("task", "concept_id"), "retained")
    degrees = materialise(X.small_degrees(small.concepts, small.relations), "degrees")
    pieces, inside, stats = X.pieces_of(retained, big.relations)
    kept = X.degree_gate(stats, degrees, p.tau).select("task", "piece_id")
    focus = materialise(pieces.join(kept, ["task", "piece_id"]).select("task", "concept_id"), "focus")
    return Steps(pairs, scores, cands, rel, retained, pieces, focus, G.induced(inside, focus, ("task",)), {"stats": stats, "degrees": degrees})


def lexical_match(small: Small, big: Ontology, p: Settings = Settings()) -> DataFrame:
    """Baseline: label similarity alone."""
    if p.select == "best" and p.scorer not in ("tree", "blend", "given"):  # a concept's best needs no other pair of it
        return S.best_pairs(big_labels(big), small.concepts, p.alpha, p.scorer, p.lang_policy, PLACES).withColumn("rank", F.lit(1))
    return select_matches(lexical_pairs(small, big, p), p.select, p.threshold)


def one_pass_match(small: Small, big: Ontology, p: Settings = Settings(), budget: int | None = None) -> DataFrame:
    """Baseline: label similarity and one round of propagation over the whole large ontology, from the best pairs down (all, without a budget)."""
    scores = P.flood_once(small.relations, big.relations, starting_pairs(small, big, p), p.budget if budget is None else budget, p.normalise_flood)
    return select_matches(scores, p.select, p.threshold)


def full_flood_match(small: Small, big: Ontology, p: Settings = Settings()) -> DataFrame:
    """Propagation in full over the whole large ontology, in the factored form."""
    scores = P.flood(small.relations, big.relations, starting_pairs(small, big, p), p.rounds, p.eps, p.normalise_flood, p.restart, "factored", damping=p.damping, best=p.select == "best")
    return select_matches(scores, p.select, p.threshold)


def focus_labels(big: Ontology, focus: DataFrame) -> DataFrame:
    return focus.join(big.concepts.select("concept_id", "label"), "concept_id").select("task", F.col("concept_id").alias("big_id"), "label")


def focused_match(small: Small, big: Ontology, p: Settings = Settings(), fine: str | Callable = "flood", steps: Steps | None = None) -> DataFrame:
    """Steps 1 to 3.  ``fine``: ``flood``, ``one_pass``, or a function of the small batch, the focus
    (``task, big_id, label``), its relations and the label similarities that returns scores."""
    steps = steps or find_focus(small, big, p)
    labels = focus_labels(big, steps.focus)
    if p.initial == "all":  # pairs under alpha too
        base = S.focus_similarity(labels, small.concepts, p.scorer if p.scorer not in ("tree", "blend", "given") else "edit")
    else:
        base = steps.pairs.join(steps.focus.withColumnRenamed("concept_id", "big_id"), ["task", "big_id"], "left_semi")
    if callable(fine):
        scores = fine(small, labels, steps.focus_relations, base)
    elif fine == "one_pass":
        scores = P.flood_once(small.relations, steps.focus_relations, base, p.budget, p.normalise_flood, p.layout) if p.restart == "none" and p.normalise_flood != "component_max" else P.flood(
            small.relations, steps.focus_relations, base, 1, p.eps, p.normalise_flood, p.restart, p.layout, pieces=steps.pieces, damping=p.damping
        )
    else:
        scores = P.flood(small.relations, steps.focus_relations, base, p.rounds, p.eps, p.normalise_flood, p.restart, p.layout, pieces=steps.pieces, damping=p.damping, best=p.select == "best")
    return select_matches(scores, p.select, p.threshold)


MATCHERS: dict[str, Callable[..., DataFrame]] = {
    "lexical": lexical_match,
    "one_pass": one_pass_match,
    "focused_one_pass": lambda small, big, p=Settings(): focused_match(small, big, p, "one_pass"),
    "focused_flood": lambda small, big, p=Settings(): focused_match(small, big, p, "flood"),
    "full_flood": full_flood_match,
}

#: Parts of the method to leave out, one at a time.
ABLATIONS = {
    "none": {}, "candidates_cut": {"beta": 0.0}, "relevance_cut": {"gamma": 0.0}, "influence": {"use_influence": False}, "degree_gate": {"tau": None}, "far_influencers": {"influencers": "candidates"}, "second_hop": {"radius": 1},
}


def ablate(small: Small, big: Ontology, drop: str, p: Settings = Settings()) -> DataFrame:
    """The focused matcher without one of its parts; ``focus``: propagation on everything."""
    if drop == "focus":
        return full_flood_match(small, big, p)
    return focused_match(small, big, replace(p, **ABLATIONS[drop]))


def match(concepts: list[str] | None, small: Small, big: Ontology, matcher: str = "focused_flood", p: Settings = Settings()) -> DataFrame:
    """Matches of some small concepts (None: of all).  Scores depend on all of them, so the choice comes last."""
    found = MATCHERS[matcher](small, big, p)
    return found if concepts is None else found.where(F.col("small_id").isin(concepts))
