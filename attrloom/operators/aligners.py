"""Searching for associations of a new source: everywhere, near a view, or in the order of a prior.

A pair counts as a comparison when it is handed to the matcher, after all filters, whatever the matcher says of it.
Attributes are metadata-sized; the choice of relations decides which value indexes are read at all.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.plans.graph import SearchGraph, add_associations

Pair = tuple[str, str]
#: ``(new attribute, old attribute)`` pairs to confidences; a pair without one is no alignment.
Matcher = Callable[[list[Pair]], dict[Pair, float]]


@dataclass
class Alignment:
    strategy: str
    new_source: str
    relations: list[str]
    compared: list[Pair]
    found: dict[Pair, float]
    seconds: float
    edges: list[str] = field(default_factory=list)

    @property
    def n_comparisons(self) -> int:
        return len(self.compared)


def candidate_pairs(graph: SearchGraph, new: str, relations: list[str], filtered: set[Pair] | None, skip: set[Pair] = frozenset()) -> list[Pair]:
    mine = graph.attributes_of(new)
    pairs = [(a, b) for r in relations if r != new for a in mine for b in graph.attributes_of(r)]
    if filtered is not None:
        pairs = [p for p in pairs if (min(p), max(p)) in filtered]
    return [p for p in pairs if p not in skip]


def _align(strategy: str, graph: SearchGraph, new: str, relations: list[str], matcher: Matcher, filtered: set[Pair] | None, least: float, skip: set[Pair] = frozenset()) -> Alignment:
    began = time.perf_counter()
    pairs = candidate_pairs(graph, new, relations, filtered, skip)
    found = {p: c for p, c in matcher(pairs).items() if c >= least}
    out = Alignment(strategy, new, relations, pairs, found, time.perf_counter() - began)
    out.edges = add_associations(graph, [(a, b, {"mismatch": 1.0 - c}) for (a, b), c in sorted(found.items())])
    return out


def exhaustive(graph: SearchGraph, new: str, matcher: Matcher, filtered: set[Pair] | None = None, least: float = 0.6) -> Alignment:
    """The new source against every other relation."""
    return _align("exhaustive", graph, new, graph.relations(), matcher, filtered, least)


def neighbourhood(graph: SearchGraph, keywords: list[str], alpha: float) -> list[str]:
    """Relations with a node within ``alpha`` of some keyword; distances start at each keyword alone."""
    near: set[str] = set()
    for k in keywords:
        near |= {graph.relation[n] for n in graph.distances([k], alpha) if n in graph.relation}
    return sorted(near)


def view_scoped(graph: SearchGraph, new: str, keywords: list[str], alpha: float, matcher: Matcher, filtered: set[Pair] | None = None, least: float = 0.6, skip: set[Pair] = frozenset()) -> Alignment:
    """The new source against relations near the view only. With costs above zero and ``alpha`` the cost of the view's
    k-th tree, a relation outside can't enter one of the k best trees by one new edge. It may by two, leaving the new
    source and coming back: ``tests`` show the case, and ``exhaustive`` is the way to be sure."""
    return _align("view_scoped", graph, new, neighbourhood(graph, keywords, alpha), matcher, filtered, least, skip)


def extend_for_view(graph: SearchGraph, new: str, keywords: list[str], alpha: float, matcher: Matcher, compared: set[Pair], filtered: set[Pair] | None = None, least: float = 0.6) -> Alignment:
    """For a later view: only pairs that were not compared before."""
    return view_scoped(graph, new, keywords, alpha, matcher, filtered, least, compared)


def prior_ordered(graph: SearchGraph, new: str, prior: dict[str, float], matcher: Matcher, budget: int | None = None, filtered: set[Pair] | None = None, least: float = 0.6) -> Alignment:
    """Relations by their prior, a cost; ``budget`` relations of them, or all."""
    order = sorted((r for r in graph.relations() if r != new), key=lambda r: (prior.get(r, float("inf")), r))
    return _align("prior_ordered", graph, new, order[:budget], matcher, filtered, least)


def prior_from_weights(weights: dict[str, float]) -> dict[str, float]:
    """Relations' learned weights, as costs."""
    return {f[4:]: w for f, w in weights.items() if f.startswith("rel:")}


def prior_from_rank(spark: SparkSession, graph: SearchGraph, damping: float = 0.85, rounds: int = 20) -> DataFrame:
    """``(relation, p)``: link analysis on the search graph, by joins and sums; high rank is a low cost."""
    edges = spark.createDataFrame([(e.a, e.b) for e in graph.edges.values()] + [(e.b, e.a) for e in graph.edges.values()], "a string, b string")
    degree = edges.groupBy("a").agg(F.count("*").alias("d"))
    links = edges.join(degree, "a").cache()
    nodes = spark.createDataFrame([(n,) for n in graph.kinds], "node string").cache()
    n = len(graph.kinds)
    rank = nodes.withColumn("r", F.lit(1.0 / n))
    for _ in range(rounds):
        flow = links.join(rank, links["a"] == rank["node"]).groupBy("b").agg(F.sum(F.col("r") / F.col("d")).alias("in"))
        rank = nodes.join(flow, nodes["node"] == flow["b"], "left").select("node", ((1 - damping) / n + damping * F.coalesce("in", F.lit(0.0))).alias("r"))
    where = spark.createDataFrame(sorted(graph.relation.items()), "node string, relation string")
    return rank.join(where, "node").groupBy("relation").agg((-F.sum("r")).alias("p"))


def counted(graph: SearchGraph, new: str, relations: list[str], filtered: set[Pair] | None = None) -> int:
    return len(candidate_pairs(graph, new, relations, filtered))
