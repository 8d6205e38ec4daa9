"""The registered queries of the methods, measures and workloads, and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.evaluation import metrics, workloads
from attrloom.evaluation import schema as fixed
from attrloom.operators import aligners, keywords, matchers, relational, values
from attrloom.plans import graph as graphs
from attrloom.plans import learner, view
from attrloom.plans.trees import kbest
from attrloom.shared import saved
from attrloom.sources import catalog
from attrloom.streaming import streams

GOLD9 = catalog.GOLD_RELATIONS
WORDS = ["AFRICA", "BUILDING", "URGENT", "widget", "Brand#13", "s_acctbal"]
Query = dict[str, object]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two keywords to a ranked view: the rows of the best trees, with cost and provenance."""
    return workloads.best_answers(spark, sf_dir, ("AFRICA", "BUILDING"), k=2).frame().orderBy("_cost", "_query_id")


# ---- graph -----------------------------------------------------------------------------------------------------------


def _nodes(s, d, relations=catalog.TABLES):
    return catalog.scan_catalog(s, d, relations)


def catalog_nodes(s, d):
    """The nodes of all tables, with the rows of each relation and how many of them hold each attribute."""
    return catalog.measured_catalog(s, d, catalog.TABLES)


def _measured(s, d, relations=catalog.TABLES):
    return saved(catalog.measured_catalog(s, d, relations))


def _cells(nodes, end, name):
    return nodes.select(F.col("node_id").alias(end), F.col("n_cells").alias(name))


def containment(s, d):
    """Attributes in their relations, with how many rows hold them."""
    n = _measured(s, d)
    return catalog.containment_edges(n).join(_cells(n, "dst", "n_cells"), "dst").select("edge_id", "src", "dst", "n_cells")


def declared_keys(s, d):
    """Declared keys, with how many rows hold either end."""
    n = _measured(s, d)
    e = catalog.key_edges(n).join(_cells(n, "src", "n_src"), "src").join(_cells(n, "dst", "n_dst"), "dst")
    return e.select("edge_id", "src", "dst", "n_src", "n_dst")


def associations(s, d):
    top = matchers.top_y(_held_pairwise(s, d), 2)
    return catalog.association_edges(top, workloads.CONFIDENT, 2).select("edge_id", "src", "dst")


# ---- keywords --------------------------------------------------------------------------------------------------------


def _values(s, d):
    return keywords.keyword_values(s, d, GOLD9)


def _labels(s, d):
    return keywords.labels(_nodes(s, d, GOLD9))


def keyword_postings(s, d):
    return keywords.postings(_values(s, d))


def match_tfidf(s, d):
    return keywords.match_tfidf(s, WORDS, _values(s, d), _labels(s, d)).withColumn("similarity", F.round("similarity", 6))


def match_edit(s, d):
    return keywords.match_edit(s, WORDS, _values(s, d), _labels(s, d)).withColumn("similarity", F.round("similarity", 6))


def match_ngram(s, d):
    return keywords.match_ngram(s, WORDS, _values(s, d), _labels(s, d)).withColumn("similarity", F.round("similarity", 6))


#: The declared keys and selections that the ten keyword queries come to, as plans that SQL text is made from.
ANSWERS = [
    ([0, 1], [("region.r_name", "AFRICA"), ("customer.c_mktsegment", "BUILDING")], []),
    ([0, 2], [("region.r_name", "ASIA")], ["supplier.s_acctbal"]),
    ([3], [("orders.o_orderpriority", "URGENT"), ("customer.c_mktsegment", "MACHINERY")], []),
    ([5, 4], [("part.p_name", "widget"), ("orders.o_orderpriority", "URGENT")], []),
    ([6, 5], [("supplier.s_name", "Supplier#000000003"), ("part.p_name", "widget")], []),
    ([7], [("documents.source", "src3")], ["labels.quality"]),
    ([1, 3], [("nation.n_name", "NATION_5"), ("orders.o_orderpriority", "URGENT")], []),
    ([0, 2], [("region.r_name", "EUROPE")], ["supplier.s_name"]),
    ([5, 4, 3], [("part.p_brand", "Brand#13"), ("customer.c_mktsegment", "FURNITURE")], []),
    ([7], [("documents.lang", "fr")], ["labels.toxic"]),
]


def answer_plan(i: int) -> view.ConjunctivePlan:
    keys, chosen, shown = ANSWERS[i]
    joins = tuple(sorted(tuple(sorted(catalog.KEYS[k])) for k in keys))
    select = sorted({a for p in joins for a in p} | {a for a, _ in chosen} | set(shown))
    atoms = sorted({a.split(".")[0] for a in select})
    return view.ConjunctivePlan(f"k{i + 1}", 0.0, tuple(atoms), joins, tuple(chosen), tuple(select))


def keyword_answers(i: int):
    def run(s, d):
        v = workloads.best_answers(s, d, workloads.KEYS10[i])
        return view.to_dataframe(v.plans[0], v.load)

    return run


def ranked_union(s, d):
    """Two trees of one query, united under aligned columns."""
    v = workloads.best_answers(s, d, workloads.KEYS10[1], k=3)
    return v.frame().groupBy("_query_id").agg(F.count("*").alias("n"), F.round(F.first("_cost"), 6).alias("cost"))


def trees_of(method: str):
    def run(s, d):
        g = workloads.base_graph(s, d, GOLD9)
        q, _ = graphs.expand(g, ["region", "orders", "part"], [(k, k, True, 1.0) for k in ("region", "orders", "part")])
        found = kbest(q, ["keyword:region", "keyword:orders", "keyword:part"], 3, method)
        return s.createDataFrame([(i, float(round(t.cost, 9)), t.id) for i, t in enumerate(found)], "place int, cost double, edges string")

    return run


# ---- matchers --------------------------------------------------------------------------------------------------------


def _meta(s, d):
    return matchers.metadata_scores(matchers.attribute_table(_nodes(s, d, GOLD9)))


def _held_meta(s, d):
    """The same of attributes that hold a value: without one there is nothing to join on."""
    return matchers.metadata_scores(matchers.attribute_table(_measured(s, d, GOLD9).where("n_cells > 0")))


def _held_pairwise(s, d):
    return matchers.pairwise_top(matchers.directed(_held_meta(s, d)))


def metadata_scores(s, d):
    return _meta(s, d)


def metadata_pairwise(s, d):
    return matchers.pairwise_top(matchers.directed(_meta(s, d)))


def metadata_top2(s, d):
    return matchers.top_y(metadata_pairwise(s, d), 2)


def metadata_certain(s, d):
    return matchers.top_y(metadata_pairwise(s, d), 3, 0.95)


def metadata_one_to_one(s, d):
    return matchers.one_to_one(_meta(s, d).where(f"confidence >= {workloads.CONFIDENT}"))


def normalised(method):
    def run(s, d):
        return matchers.normalized(_held_meta(s, d), method).withColumn("confidence", F.round("confidence", 6))

    return run


def _index(s, d, policy="integral"):
    return values.value_index(s, d, GOLD9, policy)


def value_index(s, d):
    return _index(s, d)


def value_index_all(s, d):
    return _index(s, d, "all").groupBy("attr_id").agg(F.count("*").alias("n_values"), F.sum("freq").alias("n_cells"))


def incidence(s, d):
    return values.incidence(_index(s, d))


def signatures(s, d):
    return values.signatures(_index(s, d)).select(F.array_join("attrs", ",").alias("attrs"), "n_values")


def overlap_pairs(s, d):
    return values.overlaps(values.signatures(_index(s, d)))


def overlap_evidence(s, d):
    return values.evidence(_index(s, d)).withColumns({c: F.round(c, 9) for c in ("jaccard", "containment")})


def overlap_matcher(s, d):
    return matchers.top_y(matchers.directed(matchers.overlap_matcher(values.evidence(_index(s, d)))), 2).withColumn("confidence", F.round("confidence", 9))


def sketch_overlaps(s, d):
    """Estimates of Jaccard from sketches, beside the exact values."""
    index = _index(s, d).cache()
    near = values.sketch_jaccard(values.minhash_sketches(index)).withColumnRenamed("jaccard", "estimate")
    return values.evidence(index).join(near, ["a", "b"], "left").select("a", "b", "jaccard", F.coalesce("estimate", F.lit(0.0)).alias("estimate"))


def incidence_size(s, d):
    e = values.incidence(_index(s, d))
    return e.agg(F.countDistinct("attr_id").alias("attributes"), F.countDistinct("value_key").alias("shared_values"), F.count("*").alias("edges"))


def _rounded(df):
    return df.withColumn("score", F.round("score", 9)).where("score > 0")


def propagation(**how):
    policy = how.pop("policy", "integral")

    def run(s, d):
        return _rounded(matchers.propagate_from(s, values.hashed_signatures(s, d, GOLD9, policy), **how))

    return run


def propagation_frames(weight: str):
    def run(s, d):
        return _rounded(matchers.propagate_frames(_index(s, d), weight=weight))

    return run


def propagation_accession(s, d):
    return _rounded(workloads.propagation_labels(s, d, GOLD9, "drop", True))


def propagation_of_index(s, d):
    return _rounded(matchers.propagate(s, _index(s, d)))


def hashed_signatures(s, d):
    return values.hashed_signatures(s, d, GOLD9).select(F.array_join("attrs", ",").alias("attrs"), "n_values")


def propagation_alignments(s, d):
    return matchers.to_alignments(matchers.propagate_from(s, values.hashed_signatures(s, d, GOLD9)), 2).withColumn("confidence", F.round("confidence", 9))


def walk_sample(s, d):
    """Sampled walks from one attribute, beside the propagated scores."""
    rows = [(r["attrs"], r["n_values"]) for r in values.signatures(_index(s, d)).orderBy("attrs").collect()]
    walks = matchers.sample_walks(rows, "orders.o_custkey", 2000, seed=1)
    scores = {b: x for a, b, x in matchers.propagate_signatures(rows) if a == "orders.o_custkey"}
    return s.createDataFrame([(k, float(walks.get(k, 0.0)), float(scores.get(k, 0.0))) for k in sorted(walks.keys() | scores.keys())], "label string, walks double, score double")


def _both(s, d):
    m = matchers.top_y(metadata_pairwise(s, d), 2).where(f"confidence >= {workloads.CONFIDENT}").select(*matchers.CONTRACT)
    o = matchers.top_y(matchers.directed(matchers.overlap_matcher(values.evidence(_index(s, d)))), 2).select(*matchers.CONTRACT)
    return matchers.undirected(m.unionByName(o))


def stacked(s, d):
    return matchers.stacked(_both(s, d), ["meta", "jaccard"]).withColumns({"meta": F.round("meta", 6), "jaccard": F.round("jaccard", 6)})


def averaged(s, d):
    return matchers.averaged(_both(s, d), ["meta", "jaccard"]).withColumn("confidence", F.round("confidence", 9))


def _propagated(s, d, y):
    return matchers.to_alignments(matchers.propagate_from(s, values.hashed_signatures(s, d, GOLD9)), y).select(*matchers.CONTRACT)


def _learned_pair(s, d):
    """Proposals of the two matchers that feedback combines: metadata and propagation."""
    m = matchers.top_y(metadata_pairwise(s, d), 2).where(f"confidence >= {workloads.CONFIDENT}").select(*matchers.CONTRACT)
    return matchers.undirected(m.unionByName(_propagated(s, d, 2)))


def stacked_propagation(s, d):
    return matchers.stacked(_learned_pair(s, d), ["meta", "prop"]).withColumns({"meta": F.round("meta", 6), "prop": F.round("prop", 9)})


def averaged_propagation(s, d):
    return matchers.averaged(_learned_pair(s, d), ["meta", "prop"]).withColumn("confidence", F.round("confidence", 9))


def accuracy_of_average_propagation(s, d):
    return metrics.prf(matchers.averaged(_learned_pair(s, d), ["meta", "prop"]), metrics.gold(s))


def accuracy_propagation(y):
    def run(s, d):
        return metrics.prf(matchers.undirected(_propagated(s, d, y)), metrics.gold(s))

    return run


def accuracy_of_average(s, d):
    return metrics.prf(matchers.averaged(_both(s, d), ["meta", "jaccard"]), metrics.gold(s))


def curve_of_metadata(s, d):
    e = matchers.undirected(matchers.top_y(_held_pairwise(s, d), 2)).select("a", "b", "confidence")
    return metrics.pr_curve(e, metrics.gold(s), "confidence", False)


def accuracy_metadata(y):
    def run(s, d):
        # the measure reads its edges twice
        return metrics.prf(saved(matchers.undirected(matchers.top_y(_held_pairwise(s, d).where(f"confidence >= {workloads.CONFIDENT}"), y))), metrics.gold(s))

    return run


def accuracy_overlap(y):
    def run(s, d):
        return metrics.prf(matchers.undirected(matchers.top_y(matchers.directed(matchers.overlap_matcher(values.evidence(_index(s, d)))), y)), metrics.gold(s))

    return run


def edge_costs(s, d):
    """Costs of overlap edges: a default, a price for missing overlap, a price for the relation of order lines."""
    e = values.evidence(_index(s, d)).where(matchers.relation_of("a") != matchers.relation_of("b")).withColumn("edge_id", F.concat_ws("~", "a", "b"))
    f = e.select("edge_id", F.lit("default").alias("feature"), F.lit(1.0).alias("value"))
    f = f.union(e.select("edge_id", F.lit("mismatch"), 1 - F.col("jaccard")))
    for end in ("a", "b"):
        f = f.union(e.where(matchers.relation_of(end) == "lineitem").select("edge_id", F.lit("rel:lineitem"), F.lit(1.0)))
    w = s.createDataFrame([("default", 1.0), ("mismatch", 0.5), ("rel:lineitem", 0.25)], "feature string, weight double")
    return graphs.edge_costs(f, w).withColumn("cost", F.round("cost", 9))


def confidence_bins(s, d):
    """Metadata confidences in five bins of equal numbers, by fixed inner edges."""
    df = saved(matchers.top_y(_held_pairwise(s, d), 2))
    edges = learner.fit_bins([r["confidence"] for r in df.select("confidence").collect()])  # metadata-sized
    number = sum((F.col("confidence") >= e).cast("int") for e in edges)
    return df.groupBy(number.alias("bin")).agg(F.count("*").alias("n"))


def _neighbour_edges(s, d):
    n = _nodes(s, d, GOLD9)
    return catalog.containment_edges(n).select("src", "dst", F.lit(0.0).alias("cost")).union(catalog.key_edges(n).select("src", "dst", F.lit(1.0)))


def within_driver(s, d):
    g = workloads.base_graph(s, d, GOLD9)
    return s.createDataFrame(sorted(g.distances(["region", "documents"], 2.0).items()), "node string, cost double")


def within_frames(s, d):
    return graphs.within(_neighbour_edges(s, d), s.createDataFrame([("region",), ("documents",)], "node string"), 2.0)


def within_recursive(s, d):
    _neighbour_edges(s, d).createOrReplaceTempView("attrloom_edges")
    return s.sql(graphs.within_sql("attrloom_edges", ["region", "documents"], 2.0, 8))


def exhaustive_counts(s, d):
    """Comparisons of each new source with all others, over attributes that hold a value."""
    rows = [(t + 1, new, r) for t, (_, news) in enumerate(workloads.TRIALS) for new in news for r in catalog.TABLES if r != new and r not in news and new in catalog.TABLES]
    attrs = saved(_measured(s, d).where("kind = 'attribute' and n_cells > 0").groupBy("relation").agg(F.count("*").alias("n")))
    df = s.createDataFrame(rows, "trial int, new_source string, old string")
    df = df.join(attrs.toDF("new_source", "mine"), "new_source").join(attrs.toDF("old", "theirs"), "old")
    return df.groupBy("trial", "new_source").agg(F.sum(F.col("mine") * F.col("theirs")).alias("n_comparisons"))


def filtered_counts(s, d):
    """Comparisons of each relation with all others, where values are shared."""
    p = matchers.overlap_pairs(_index(s, d))
    both = p.select(matchers.relation_of("a").alias("new_source")).union(p.select(matchers.relation_of("b")))
    return both.groupBy("new_source").agg(F.count("*").alias("n_comparisons"))


def relation_rank(s, d):
    return aligners.prior_from_rank(s, workloads.base_graph(s, d, GOLD9)).withColumn("p", F.round("p", 9))


def introductions(s, d):
    return workloads.source_introduction(s, d).drop("seconds")


def incremental_alignment(s, d):
    """A second view after the first: only pairs not compared before."""
    full, scores, _ = workloads.full_graph(s, d)
    c = workloads.calibrate(full, 0)
    match = workloads.table_matcher(scores)
    q = c.query.copy()
    new = workloads.TRIALS[0][1][0]
    q.add_node(new, "relation", new)
    for a in full.attributes_of(new):
        q.add_node(a, "attribute", new)
        q.add_edge(a, new, "contain")
    first = aligners.view_scoped(q, new, c.terminals, c.alpha / 4, match)
    more = aligners.extend_for_view(q, new, c.terminals, c.alpha, match, set(first.compared))
    again = aligners.extend_for_view(q, new, c.terminals, c.alpha, match, set(first.compared) | set(more.compared))
    return s.createDataFrame([("first", first.n_comparisons), ("second", more.n_comparisons), ("again", again.n_comparisons)], "view string, n_comparisons long")


def _session(s, d):
    return workloads.feedback_session(s, d, 10, 4)


def averaged_costs(s, d):
    """Mean cost of each association edge over all feedback steps, beside its last cost."""
    x = _session(s, d)
    rows = []
    for e in x.edges:
        edge = x.graph.edges[e]
        rows.append((edge.a, edge.b, sum(edge.cost(w) for w in x.history) / len(x.history), edge.cost(x.graph.weights)))
    return s.createDataFrame(rows, "a string, b string, mean_cost double, last_cost double")


def pruned_edges(s, d):
    """Precision and recall of what is left under a range of cost thresholds."""
    edges = averaged_costs(s, d).select("a", "b", F.col("mean_cost").alias("cost")).cache()
    truth, out = metrics.gold(s), None
    for t in (1.0, 2.0, 3.0, 4.0, 6.0, 8.0, 12.0):
        row = metrics.prf(metrics.pruned(edges, t), truth).withColumn("threshold", F.lit(t))
        out = row if out is None else out.unionByName(row)
    return out


def scoped_sameness(s, d):
    """Whether a view's best trees are the same after scoped and after exhaustive alignment of each new source."""
    full, scores, _ = workloads.full_graph(s, d)
    match, rows = workloads.table_matcher(scores), []
    for t in range(len(workloads.TRIALS)):
        c = workloads.calibrate(full, t)
        for new in workloads.TRIALS[t][1]:
            found = []
            for scoped in (True, False):
                q = c.query.copy()
                q.add_node(new, "relation", new)
                for a in full.attributes_of(new):
                    q.add_node(a, "attribute", new)
                    q.add_edge(a, new, "contain")
                if scoped:
                    aligners.view_scoped(q, new, c.terminals, c.alpha, match)
                else:
                    aligners.exhaustive(q, new, match)
                found.append(kbest(q, c.terminals, 5))
            rows.append((t + 1, new, metrics.same_topk(*found)))
    return s.createDataFrame(rows, "trial int, new_source string, same boolean")


def edge_features(s, d):
    """Features of the correction graph's association edges, as rows."""
    g, edges, _ = workloads.correction_graph(s, d)
    return s.createDataFrame([(e, f, x) for e in edges for f, x in g.edges[e].features], "edge_id string, feature string, value double")


def learned_prior(s, d):
    """Relations by the prior that feedback gives them, for each trial."""
    full, _, _ = workloads.full_graph(s, d)
    rows = [(t + 1, r, float(p)) for t in range(len(workloads.TRIALS)) for r, p in sorted(workloads.calibrate(full, t).prior.items())]
    return s.createDataFrame(rows, "trial int, relation string, p double")


METHODS = {
    "flagship_ranked_view": flagship,
    "catalog_nodes": catalog_nodes,
    "containment_edges": containment,
    "key_edges": declared_keys,
    "association_edges": associations,
    "keyword_postings": keyword_postings,
    "keyword_match_tfidf": match_tfidf,
    "keyword_match_edit": match_edit,
    "keyword_match_ngram": match_ngram,
    **{f"keyword_view_{i + 1}": keyword_answers(i) for i in range(10)},
    "ranked_union": ranked_union,
    **{f"trees_{m}": trees_of(m) for m in ("exact", "closure", "local")},
    "metadata_scores": metadata_scores,
    "metadata_pairwise_top": metadata_pairwise,
    "metadata_top2": metadata_top2,
    "metadata_top3_unless_certain": metadata_certain,
    "metadata_one_to_one": metadata_one_to_one,
    "confidence_minmax": normalised("minmax"),
    "confidence_rank": normalised("rank"),
    "value_index": value_index,
    "value_index_all_types": value_index_all,
    "incidence_pruned": incidence,
    "signatures": signatures,
    "overlap_pairs": overlap_pairs,
    "overlap_evidence": overlap_evidence,
    "overlap_matcher_top2": overlap_matcher,
    "sketch_overlaps": sketch_overlaps,
    "incidence_size": incidence_size,
    "hashed_signatures": hashed_signatures,
    "propagation_3_rounds": propagation(),
    "propagation_of_index": propagation_of_index,
    "propagation_1_round": propagation(max_iter=1),
    "propagation_numbers_dropped": propagation(policy="drop"),
    "propagation_all_numbers": propagation(policy="all"),
    "propagation_printed_normaliser": propagation(normalizer="printed"),
    "propagation_until_tolerance": propagation(max_iter=60, tol=1e-4),
    "propagation_accession": propagation_accession,
    "propagation_by_joins": propagation_frames("unit"),
    "propagation_freq_weights": propagation_frames("freq"),
    "propagation_idf_weights": propagation_frames("idf"),
    "propagation_alignments": propagation_alignments,
    "propagation_walk_sample": walk_sample,
    "matchers_stacked": stacked,
    "matchers_averaged": averaged,
    "accuracy_averaged": accuracy_of_average,
    "matchers_stacked_propagation": stacked_propagation,
    "matchers_averaged_propagation": averaged_propagation,
    "accuracy_averaged_propagation": accuracy_of_average_propagation,
    **{f"accuracy_propagation_y{y}": accuracy_propagation(y) for y in (1, 2, 5)},
    **{f"accuracy_metadata_y{y}": accuracy_metadata(y) for y in (1, 2, 5)},
    **{f"accuracy_overlap_y{y}": accuracy_overlap(y) for y in (1, 2, 5)},
    "curve_metadata": curve_of_metadata,
    "edge_costs": edge_costs,
    "confidence_bins": confidence_bins,
    "neighbourhood_driver": within_driver,
    "neighbourhood_frames": within_frames,
    "neighbourhood_recursive": within_recursive,
    "comparisons_exhaustive": exhaustive_counts,
    "comparisons_filtered": filtered_counts,
    "relation_rank": relation_rank,
    "incremental_alignment": incremental_alignment,
    "averaged_costs": averaged_costs,
    "pruned_edges": pruned_edges,
    "scoped_sameness": scoped_sameness,
    "edge_features": edge_features,
    "learned_prior": learned_prior,
    "workload_introductions": introductions,
    "workload_strategy_means": workloads.strategy_times,
    "workload_scaling": workloads.scaling,
    "workload_matcher_quality": workloads.matcher_quality,
    "workload_feedback_ladder": workloads.feedback_ladder,
    "workload_gold_gap": workloads.gold_gap_by_step,
    "workload_steps_to_precision": workloads.steps_per_recall,
    "workload_feature_ablation": workloads.feature_ablation,
}
QUERIES = METHODS | relational.QUERIES | streams.QUERIES

# ---- SQL -------------------------------------------------------------------------------------------------------------

_SHORT, _LAB = fixed.keyword_values_sql(), fixed.labels_sql()
_ASKED = "(VALUES " + ", ".join(f"('{w}')" for w in WORDS) + ") AS q(keyword)"
_TOK = fixed.TOKENS.format("value")
_TFIDF = f"""
WITH v AS (SELECT attr_id, value, false AS on_label FROM ({_SHORT}) UNION ALL SELECT attr_id, value, true FROM ({_LAB})),
e AS (SELECT attr_id, value, on_label, unnest({_TOK}) AS token FROM v),
n AS (SELECT count(*)::DOUBLE AS n FROM v),
f AS (SELECT token, ln((1.0 + any_value(n)) / (1 + count(*))) + 1 AS idf FROM e, n GROUP BY token),
q AS (SELECT keyword, unnest({fixed.TOKENS.format('keyword')}) AS token FROM {_ASKED}),
y AS (SELECT keyword, q.token, coalesce(f.idf, ln(1.0 + n) + 1) AS y FROM q LEFT JOIN f USING (token), n),
qn AS (SELECT keyword, sqrt(sum(y * y)) AS qn FROM y GROUP BY keyword),
hit AS (SELECT DISTINCT keyword, attr_id, value, on_label FROM e JOIN q USING (token) WHERE on_label
        UNION SELECT keyword, attr_id, value, on_label FROM e JOIN {_ASKED} ON token = lower(keyword) WHERE NOT on_label),
nv AS (SELECT attr_id, value, on_label, sqrt(sum(idf * idf)) AS norm FROM e JOIN f USING (token) GROUP BY ALL),
dot AS (SELECT keyword, attr_id, value, on_label, sum(idf * y) AS dot FROM e JOIN f USING (token) JOIN y USING (token) GROUP BY ALL),
s AS (SELECT keyword, attr_id, on_label, dot / (norm * qn) AS s FROM dot JOIN hit USING (keyword, attr_id, value, on_label) JOIN nv USING (attr_id, value, on_label) JOIN qn USING (keyword))
SELECT keyword, attr_id AS node_id, on_label, round(max(s), 6) AS similarity, count(*) AS n_values FROM s GROUP BY ALL HAVING max(s) >= 0.3"""
_WORDS = f"SELECT DISTINCT attr_id, unnest({_TOK}) AS token FROM (SELECT * FROM ({_SHORT}) UNION ALL SELECT * FROM ({_LAB}))"
_EDIT = "1.0 - levenshtein(lower(keyword), token) / greatest(length(keyword), length(token), 1)"
_G = "CASE WHEN length({0}) < 3 THEN [{0}] ELSE list_distinct([{0}[i:i+2] for i in range(1, length({0}) - 1)]) END"
_GK, _GT = _G.format("lower(keyword)"), _G.format("token")
_DICE = f"2.0 * len(list_intersect({_GK}, {_GT})) / (len({_GK}) + len({_GT}))"


def _by_tokens(score: str, least: float) -> str:
    near = f"abs(length(token) - length(keyword)) <= greatest(length(token), length(keyword)) * (1 - {least}) + 2"
    return f"SELECT keyword, attr_id AS node_id, round(max(s)::DOUBLE, 6) AS similarity, count(*) AS n_tokens FROM (SELECT keyword, attr_id, {score} AS s FROM ({_WORDS}), {_ASKED} WHERE {near}) WHERE s >= {least} GROUP BY ALL"


def _pairwise(meta: str) -> str:
    directed = f"SELECT * FROM ({meta}) UNION ALL SELECT old_attr, new_attr, matcher, confidence FROM ({meta})"
    return f"SELECT new_attr, old_attr, matcher, confidence FROM ({directed}) QUALIFY row_number() OVER (PARTITION BY new_attr, split_part(old_attr, '.', 1) ORDER BY confidence DESC, old_attr) = 1"


_META, _HELD = fixed.metadata_sql(), fixed.metadata_sql(held=True)
_PAIRWISE, _HELD_PAIRWISE = _pairwise(_META), _pairwise(_HELD)


def _top(source: str, y: int) -> str:
    return f"SELECT *, row_number() OVER (PARTITION BY matcher, new_attr ORDER BY confidence DESC, old_attr)::INT AS rank FROM ({source}) QUALIFY rank <= {y}"


_INDEX = fixed.index_sql()
_SETS = f"SELECT value_key, list_sort(list(attr_id)) AS attrs FROM ({_INDEX}) GROUP BY value_key HAVING count(*) >= 2"
_PAIRS = f"SELECT x.attr_id AS a, y.attr_id AS b, count(*) AS shared FROM ({_INDEX}) x JOIN ({_INDEX}) y ON x.value_key = y.value_key AND x.attr_id < y.attr_id GROUP BY ALL"
_EVIDENCE = f"""WITH n AS (SELECT attr_id, count(*) AS n FROM ({_INDEX}) GROUP BY 1)
SELECT a, b, shared, na.n AS n_a, nb.n AS n_b, shared / (na.n + nb.n - shared) AS jaccard, shared / least(na.n, nb.n) AS containment
FROM ({_PAIRS}) p JOIN n na ON na.attr_id = a JOIN n nb ON nb.attr_id = b"""
_CROSS = "split_part(a, '.', 1) <> split_part(b, '.', 1)"
_OVER = f"SELECT a AS new_attr, b AS old_attr, 'jaccard' AS matcher, jaccard AS confidence FROM ({_EVIDENCE}) WHERE {_CROSS} UNION ALL SELECT b, a, 'jaccard', jaccard FROM ({_EVIDENCE}) WHERE {_CROSS}"
_GOLD = "(VALUES " + ", ".join(f"('{min(p)}', '{max(p)}')" for p in catalog.KEYS) + ") AS g(a, b)"


def _undirected(source: str) -> str:
    return f"SELECT least(new_attr, old_attr) AS a, greatest(new_attr, old_attr) AS b, matcher, max(confidence) AS confidence FROM ({source}) GROUP BY ALL"


def _prf(edges: str) -> str:
    return f"""WITH e AS (SELECT DISTINCT a, b FROM ({edges})), c AS (SELECT count(*) AS n_edges, count(g.a) AS hits FROM e LEFT JOIN {_GOLD} USING (a, b)),
    p AS (SELECT n_edges, hits, CASE WHEN n_edges > 0 THEN 100.0 * hits / n_edges ELSE 0 END::DOUBLE AS p, (100.0 * hits / 8)::DOUBLE AS r FROM c)
    SELECT n_edges, hits, round(p, 6) AS precision, round(r, 6) AS recall, CASE WHEN p + r > 0 THEN round(2 * p * r / (p + r), 6) ELSE 0.0 END AS f FROM p"""


_CONFIDENT = f"SELECT * FROM ({_HELD_PAIRWISE}) WHERE confidence >= {workloads.CONFIDENT}"
_TWO = _undirected(f"SELECT new_attr, old_attr, matcher, confidence FROM ({_top(_PAIRWISE, 2)}) WHERE confidence >= {workloads.CONFIDENT} UNION ALL SELECT new_attr, old_attr, matcher, confidence FROM ({_top(_OVER, 2)})")
_MEAN = f"SELECT a, b, sum(confidence) / 2 AS confidence FROM ({_TWO}) GROUP BY ALL"
_PROP = fixed.propagation_sql()


def _aligned(y: int) -> str:
    ranked = f"SELECT *, row_number() OVER (PARTITION BY node_id ORDER BY round(score, 12) DESC, label) AS rank FROM ({_PROP}) WHERE node_id <> label AND (split_part(node_id, '.', 1) <> split_part(label, '.', 1) OR label = '(none)')"
    return f"SELECT node_id AS new_attr, label AS old_attr, 'prop' AS matcher, score AS confidence FROM ({ranked}) WHERE rank <= {y} AND label <> '(none)'"


_PAIR = _undirected(f"SELECT new_attr, old_attr, matcher, confidence FROM ({_top(_PAIRWISE, 2)}) WHERE confidence >= {workloads.CONFIDENT} UNION ALL SELECT * FROM ({_aligned(2)})")
_PAIR_MEAN = f"SELECT a, b, sum(confidence) / 2 AS confidence FROM ({_PAIR}) GROUP BY ALL"


def _prop(**how) -> str:
    return f"SELECT node_id, label, round(score, 9) AS score FROM ({fixed.propagation_sql(**how)}) WHERE round(score, 9) > 0"


_ATTRS = fixed.attribute_rows(catalog.TABLES)
_MEASURED = fixed.measured_rows(catalog.TABLES)
_NEAR = "SELECT relation AS a, attr_id AS b, 0.0::DOUBLE AS c FROM " + fixed.attribute_rows(GOLD9) + " UNION ALL SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', 1.0::DOUBLE)" for a, b in catalog.KEYS) + ") AS k(a, b, c)"
_WITHIN = f"""WITH RECURSIVE e AS (SELECT a, b, c FROM ({_NEAR}) UNION ALL SELECT b, a, c FROM ({_NEAR})),
w(node, cost, hops) AS (SELECT * FROM (VALUES ('region', 0.0::DOUBLE, 0), ('documents', 0.0::DOUBLE, 0)) AS s(node, cost, hops) UNION
  SELECT e.b, w.cost + e.c, w.hops + 1 FROM w JOIN e ON w.node = e.a WHERE w.hops < 8 AND w.cost + e.c <= 2.0)
SELECT node, min(cost) AS cost FROM w GROUP BY node"""
_TRIALS = "(VALUES " + ", ".join(f"({t + 1}, '{n}')" for t, (_, news) in enumerate(workloads.TRIALS) for n in news if n in catalog.TABLES) + ") AS t(trial, new_source)"

ORACLE = {
    "catalog_nodes": f"SELECT attr_id AS node_id, 'attribute' AS kind, relation, attribute, type_class, n_cells FROM {_MEASURED} UNION ALL {' UNION ALL '.join(f"SELECT '{r}', 'relation', '{r}', NULL, NULL, count(*) FROM {r}" for r in catalog.TABLES)}",
    "containment_edges": f"SELECT relation || '~' || attr_id AS edge_id, relation AS src, attr_id AS dst, n_cells FROM {_MEASURED}",
    "key_edges": f"WITH n AS MATERIALIZED (SELECT * FROM {_MEASURED}) SELECT a || '~' || b AS edge_id, a AS src, b AS dst, x.n_cells AS n_src, y.n_cells AS n_dst FROM {_GOLD} JOIN n x ON x.attr_id = a JOIN n y ON y.attr_id = b",
    "association_edges": f"SELECT DISTINCT a || '~' || b AS edge_id, a AS src, b AS dst FROM ({_undirected(f'SELECT * EXCLUDE rank FROM ({_top(_HELD_PAIRWISE, 2)}) WHERE confidence >= {workloads.CONFIDENT}')})",
    "keyword_postings": f"SELECT token, attr_id, count(*) AS n_values FROM (SELECT attr_id, unnest({_TOK}) AS token FROM ({_SHORT})) GROUP BY ALL",
    "keyword_match_tfidf": _TFIDF,
    "keyword_match_edit": _by_tokens(_EDIT, 0.75),
    "keyword_match_ngram": _by_tokens(_DICE, 0.5),
    **{f"keyword_view_{i + 1}": view.to_sql(answer_plan(i)) for i in range(10)},
    "metadata_scores": _META,
    "metadata_pairwise_top": _PAIRWISE,
    "metadata_top2": _top(_PAIRWISE, 2),
    "metadata_top3_unless_certain": f"SELECT new_attr, old_attr, matcher, confidence, rank FROM (SELECT *, max(confidence) OVER (PARTITION BY new_attr) AS top FROM ({_top(_PAIRWISE, 3)})) WHERE rank = 1 OR top < 0.95",
    "confidence_minmax": f"SELECT new_attr, old_attr, matcher, round((confidence - lo) / (hi - lo), 6) AS confidence FROM ({_HELD}), (SELECT min(confidence) AS lo, max(confidence) AS hi FROM ({_HELD}))",
    "confidence_rank": f"SELECT new_attr, old_attr, matcher, round(percent_rank() OVER (ORDER BY confidence), 6) AS confidence FROM ({_HELD})",
    "value_index": _INDEX,
    "value_index_all_types": f"SELECT attr_id, count(*) AS n_values, sum(freq)::BIGINT AS n_cells FROM ({fixed.index_sql(policy='all')}) GROUP BY 1",
    "incidence_pruned": f"SELECT attr_id, value_key, count(*) OVER (PARTITION BY value_key) AS degree FROM ({_INDEX}) QUALIFY degree >= 2",
    "signatures": f"SELECT array_to_string(attrs, ',') AS attrs, count(*) AS n_values FROM ({_SETS}) GROUP BY 1",
    "overlap_pairs": _PAIRS,
    "overlap_evidence": f"SELECT a, b, shared, n_a, n_b, round(jaccard, 9) AS jaccard, round(containment, 9) AS containment FROM ({_EVIDENCE})",
    "overlap_matcher_top2": f"SELECT new_attr, old_attr, matcher, round(confidence, 9) AS confidence, rank FROM ({_top(_OVER, 2)})",
    "incidence_size": f"SELECT count(DISTINCT attr_id) AS attributes, count(DISTINCT value_key) AS shared_values, count(*) AS edges FROM (SELECT attr_id, value_key FROM ({_INDEX}) QUALIFY count(*) OVER (PARTITION BY value_key) >= 2)",
    "hashed_signatures": f"SELECT array_to_string(attrs, ',') AS attrs, count(*) AS n_values FROM ({_SETS}) GROUP BY 1",
    "propagation_3_rounds": _prop(),
    "propagation_of_index": _prop(),
    "propagation_1_round": _prop(iterations=1),
    "propagation_numbers_dropped": _prop(policy="drop"),
    "propagation_all_numbers": _prop(policy="all"),
    "propagation_printed_normaliser": _prop(normalizer="printed"),
    "propagation_accession": _prop(policy="drop", accession=workloads.accession_domains()),
    "propagation_by_joins": _prop(),
    "propagation_alignments": f"""SELECT node_id AS new_attr, label AS old_attr, 'prop' AS matcher, round(score, 9) AS confidence, rank FROM (
      SELECT *, row_number() OVER (PARTITION BY node_id ORDER BY round(score, 12) DESC, label)::INT AS rank FROM ({_PROP}) WHERE node_id <> label AND (split_part(node_id, '.', 1) <> split_part(label, '.', 1) OR label = '(none)')) WHERE rank <= 2 AND label <> '(none)'""",
    "matchers_stacked": f"SELECT a, b, round(max(confidence) FILTER (WHERE matcher = 'meta'), 6) AS meta, round(max(confidence) FILTER (WHERE matcher = 'jaccard'), 6) AS jaccard FROM ({_TWO}) GROUP BY ALL",
    "matchers_averaged": f"SELECT a, b, round(confidence, 9) AS confidence FROM ({_MEAN})",
    "accuracy_averaged": _prf(_MEAN),
    "matchers_stacked_propagation": f"SELECT a, b, round(max(confidence) FILTER (WHERE matcher = 'meta'), 6) AS meta, round(max(confidence) FILTER (WHERE matcher = 'prop'), 9) AS prop FROM ({_PAIR}) GROUP BY ALL",
    "matchers_averaged_propagation": f"SELECT a, b, round(confidence, 9) AS confidence FROM ({_PAIR_MEAN})",
    "accuracy_averaged_propagation": _prf(_PAIR_MEAN),
    **{f"accuracy_propagation_y{y}": _prf(_undirected(_aligned(y))) for y in (1, 2, 5)},
    **{f"accuracy_metadata_y{y}": _prf(_undirected(f"SELECT * EXCLUDE rank FROM ({_top(_CONFIDENT, y)})")) for y in (1, 2, 5)},
    **{f"accuracy_overlap_y{y}": _prf(_undirected(f"SELECT * EXCLUDE rank FROM ({_top(_OVER, y)})")) for y in (1, 2, 5)},
    "curve_metadata": f"""WITH s AS (SELECT confidence, count(*) AS n, count(g.a) AS h FROM ({_undirected(f'SELECT * EXCLUDE rank FROM ({_top(_HELD_PAIRWISE, 2)})')}) e LEFT JOIN {_GOLD} USING (a, b) GROUP BY 1)
      SELECT confidence, n_edges::BIGINT AS n_edges, hits::BIGINT AS hits, round(100.0 * hits / n_edges, 6)::DOUBLE AS precision, round(100.0 * hits / 8, 6)::DOUBLE AS recall FROM (SELECT confidence, sum(n) OVER w AS n_edges, sum(h) OVER w AS hits FROM s WINDOW w AS (ORDER BY confidence DESC))""",
    "edge_costs": f"SELECT a || '~' || b AS edge_id, round(1.0 + 0.5 * (1 - jaccard) + CASE WHEN split_part(a, '.', 1) = 'lineitem' OR split_part(b, '.', 1) = 'lineitem' THEN 0.25 ELSE 0 END, 9) AS cost FROM ({_EVIDENCE}) WHERE {_CROSS}",
    "confidence_bins": f"WITH t AS (SELECT confidence FROM ({_top(_HELD_PAIRWISE, 2)})), q AS (SELECT quantile_cont(confidence, [0.2, 0.4, 0.6, 0.8]) AS q FROM t) SELECT len(list_filter(q, lambda x: confidence >= x))::INT AS bin, count(*) AS n FROM t, q GROUP BY 1",
    "neighbourhood_driver": _WITHIN,
    "neighbourhood_frames": _WITHIN,
    "neighbourhood_recursive": _WITHIN,
    "comparisons_exhaustive": f"""WITH n AS MATERIALIZED (SELECT relation, count(*) AS n FROM {_MEASURED} WHERE n_cells > 0 GROUP BY 1), x AS (SELECT * FROM (VALUES {', '.join(f"({t + 1}, '{r}')" for t, (_, news) in enumerate(workloads.TRIALS) for r in news)}) AS x(trial, relation))
      SELECT trial, new_source, sum(m.n * o.n)::BIGINT AS n_comparisons FROM {_TRIALS} JOIN n m ON m.relation = new_source JOIN n o ON o.relation <> new_source AND NOT EXISTS (SELECT 1 FROM x WHERE x.trial = t.trial AND x.relation = o.relation) GROUP BY ALL""",
    "comparisons_filtered": f"SELECT new_source, count(*) AS n_comparisons FROM (SELECT split_part(a, '.', 1) AS new_source FROM ({_PAIRS}) WHERE {_CROSS} UNION ALL SELECT split_part(b, '.', 1) FROM ({_PAIRS}) WHERE {_CROSS}) GROUP BY 1",
} | relational.ORACLE | streams.ORACLE
