"""Attribute matchers: metadata, plain overlap, label propagation; how their candidates are cut and combined.

A matcher gives ``(new_attr, old_attr, matcher, confidence)``; everything behind it works on these columns. Attribute
tables are metadata-sized, so pairs of attributes are a broadcast join; value-sized work is in ``values``.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from attrloom.functions.text import dice, edit_similarity, longest_common, trigrams
from attrloom.operators.values import incidence, overlaps, signatures
from attrloom.shared import saved

CONTRACT = ["new_attr", "old_attr", "matcher", "confidence"]
#: Fixed defaults of the metadata score: the parts of names, common substrings, structure and types.
W_NAME, W_SUB, W_STRUCT, W_TYPE = 0.45, 0.2, 0.15, 0.2
MOST_ATTRIBUTES = 5_000


def attribute_table(nodes: DataFrame) -> DataFrame:
    """``(attr_id, relation, name, type_class)``; names lose a one- or two-letter relation prefix."""
    name = F.regexp_replace(F.lower("attribute"), r"^[a-z]{1,2}_", "")
    return nodes.where("kind = 'attribute'").select(F.col("node_id").alias("attr_id"), "relation", name.alias("name"), "type_class")


def metadata_scores(attrs: DataFrame, new: str | None = None) -> DataFrame:
    """All pairs of attributes of different relations, ``new_attr < old_attr``, with the metadata confidence; with ``new``
    only those with an attribute of this relation."""
    a = attrs.select(*[F.col(c).alias(f"{c}_a") for c in attrs.columns])
    b = attrs.select(*[F.col(c).alias(f"{c}_b") for c in attrs.columns])
    df = a.join(F.broadcast(b), (F.col("attr_id_a") < F.col("attr_id_b")) & (F.col("relation_a") != F.col("relation_b")))  # metadata-sized
    if new is not None:
        df = df.where((F.col("relation_a") == new) | (F.col("relation_b") == new))
    na, nb = F.col("name_a"), F.col("name_b")
    name = (dice(trigrams(na), trigrams(nb)) + edit_similarity(na, nb)) / 2
    sub = longest_common(na, nb) / F.greatest(F.length(na), F.length(nb), F.lit(1))
    df = df.withColumn("name_sim", F.round(name, 9)).withColumn("sub_sim", F.round(sub, 9))
    parent = dice(trigrams(F.col("relation_a")), trigrams(F.col("relation_b")))
    best = df.groupBy("relation_a", "relation_b", "attr_id_a").agg(F.max("name_sim").alias("m")).groupBy("relation_a", "relation_b").agg(F.avg("m").alias("siblings"))
    df = df.join(F.broadcast(best), ["relation_a", "relation_b"])
    ta, tb = F.col("type_class_a"), F.col("type_class_b")
    kind = F.when(ta == tb, 1.0).when(ta.isin("int", "real") & tb.isin("int", "real"), 0.5).otherwise(0.0)
    score = W_NAME * F.col("name_sim") + W_SUB * F.col("sub_sim") + W_STRUCT * (parent + F.col("siblings")) / 2 + W_TYPE * kind
    return df.select(F.col("attr_id_a").alias("new_attr"), F.col("attr_id_b").alias("old_attr"), F.lit("meta").alias("matcher"), F.round(F.greatest(F.lit(0.0), F.least(F.lit(1.0), score)), 6).alias("confidence"))


def directed(scores: DataFrame) -> DataFrame:
    """Each pair from both of its ends."""
    return scores.unionByName(scores.select(F.col("old_attr").alias("new_attr"), F.col("new_attr").alias("old_attr"), "matcher", "confidence"))


def relation_of(attr: str) -> Column:
    return F.substring_index(attr, ".", 1)


def pairwise_top(scores: DataFrame) -> DataFrame:
    """The best candidate of each attribute in each other relation, as a matcher run on one relation pair reports it."""
    w = Window.partitionBy("new_attr", relation_of("old_attr")).orderBy(F.desc("confidence"), "old_attr")
    return scores.withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def top_y(alignments: DataFrame, y: int, stop_confidence: float | None = None) -> DataFrame:
    """The ``y`` best candidates of each attribute, with their ``rank``; only the first where it is certain enough."""
    w = Window.partitionBy("matcher", "new_attr").orderBy(F.desc("confidence"), "old_attr")
    df = alignments.withColumn("rank", F.row_number().over(w))
    if stop_confidence is not None:
        df = df.withColumn("top", F.first("confidence").over(w)).where((F.col("rank") == 1) | (F.col("top") < stop_confidence)).drop("top")
    return df.where(F.col("rank") <= y)


def normalized(alignments: DataFrame, method: str = "identity") -> DataFrame:
    """Confidences brought to [0, 1] for each matcher: as they are, by range, or by rank."""
    w = Window.partitionBy("matcher")
    if method == "minmax":
        low, high = F.min("confidence").over(w), F.max("confidence").over(w)
        return alignments.withColumn("confidence", F.when(high > low, (F.col("confidence") - low) / (high - low)).otherwise(1.0))
    if method == "rank":
        return alignments.withColumn("confidence", F.percent_rank().over(w.orderBy("confidence")))
    return alignments


def one_to_one(scores: DataFrame, rounds: int = 1000) -> DataFrame:
    """Greedy stable one-to-one alignment: pairs that are the best of both their ends are kept, then their ends leave."""
    left, kept = saved(scores), None
    order = (F.desc("confidence"), "new_attr", "old_attr")
    for _ in range(rounds):
        a, b = Window.partitionBy("new_attr").orderBy(*order), Window.partitionBy("old_attr").orderBy(*order)
        best = saved(left.withColumn("ra", F.row_number().over(a)).withColumn("rb", F.row_number().over(b)).where("ra = 1 and rb = 1").drop("ra", "rb"))
        if not best.limit(1).count():
            break
        kept = best if kept is None else kept.unionByName(best)
        left = saved(left.join(best.select("new_attr"), "new_attr", "left_anti").join(best.select("old_attr"), "old_attr", "left_anti"))
    return scores.limit(0) if kept is None else kept


def reveal_by_removal(top_one, attrs: list[str], y: int, certain: float = 0.95) -> list[tuple[str, str, float, int]]:
    """More candidates of a matcher that reports only its best: take the best partner away and ask again, ``y`` times,
    unless the first answer is certain. ``top_one(attr, without)`` is the matcher."""
    out = []
    for a in attrs:
        gone: set[str] = set()
        for rank in range(1, y + 1):
            found = top_one(a, gone)
            if found is None or (rank > 1 and out[-1][0] == a and rank == 2 and out[-1][2] >= certain):
                break
            out.append((a, found[0], found[1], rank))
            gone.add(found[0])
    return out


def reveal_type_scoped(one_to_one_top, attrs: list[str], kinds: dict[str, str], y: int) -> list[tuple[str, str, float, int]]:
    """The same for a matcher with a one-to-one constraint: all attributes of the kind of ``a`` but ``a`` itself are left
    out, so that none of them holds the partner; then partners are taken away one by one."""
    out = []
    for a in attrs:
        rivals = {b for b in attrs if b != a and kinds[b] == kinds[a]}
        gone: set[str] = set()
        for rank in range(1, y + 1):
            found = one_to_one_top(a, rivals, gone)
            if found is None:
                break
            out.append((a, found[0], found[1], rank))
            gone.add(found[0])
    return out


def overlap_matcher(evidence: DataFrame, measure: str = "jaccard") -> DataFrame:
    """Plain overlap of distinct values, between relations."""
    return evidence.where(relation_of("a") != relation_of("b")).select(F.col("a").alias("new_attr"), F.col("b").alias("old_attr"), F.lit(measure).alias("matcher"), F.col(measure).alias("confidence"))


# ---- label propagation -------------------------------------------------------------------------------------------

NONE = "(none)"


def _shares(degree: np.ndarray, seeded: bool, entropy: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Continue, inject and abandon shares of nodes from the entropy of their walks; equal edges have ln(degree)."""
    h = np.log(np.maximum(degree, 1.0)) if entropy is None else entropy
    c = math.log(2.0) / np.log(2.0 + np.exp(h))
    d = (1.0 - c) * np.sqrt(h) if seeded else np.zeros_like(c)
    z = np.maximum(c + d, 1.0)
    return c / z, d / z, 1.0 - c / z - d / z


def propagate_signatures(rows: list[tuple[list[str], int]], mu=(1.0, 1.0, 0.01), max_iter: int = 3, tol: float | None = None, normalizer: str = "symmetric", dummy: bool = True) -> list[tuple[str, str, float]]:
    """Labels of attribute nodes after synchronous rounds, from ``(attributes, how many values)`` signatures.

    A value node's state depends on its set of attributes alone, so each signature is one node with a multiplicity and
    the result is that of the full graph. The table of signatures is metadata-sized (guarded by the caller)."""
    if normalizer == "printed" and max_iter > 3:
        raise ValueError("the printed normaliser diverges: three rounds at most")
    names = sorted({a for s, _ in rows for a in s})
    at = {a: i for i, a in enumerate(names)}
    n, m = len(names), len(rows)
    member = np.zeros((n, m))
    for j, (s, _) in enumerate(rows):
        member[[at[a] for a in s], j] = 1.0
    times = np.array([c for _, c in rows], float)
    degree_a, degree_v = member @ times, member.sum(0)
    cont_a, inj_a, abandon_a = _shares(degree_a, True)
    cont_v, _, abandon_v = _shares(degree_v, False)
    seeds = np.zeros((n, n + 1))
    seeds[np.arange(n), np.arange(n)] = 1.0
    none = np.zeros(n + 1)
    none[n] = 1.0 if dummy else 0.0
    ya, yv = seeds.copy(), np.zeros((m, n + 1))
    both = (cont_a[:, None] + cont_v[None, :]) * member
    if normalizer == "symmetric":
        norm_a = mu[0] * inj_a + mu[1] * (both @ times) + mu[2]
        norm_v = mu[1] * both.sum(0) + mu[2]
    else:
        norm_a = mu[0] * inj_a + mu[1] * cont_a * degree_a + mu[2]
        norm_v = mu[1] * cont_v * degree_v + mu[2]
    for _ in range(max_iter):
        pull_a, pull_v = (both * times) @ yv, both.T @ ya
        new_a = (mu[0] * inj_a[:, None] * seeds + mu[1] * pull_a + mu[2] * abandon_a[:, None] * none) / norm_a[:, None]
        new_v = (mu[1] * pull_v + mu[2] * abandon_v[:, None] * none) / norm_v[:, None]
        moved = max(np.abs(new_a - ya).max(initial=0.0), np.abs(new_v - yv).max(initial=0.0))
        ya, yv = new_a, new_v
        if tol is not None and moved < tol:
            break
    labels = [*names, NONE]
    return [(names[i], labels[j], float(ya[i, j])) for i in range(n) for j in range(n + 1) if ya[i, j] > 0]


def propagate(spark: SparkSession, index: DataFrame, **how) -> DataFrame:
    """``(node_id, label, score)`` of all attributes: two shuffles of distinct values, then rounds on signatures."""
    return propagate_from(spark, signatures(index), **how)


def propagate_from(spark: SparkSession, sigs: DataFrame, **how) -> DataFrame:
    """The same from a table of signatures."""
    sigs = saved(sigs)
    size = sigs.select(F.explode("attrs").alias("a")).agg(F.countDistinct("a").alias("attrs"), F.count("*").alias("cells")).first()
    if size["attrs"] > MOST_ATTRIBUTES or size["cells"] > 500 * MOST_ATTRIBUTES:
        raise ValueError(f"{size['attrs']} attributes and their signatures are too many for the driver; use propagate_frames")
    rows = [(r["attrs"], r["n_values"]) for r in sigs.orderBy("attrs").collect()]
    return spark.createDataFrame(propagate_signatures(rows, **how), "node_id string, label string, score double")


def propagate_frames(index: DataFrame, mu=(1.0, 1.0, 0.01), max_iter: int = 3, weight: str = "unit", keep: int | None = None) -> DataFrame:
    """The same by joins, for weighted edges or more attributes than the driver holds. ``weight``: ``unit``, ``freq`` (how
    often the attribute has the value) or ``idf`` (by the value's degree). A round is a join and a sum by node and label;
    each is written out, so that lineage stays short and lost executors cost one round. ``keep`` bounds labels per node."""
    n_attrs = index.select("attr_id").distinct().count()
    kept = incidence(index).join(index, ["attr_id", "value_key"])
    w = {"unit": F.lit(1.0), "freq": F.col("freq").cast("double"), "idf": F.log(1.0 + F.lit(float(n_attrs)) / F.col("degree"))}[weight]
    edges = kept.select("attr_id", "value_key", w.alias("w"))

    def shares(node: str, seeded: bool) -> DataFrame:
        total = edges.groupBy(node).agg(F.sum("w").alias("t"), F.sum(F.col("w") * F.log("w")).alias("wl"))
        c = F.log(F.lit(2.0)) / F.log(2.0 + F.exp(F.col("h")))
        df = total.withColumn("h", F.greatest(F.lit(0.0), F.log("t") - F.col("wl") / F.col("t"))).withColumn("c", c)
        df = df.withColumn("d", (1 - F.col("c")) * F.sqrt("h") if seeded else F.lit(0.0)).withColumn("z", F.greatest(F.col("c") + F.col("d"), F.lit(1.0)))
        return df.select(node, (F.col("c") / F.col("z")).alias("cont"), (F.col("d") / F.col("z")).alias("inj"))

    a, v = shares("attr_id", True), shares("value_key", False)
    edges = edges.join(F.broadcast(a.select("attr_id", F.col("cont").alias("ca"))), "attr_id").join(v.select("value_key", F.col("cont").alias("cv")), "value_key")
    edges = saved(edges.select("attr_id", "value_key", (F.col("w") * (F.col("ca") + F.col("cv"))).alias("x")))
    norm_a = saved(a.join(edges.groupBy("attr_id").agg(F.sum("x").alias("s")), "attr_id").withColumn("norm", mu[0] * F.col("inj") + mu[1] * F.col("s") + mu[2]))
    norm_v = saved(v.join(edges.groupBy("value_key").agg(F.sum("x").alias("s")), "value_key").withColumn("norm", mu[1] * F.col("s") + mu[2]))
    ya = norm_a.select("attr_id", F.col("attr_id").alias("label"), F.lit(1.0).alias("score"))
    yv = None

    def step(state: DataFrame | None, to: str, source: str, norm: DataFrame, seeded: bool) -> DataFrame:
        # joins on the attribute side send metadata-sized state; the sum combines before the shuffle
        parts = []
        if state is not None:
            pulled = edges.join(state, source).groupBy(to, "label").agg(F.sum(F.col("x") * F.col("score")).alias("s"))
            parts.append(pulled.select(to, "label", (mu[1] * F.col("s")).alias("s")))
        if seeded:
            parts.append(norm.select(to, F.col(to).alias("label"), (mu[0] * F.col("inj")).alias("s")))
        parts.append(norm.select(to, F.lit(NONE).alias("label"), (mu[2] * (1 - F.col("cont") - F.col("inj"))).alias("s")))
        df = parts[0]
        for p in parts[1:]:
            df = df.unionByName(p)
        df = df.groupBy(to, "label").agg(F.sum("s").alias("s")).join(norm.select(to, "norm"), to).select(to, "label", (F.col("s") / F.col("norm")).alias("score"))
        if keep:
            df = df.withColumn("r", F.row_number().over(Window.partitionBy(to).orderBy(F.desc("score"), "label"))).where(F.col("r") <= keep).drop("r")
        return saved(df)

    for _ in range(max_iter):
        ya, yv = step(yv, "attr_id", "value_key", norm_a, True), step(ya, "value_key", "attr_id", norm_v, False)
    return ya.select(F.col("attr_id").alias("node_id"), "label", "score").where("score > 0")


def sample_walks(rows: list[tuple[list[str], int]], start: str, n_walks: int, seed: int = 0, longest: int = 50) -> dict[str, float]:
    """The sampling view of propagation: walks from ``start`` inject the label of an attribute they stop at, or none.
    Walks continue, stop or give up by the shares of each node; a diagnostic on the signature graph."""
    names = sorted({a for s, _ in rows for a in s})
    of = {a: [j for j, (s, _) in enumerate(rows) if a in s] for a in names}
    degree = {a: sum(rows[j][1] for j in of[a]) for a in names}
    rng = np.random.default_rng(seed)
    counts: dict[str, int] = {}
    for _ in range(n_walks):
        here, label = start, NONE
        for _ in range(longest):
            cont, inj, _ = (float(x[0]) for x in _shares(np.array([degree[here]], float), True))
            u = rng.random()
            if u < inj:
                label = here
                break
            if u >= inj + cont:
                break
            times = np.array([rows[j][1] for j in of[here]], float)
            s = rows[of[here][int(rng.choice(len(times), p=times / times.sum()))]][0]
            if rng.random() >= float(_shares(np.array([len(s)], float), False)[0][0]):
                break
            here = s[int(rng.integers(len(s)))]
        counts[label] = counts.get(label, 0) + 1
    return {k: c / n_walks for k, c in counts.items()}


def to_alignments(labels: DataFrame, y: int, same_relation: bool = False) -> DataFrame:
    """The ``y`` best labels of each attribute as alignments; scores that agree to twelve digits tie. "None" competes for a place but makes no alignment."""
    df = labels.where("node_id != label")
    if not same_relation:
        df = df.where((relation_of("node_id") != relation_of("label")) | (F.col("label") == NONE))
    df = df.withColumn("rank", F.row_number().over(Window.partitionBy("node_id").orderBy(F.round("score", 12).desc(), "label"))).where(F.col("rank") <= y)
    return df.where(F.col("label") != NONE).select(F.col("node_id").alias("new_attr"), F.col("label").alias("old_attr"), F.lit("prop").alias("matcher"), F.col("score").alias("confidence"), "rank")


def undirected(alignments: DataFrame) -> DataFrame:
    """Edges ``(a, b, matcher, confidence)``, ``a < b``, with the best confidence of either direction."""
    return alignments.select(F.least("new_attr", "old_attr").alias("a"), F.greatest("new_attr", "old_attr").alias("b"), "matcher", "confidence").groupBy("a", "b", "matcher").agg(F.max("confidence").alias("confidence"))


def stacked(edges: DataFrame, matchers: list[str]) -> DataFrame:
    """A column of confidences for each matcher; null where a matcher did not propose the pair."""
    return edges.groupBy("a", "b").pivot("matcher", matchers).agg(F.max("confidence"))


def averaged(edges: DataFrame, matchers: list[str]) -> DataFrame:
    """The plain mean over all matchers, absent proposals as 0."""
    return edges.groupBy("a", "b").agg((F.sum("confidence") / len(matchers)).alias("confidence"))


def overlap_pairs(index: DataFrame, min_shared: int = 1) -> DataFrame:
    """Attribute pairs of different relations that share values: the filter before any matcher runs."""
    return overlaps(signatures(index), min_shared).where(relation_of("a") != relation_of("b"))
