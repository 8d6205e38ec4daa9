"""Accuracy and cost measures over alignment edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from attrloom.sources.catalog import KEYS


def gold(spark: SparkSession, keys: list[tuple[str, str]] = KEYS) -> DataFrame:
    return spark.createDataFrame([(min(p), max(p)) for p in keys], "a string, b string")


def prf(edges: DataFrame, gold_edges: DataFrame) -> DataFrame:
    """``(n_edges, hits, precision, recall, f)`` in percent, over undirected edges ``(a, b)``."""
    e = edges.select("a", "b").distinct()
    hits = e.join(F.broadcast(gold_edges), ["a", "b"], "left_semi").agg(F.count("*").alias("hits"))
    df = e.agg(F.count("*").alias("n_edges")).crossJoin(hits).crossJoin(gold_edges.agg(F.count("*").alias("n_gold")))
    p = F.when(F.col("n_edges") > 0, 100.0 * F.col("hits") / F.col("n_edges")).otherwise(0.0)
    r = 100.0 * F.col("hits") / F.col("n_gold")
    df = df.withColumn("precision", p).withColumn("recall", r)
    f = F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)
    return df.select("n_edges", "hits", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"), F.round(f, 6).alias("f"))


def pr_curve(edges: DataFrame, gold_edges: DataFrame, by: str = "cost", ascending: bool = True) -> DataFrame:
    """Precision and recall of all edges up to each threshold of ``by``: running sums over its distinct values, of which
    there are no more than alignment edges."""
    n_gold = gold_edges.count()
    marked = edges.join(F.broadcast(gold_edges.withColumn("hit", F.lit(1))), ["a", "b"], "left")
    steps = marked.groupBy(by).agg(F.count("*").alias("n"), F.sum(F.coalesce("hit", F.lit(0))).alias("h"))
    w = Window.partitionBy(F.lit(0)).orderBy(F.col(by) if ascending else F.col(by).desc()).rowsBetween(Window.unboundedPreceding, 0)
    df = steps.withColumn("n_edges", F.sum("n").over(w)).withColumn("hits", F.sum("h").over(w))
    return df.select(by, "n_edges", "hits", F.round(100.0 * F.col("hits") / F.col("n_edges"), 6).alias("precision"), F.round(100.0 * F.col("hits") / n_gold, 6).alias("recall"))


def pruned(edges: DataFrame, threshold: float) -> DataFrame:
    """Edges dearer than the threshold are left out."""
    return edges.where(F.col("cost") <= threshold)


def gold_gap(history: DataFrame, gold_edges: DataFrame) -> DataFrame:
    """Mean cost of gold and other edges at each step, from ``(step, a, b, cost)``."""
    marked = history.join(F.broadcast(gold_edges.withColumn("hit", F.lit(True))), ["a", "b"], "left").withColumn("is_gold", F.coalesce("hit", F.lit(False)))
    return marked.groupBy("step", "is_gold").agg(F.avg("cost").alias("mean_cost"), F.count("*").alias("n_edges"))


def steps_to_precision(curves: DataFrame, levels: list[float], precision: float = 100.0) -> DataFrame:
    """For each recall level the first step at which some threshold has full precision at that recall or more, from
    ``(step, precision, recall)``; null if none has."""
    at = curves.sparkSession.createDataFrame([(x,) for x in levels], "level double")
    met = at.join(curves.where(F.col("precision") >= precision), F.col("recall") >= F.col("level") - 1e-9, "left")
    return met.groupBy("level").agg(F.min("step").alias("first_step"))


def same_topk(a: list, b: list) -> bool:
    """Whether two lists of trees are the same trees at the same costs."""
    return [(t.id, round(t.cost, 9)) for t in a] == [(t.id, round(t.cost, 9)) for t in b]
