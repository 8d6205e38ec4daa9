"""Keyword index over values of any length and schema labels, and three ways to match keywords."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.functions.text import LONG, dice, edit_similarity, tokens, trigrams
from attrloom.shared import saved
from attrloom.sources.catalog import attributes, load


def keyword_values(spark: SparkSession, sf_dir: str, relations: list[str]) -> DataFrame:
    """Distinct ``(attr_id, value, tokens)`` of text attributes. Values of any length have the tokens of their whole text;
    those over ``LONG`` characters are known by their digest, so that no text is shuffled for its identity."""
    frames = []
    for r in relations:
        cols = [(a, n) for a, _, n, c in attributes(spark, sf_dir, [r]) if c == "text"]
        if cols:
            cells = F.array(*[F.struct(F.lit(a).alias("attr_id"), F.col(n).alias("value")) for a, n in cols])
            frames.append(load(spark, sf_dir, r).select(F.explode(cells).alias("c")).select("c.*"))
    df = reduce(DataFrame.unionByName, frames).where(F.trim("value") != "")
    short = df.where(F.length("value") <= LONG).distinct().withColumn("tokens", tokens(F.col("value")))
    long = df.where(F.length("value") > LONG).select("attr_id", F.md5("value").alias("value"), tokens(F.col("value")).alias("tokens"))
    return short.unionByName(long.dropDuplicates(["attr_id", "value"]))


def labels(nodes: DataFrame) -> DataFrame:
    """Schema labels as values of their own node."""
    df = nodes.select(F.col("node_id").alias("attr_id"), F.coalesce("attribute", "relation").alias("value"))
    return df.withColumn("tokens", tokens(F.col("value")))


def postings(values: DataFrame) -> DataFrame:
    """``(token, attr_id, n_values)``: in how many distinct values of an attribute a token stands."""
    return values.select("attr_id", F.explode("tokens").alias("token")).groupBy("token", "attr_id").agg(F.count("*").alias("n_values"))


def match_tfidf(spark: SparkSession, keywords: list[str], values: DataFrame, schema_labels: DataFrame, min_similarity: float = 0.3) -> DataFrame:
    """``(keyword, node_id, on_label, similarity, n_values)``: the best cosine of a keyword's tokens with a value of an
    attribute, or with a label. Only values that share a token with a keyword get vectors."""
    asked = spark.createDataFrame([(k,) for k in keywords], "keyword string").withColumn("token", F.explode(tokens(F.col("keyword"))))
    all_values = saved(values.withColumn("on_label", F.lit(False)).unionByName(schema_labels.withColumn("on_label", F.lit(True))))
    entries = all_values.select("attr_id", "value", "on_label", F.explode("tokens").alias("token"))
    n = all_values.count()
    df = entries.groupBy("token").agg(F.count("*").alias("df"))
    idf = F.log(F.lit(1.0 + n) / (1 + F.col("df"))) + 1
    key = ["attr_id", "value", "on_label"]
    # a value is hit by a whole keyword, as its selection will ask for; a label by any part of one
    whole = asked.groupBy("keyword").agg(F.lower(F.first("keyword")).alias("token"))
    named = entries.where("on_label").join(F.broadcast(asked.select("keyword", "token")), "token").select("keyword", *key)
    hit = named.union(entries.where("not on_label").join(F.broadcast(whole), "token").select("keyword", *key)).distinct()
    weights = entries.join(hit.select(*key).distinct(), key, "left_semi").join(df, "token").withColumn("x", idf)
    norms = weights.groupBy(*key).agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    q = asked.join(df, "token", "left").withColumn("y", F.log(F.lit(1.0 + n) / (1 + F.coalesce("df", F.lit(0)))) + 1)
    q_norm = q.groupBy("keyword").agg(F.sqrt(F.sum(F.col("y") * F.col("y"))).alias("q_norm"))
    dot = weights.join(F.broadcast(q.select("keyword", "token", "y")), "token").groupBy("keyword", *key).agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    scored = dot.join(hit, ["keyword", *key], "left_semi").join(norms, key).join(F.broadcast(q_norm), "keyword").withColumn("s", F.col("dot") / (F.col("norm") * F.col("q_norm")))
    best = scored.groupBy("keyword", F.col("attr_id").alias("node_id"), "on_label").agg(F.max("s").alias("similarity"), F.count("*").alias("n_values"))
    return best.where(F.col("similarity") >= min_similarity)


def by_whole_names(hits: list[tuple[str, str, bool, float]], names: dict[str, str]) -> list[tuple[str, str, bool, float]]:
    """A keyword that is the whole name of a relation or attribute asks for what bears this name: its hits on labels that
    share only a part of it go. ``hits`` are ``(keyword, node, on_label, similarity)``, ``names`` the label of each node."""
    known = {x.lower() for x in names.values()}
    return [h for h in hits if not h[2] or h[0].lower() not in known or names[h[1]].lower() == h[0].lower()]


def _against_tokens(spark: SparkSession, keywords: list[str], values: DataFrame, schema_labels: DataFrame, score, min_similarity: float) -> DataFrame:
    asked = spark.createDataFrame([(k, k.lower()) for k in keywords], "keyword string, low string")
    both = values.unionByName(schema_labels)
    words = both.select("attr_id", F.explode("tokens").alias("token")).distinct()
    pairs = words.join(F.broadcast(asked), F.abs(F.length("token") - F.length("low")) <= F.greatest(F.length("token"), F.length("low")) * (1 - min_similarity) + 2)
    df = pairs.withColumn("s", score(F.col("low"), F.col("token"))).where(F.col("s") >= min_similarity)
    return df.groupBy("keyword", F.col("attr_id").alias("node_id")).agg(F.max("s").alias("similarity"), F.count("*").alias("n_tokens"))


def match_edit(spark, keywords, values, schema_labels, min_similarity: float = 0.75) -> DataFrame:
    """Best edit similarity of a keyword with a token of an attribute's values or label."""
    return _against_tokens(spark, keywords, values, schema_labels, edit_similarity, min_similarity)


def match_ngram(spark, keywords, values, schema_labels, min_similarity: float = 0.5) -> DataFrame:
    """Best Dice coefficient of trigrams."""
    return _against_tokens(spark, keywords, values, schema_labels, lambda a, b: dice(trigrams(a), trigrams(b)), min_similarity)
