"""The value index, attribute-set signatures, and what follows from them.

The index is the only object of the size of the data. It is read once per source, with one distinct per value and
attribute before any join, so no value has more rows than there are attributes. Values are then grouped by the set of
attributes they occur in: the signature table is metadata-sized, and overlaps, candidate pairs and label propagation
need nothing else.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.functions.text import canonical
from attrloom.sources.catalog import attributes, load

#: Which type classes take part under a numeric policy.
POLICIES = {"drop": ("text", "time"), "integral": ("text", "time", "int"), "all": ("text", "time", "int", "real")}


def value_index(spark: SparkSession, sf_dir: str, relations: list[str], policy: str = "integral", accession: dict[str, str] | None = None) -> DataFrame:
    """``(attr_id, value_key, freq)``, a row for each attribute and distinct non-null value. Each source is scanned once,
    with the columns its policy asks for. ``accession`` names a domain for attributes whose values are to be read as
    identifiers with that prefix."""
    accession = accession or {}
    frames = []
    for r in relations:
        cols = [(a, n, c) for a, _, n, c in attributes(spark, sf_dir, [r]) if c in POLICIES[policy] or a in accession]
        if not cols:
            continue
        cell = lambda a, n, c: F.concat(F.lit(accession[a] + ":"), F.col(n).cast("string")) if a in accession else F.concat(F.lit(c + ":"), canonical(F.col(n), c))
        cells = F.array(*[F.struct(F.lit(a).alias("attr_id"), cell(a, n, c).alias("value_key")) for a, n, c in cols])
        frames.append(load(spark, sf_dir, r).select(F.explode(cells).alias("c")).select("c.attr_id", "c.value_key"))
    df = reduce(DataFrame.unionByName, frames)
    return df.where("value_key is not null").groupBy("attr_id", "value_key").agg(F.count("*").alias("freq"))


def signatures(index: DataFrame, min_degree: int = 2) -> DataFrame:
    """``(attrs, n_values)``: how many values occur in exactly these attributes. Values of fewer than ``min_degree``
    attributes end before the second shuffle."""
    sets = index.groupBy("value_key").agg(F.sort_array(F.collect_set("attr_id")).alias("attrs")).where(F.size("attrs") >= min_degree)
    return sets.groupBy("attrs").agg(F.count("*").alias("n_values"))


def hashed_signatures(spark: SparkSession, sf_dir: str, relations: list[str], policy: str = "integral", accession: dict[str, str] | None = None, min_degree: int = 2) -> DataFrame:
    """The same table as ``signatures(value_index(...))`` without building texts: values are 64-bit hashes of their typed
    form, attributes are numbers in the order of their names, so the two shuffles carry twelve bytes a row."""
    accession = accession or {}
    listed = [(a, r, n, c) for a, r, n, c in attributes(spark, sf_dir, relations) if c in POLICIES[policy] or a in accession]
    names = sorted(a for a, _, _, _ in listed)
    typed = {"int": lambda x: x.cast("long"), "real": lambda x: x.cast("decimal(28,6)"), "time": lambda x: F.date_trunc("second", x.cast("timestamp")), "text": F.trim}

    def cell(a: str, n: str, c: str):
        value = F.xxhash64(F.lit(accession[a]), F.col(n).cast("string")) if a in accession else F.xxhash64(F.lit(c), typed[c](F.col(n)))
        return F.struct(F.lit(names.index(a)).alias("a"), F.when(F.col(n).isNotNull(), value).alias("v"))

    frames = []
    for r in relations:
        cells = [cell(a, n, c) for a, rel, n, c in listed if rel == r]
        if cells:
            frames.append(load(spark, sf_dir, r).select(F.explode(F.array(*cells)).alias("c")).select("c.a", "c.v"))
    df = reduce(DataFrame.unionByName, frames).where("v is not null").distinct()
    sets = df.groupBy("v").agg(F.sort_array(F.collect_list("a")).alias("s")).where(F.size("s") >= min_degree)
    name = F.array(*map(F.lit, names))
    return sets.groupBy("s").agg(F.count("*").alias("n_values")).select(F.transform("s", lambda i: F.get(name, i)).alias("attrs"), "n_values")


def incidence(index: DataFrame, min_degree: int = 2) -> DataFrame:
    """Edges of the attribute-value graph after pruning values of low degree."""
    many = index.groupBy("value_key").agg(F.count("*").alias("degree")).where(F.col("degree") >= min_degree)
    return index.join(many, "value_key").select("attr_id", "value_key", "degree")


def overlaps(sigs: DataFrame, min_shared: int = 1) -> DataFrame:
    """``(a, b, shared)`` with ``a < b``: attribute pairs by shared distinct values, from signatures alone."""
    pairs = F.flatten(F.transform("attrs", lambda a, i: F.transform(F.slice("attrs", i + 2, F.size("attrs")), lambda b: F.struct(a.alias("a"), b.alias("b")))))
    df = sigs.select("n_values", F.explode(pairs).alias("p")).groupBy("p.a", "p.b").agg(F.sum("n_values").alias("shared"))
    return df.where(F.col("shared") >= min_shared)


def evidence(index: DataFrame) -> DataFrame:
    """Shared distinct values of attribute pairs beside each one's distinct values, with Jaccard and containment."""
    counts = index.groupBy("attr_id").agg(F.count("*").alias("n"))
    df = overlaps(signatures(index))
    df = df.join(F.broadcast(counts.toDF("a", "n_a")), "a").join(F.broadcast(counts.toDF("b", "n_b")), "b")  # a row an attribute
    shared = F.col("shared")
    return df.withColumn("jaccard", shared / (F.col("n_a") + F.col("n_b") - shared)).withColumn("containment", shared / F.least("n_a", "n_b"))


def minhash_sketches(index: DataFrame, parts: int = 256) -> DataFrame:
    """``(attr_id, part, low)``: the smallest hash of each of ``parts`` hash classes of an attribute's values. Minima
    combine before the shuffle, can be kept per source, and merge."""
    return index.select("attr_id", F.expr(f"pmod(xxhash64(value_key), {parts})").alias("part"), F.expr("xxhash64(value_key, 1)").alias("h")).groupBy("attr_id", "part").agg(F.min("h").alias("low"))


def sketch_jaccard(sketches: DataFrame) -> DataFrame:
    """Estimated Jaccard of attribute pairs that share a minimum: equal minima by classes that either one fills."""
    n = sketches.groupBy("attr_id").agg(F.count("*").alias("n"))
    a, b = sketches.toDF("a", "part", "low"), sketches.toDF("b", "part", "low")
    same = a.join(b, ["part", "low"]).where("a < b").groupBy("a", "b").agg(F.count("*").alias("same"))
    both = sketches.toDF("a", "part", "x").join(sketches.toDF("b", "part", "y"), "part").where("a < b").groupBy("a", "b").agg(F.count("*").alias("both"))
    df = same.join(both, ["a", "b"]).join(n.toDF("a", "n_a"), "a").join(n.toDF("b", "n_b"), "b")
    return df.select("a", "b", (F.col("same") / (F.col("n_a") + F.col("n_b") - F.col("both"))).alias("jaccard"))
