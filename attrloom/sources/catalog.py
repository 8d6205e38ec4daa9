"""Sources, their relations and attributes, and declared keys.

A source is a relation that ``spark.read`` can load: one of the given tables, or a slice of one. Metadata is scanned
from schemas alone (``scan_catalog``), or from schemas and all rows, with what each attribute holds (``measured_catalog``).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The given tables and the declared keys between them.
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]
KEYS = [
    ("nation.n_regionkey", "region.r_regionkey"),
    ("customer.c_nationkey", "nation.n_nationkey"),
    ("supplier.s_nationkey", "nation.n_nationkey"),
    ("orders.o_custkey", "customer.c_custkey"),
    ("lineitem.l_orderkey", "orders.o_orderkey"),
    ("lineitem.l_partkey", "part.p_partkey"),
    ("lineitem.l_suppkey", "supplier.s_suppkey"),
    ("labels.doc_id", "documents.doc_id"),
]
GOLD_RELATIONS = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "documents", "labels"]
HOST = r"^[a-z]+://([^/]+)"


def _slices() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    at = lambda spark, d, t: spark.read.parquet(f"{d}/{t}.parquet")
    return {
        "orders_priority": lambda s, d: at(s, d, "orders").select("o_orderkey", "o_orderpriority"),
        "part_catalog": lambda s, d: at(s, d, "part").select("p_partkey", "p_name", "p_brand"),
        "page_links": lambda s, d: at(s, d, "pages").select("page_id", F.regexp_extract("url", HOST, 1).alias("host"), F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang")),
        "event_props": lambda s, d: at(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")),
    }


SLICES = _slices()
CATALOG = [*TABLES, *SLICES]


@dataclass(frozen=True)
class SourceSpec:
    """Where a relation comes from: ``options`` go to ``spark.read`` as they are (JDBC, JSON, CSV, text, ORC, Parquet)."""

    name: str
    format: str = "parquet"
    path: str | None = None
    options: tuple[tuple[str, str], ...] = ()
    schema: str | None = None

    def load(self, spark: SparkSession) -> DataFrame:
        reader = spark.read.format(self.format).options(**dict(self.options))
        reader = reader.schema(self.schema) if self.schema else reader
        return reader.load(self.path) if self.path else reader.load()


def jdbc(name: str, url: str, table: str, column: str | None = None, lower: int = 0, upper: int = 0, partitions: int = 1) -> SourceSpec:
    """A remote relation, read in ``partitions`` ranges of ``column`` at once."""
    options = {"url": url, "dbtable": table}
    if column:
        options |= {"partitionColumn": column, "lowerBound": str(lower), "upperBound": str(upper), "numPartitions": str(partitions)}
    return SourceSpec(name, "jdbc", None, tuple(options.items()))


def load(spark: SparkSession, sf_dir: str, relation: str) -> DataFrame:
    return SLICES[relation](spark, sf_dir) if relation in SLICES else spark.read.parquet(f"{sf_dir}/{relation}.parquet")


def type_class(kind: T.DataType) -> str:
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return "int"
    if isinstance(kind, (T.FloatType, T.DoubleType, T.DecimalType)):
        return "real"
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "time"
    if isinstance(kind, T.StringType):
        return "text"
    return "bool" if isinstance(kind, T.BooleanType) else "nested"


def attributes(spark: SparkSession, sf_dir: str, relations: list[str]) -> list[tuple[str, str, str, str]]:
    """``(attr_id, relation, attribute, type_class)`` in catalog order, from schemas."""
    return [(f"{r}.{f.name}", r, f.name, type_class(f.dataType)) for r in relations for f in load(spark, sf_dir, r).schema.fields]


NODE_SCHEMA = "node_id string, kind string, relation string, attribute string, type_class string"
EDGE_SCHEMA = "edge_id string, src string, dst string, kind string, fixed_zero boolean, origin string"


def scan_catalog(spark: SparkSession, sf_dir: str, relations: list[str] = CATALOG) -> DataFrame:
    """All relation and attribute nodes."""
    rows = [(r, "relation", r, None, None) for r in relations]
    rows += [(a, "attribute", r, n, c) for a, r, n, c in attributes(spark, sf_dir, relations)]
    return spark.createDataFrame(rows, NODE_SCHEMA)


def measured_catalog(spark: SparkSession, sf_dir: str, relations: list[str] = CATALOG) -> DataFrame:
    """The same nodes with ``n_cells``: how many rows a relation has, and how many of them hold the attribute, that is, are
    not null. Each relation is read once, whole."""
    frames = []
    for r in relations:
        df = load(spark, sf_dir, r)
        nodes = [(r, "relation", None, None, F.count(F.lit(1)))]
        nodes += [(f"{r}.{f.name}", "attribute", f.name, type_class(f.dataType), F.count(df[f"`{f.name}`"])) for f in df.schema.fields]
        text = lambda x: F.lit(x).cast("string")
        rows = [F.struct(text(i).alias("node_id"), text(k).alias("kind"), text(r).alias("relation"), text(a).alias("attribute"), text(c).alias("type_class"), F.col(f"n{j}").alias("n_cells")) for j, (i, k, a, c, _) in enumerate(nodes)]
        frames.append(df.agg(*[n[-1].alias(f"n{j}") for j, n in enumerate(nodes)]).select(F.inline(F.array(*rows))))
    return reduce(DataFrame.unionByName, frames)


def containment_edges(nodes: DataFrame) -> DataFrame:
    """Attribute to its relation, at cost zero for good."""
    a = nodes.where("kind = 'attribute'").select(F.col("node_id").alias("dst"), "relation")
    r = nodes.where("kind = 'relation'").select(F.col("node_id").alias("src"), "relation")
    return a.join(r, "relation").select(F.concat_ws("~", "src", "dst").alias("edge_id"), "src", "dst", F.lit("contain").alias("kind"), F.lit(True).alias("fixed_zero"), F.lit("catalog").alias("origin"))


def canonical_edges(pairs: DataFrame, kind: str, origin: str) -> DataFrame:
    """Undirected ``(a, b)`` pairs as edges with ``src < dst``, each once."""
    df = pairs.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).dropDuplicates()
    return df.select(F.concat_ws("~", "src", "dst").alias("edge_id"), "src", "dst", F.lit(kind).alias("kind"), F.lit(False).alias("fixed_zero"), F.lit(origin).alias("origin"))


def key_edges(nodes: DataFrame, keys: list[tuple[str, str]] = KEYS) -> DataFrame:
    """Declared keys whose two attributes are in the graph."""
    df = nodes.sparkSession.createDataFrame(keys, "a string, b string")
    ids = nodes.where("kind = 'attribute'").select("node_id")
    df = df.join(ids, df["a"] == ids["node_id"], "left_semi")
    df = df.join(ids, df["b"] == ids["node_id"], "left_semi")
    return canonical_edges(df, "fk", "declared")


def association_edges(alignments: DataFrame, min_confidence: float = 0.0, top_y: int | None = None) -> DataFrame:
    """Alignments ``(new_attr, old_attr, matcher, confidence, rank)`` as edges."""
    df = alignments.where(F.col("confidence") >= min_confidence)
    df = df.where(F.col("rank") <= top_y) if top_y else df
    return canonical_edges(df.select(F.col("new_attr").alias("a"), F.col("old_attr").alias("b")), "assoc", "matcher")
