"""What the operators share: word counts, let-bindings, tables written to the shared folder, prefix sums."""

from __future__ import annotations

import math
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The blanks that part words, as characters and as patterns.
BLANKS = " \t\n\x0b\f\r"
WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: ``spark.checkpoint.dir``, or one of our own where that is unset (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="attrloom-")
        spark.conf.set("spark.checkpoint.dir", path)
    return path


def saved(df: DataFrame, **options: str) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/t-{uuid.uuid4().hex}"
    written(df, path, **options)
    return spark.read.schema(df.schema).parquet(path)


def bucketed(df: DataFrame, key: str, buckets: int, **options: str) -> DataFrame:
    """``df`` as a table in the shared folder, bucketed by ``key`` with a file a bucket: joins and groups by the key read it in
    place, however often, without a shuffle of it."""
    spark, name = df.sparkSession, f"b_{uuid.uuid4().hex}"
    place = f"{shared_dir(spark)}/{name}"
    _without_shuffles(spark, lambda: df.repartition(buckets, key).write.options(**options).option("path", place).bucketBy(buckets, key).saveAsTable(name))
    return spark.table(name)


def bucket_number(df: DataFrame, each: int) -> int:
    """Buckets for what comes of ``df``: one for each ``each`` bytes of its input where the plan knows them, 100,000 at most,
    and no fewer than a shuffle of the session has, as joins would else deal the table anew."""
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return max(least, min(100_000, -(-size // each)) if size < 1 << 56 else 0)


def written(df: DataFrame, path: str, **options: str) -> None:
    """Writes ``df`` as Parquet; the shuffles behind it, which no later plan reads, are removed when it is written."""
    _without_shuffles(df.sparkSession, lambda: df.write.options(**options).parquet(path))


def _without_shuffles(spark: SparkSession, write) -> None:
    was = spark.conf.get(SHUFFLES_GO, "false")
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        write()
    finally:
        spark.conf.set(SHUFFLES_GO, was)


def dropped(*tables: DataFrame) -> None:
    """Removes tables that ``saved`` wrote and nothing reads any more, and lets go of shuffles that are done."""
    for df in tables:
        jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(conf).delete(path, True)
        jvm.System.gc()


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once a row, however often the body uses it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def words(text: Column) -> Column:
    """The words of a text in order; an empty array for null, empty and blank texts."""
    bare = F.btrim(text, F.lit(BLANKS))
    return F.when(bare != "", F.split(bare, GAP, -1)).otherwise(F.array().cast("array<string>"))


def n_words(text: Column) -> Column:
    return F.size(words(text)).cast("long")


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shuffle_key(seed: str, *cols: str) -> Column:
    """A seeded pseudo-random hex string of the row's key columns; reruns agree."""
    return F.md5(F.concat_ws("|", F.lit(seed), *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols]))


def key_bucket(key: Column, n: int) -> Column:
    """The bucket 0 to n-1 of an md5 key; buckets follow the order of the keys, so that they cut it in ranges."""
    head = F.conv(F.substring(key, 1, 8), 16, 10).cast("long")
    return F.floor(head * n / F.lit(4294967296)).cast("long")


def bucket_count(n_rows: int) -> int:
    """Buckets an order is cut into: the square root of the rows, so that neither a bucket nor the table of
    bucket totals grows into one task's burden."""
    return max(1, math.isqrt(max(0, n_rows)))


def running_starts(totals: DataFrame, by: list[str], bucket: str, value: str, out: str) -> DataFrame:
    """For bucket totals: what stands before each bucket of its group. The table has a row a bucket, not a row of data."""
    w = Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))
    w = w.orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    return totals.withColumn(out, F.coalesce(F.sum(value).over(w), F.lit(0)).cast("long"))
