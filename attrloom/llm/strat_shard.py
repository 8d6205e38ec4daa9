"""Sharding by proportional stratified interleaving.

Rows are ranked in a seeded shuffle within their source, ordered over all sources by fractional rank, and this order is
cut into equal runs, so that every shard has each source's share of the whole. The law is ``rows``: shards differ by
one row at most.

Ranks never need a source, or the whole, in one task: shuffle keys and fractional ranks are cut in ranges, ranges are
counted first, and only ranges are sorted. How many fractional ranks fall in a range follows from the sources' sizes.

Edge cases. Null texts have no bytes (size 1) and the checksum of the empty text. A null source is a source of its own.
Repeated rows are rows of their own; ties of key are ordered by id and checksum, so that reruns agree. Fewer rows than
shards: some shards are empty. No rows: no rows. Other columns pass through in ``row``, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from attrloom.llm.common import bucket_count, key_bucket, read, running_starts, saved, shuffle_key
from attrloom.llm.fair_mix import group_key

N_SHARDS = 8
SEED = "shard"


def interleaved(docs: DataFrame, n_shards: int = N_SHARDS, text: str = "text", source: str = "source", key: str = "doc_id", seed: str = SEED, keep: list[str] | None = None) -> DataFrame:
    """``row`` (the columns ``keep``, by default all), ``size``, ``text_crc32``, ``position``, ``shard`` and ``slot``."""
    n = docs.count()
    nb = bucket_count(n)
    row = F.struct(*[F.col(f"`{c}`") for c in keep or docs.columns]).alias("row")
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    df = docs.select(row, group_key(source).alias("g"), shuffle_key(seed, key).alias("shuffle"), (F.octet_length(body) + 1).cast("long").alias("size"), F.crc32(body).alias("text_crc32"))
    df = df.withColumn("bucket", key_bucket(F.col("shuffle"), nb))
    counts = saved(df.groupBy("g", "bucket").agg(F.count("*").alias("n")))
    sources = counts.groupBy("g").agg(F.sum("n").alias("n_source"))
    starts = saved(running_starts(counts, ["g"], "bucket", "n", "before").drop("n").join(sources, "g"))
    # ranks up to the end of range b: those with (2 rank - 1) * nb < (b + 1) * 2 * n_source
    upto = lambda b: F.floor((F.floor(((b * 2 * F.col("n_source")) - 1) / F.lit(nb)) + 1) / 2)
    grid = sources.withColumn("cut", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(nb - 1).cast("long"))))
    grid = grid.withColumn("n", upto(F.col("cut") + 1) - F.when(F.col("cut") > 0, upto(F.col("cut"))).otherwise(0))
    cuts = saved(running_starts(grid.groupBy("cut").agg(F.sum("n").cast("long").alias("n")), [], "cut", "n", "ahead").drop("n"))

    inside = Window.partitionBy("g", "bucket").orderBy("shuffle", F.col("row")[key], "text_crc32", "size")
    df = df.withColumn("inside", F.row_number().over(inside)).join(starts, ["g", "bucket"])
    rank = F.col("before") + F.col("inside")
    df = df.withColumn("rank", rank).withColumn("cut", F.expr(f"((2 * rank - 1) * {nb}) div (2 * n_source)"))
    order = Window.partitionBy("cut").orderBy((2 * F.col("rank") - 1) / F.col("n_source"), "g", "rank")
    df = df.withColumn("within", F.row_number().over(order)).join(cuts, "cut")
    df = df.withColumn("position", F.col("ahead") + F.col("within") - 1)
    df = df.withColumn("shard", F.expr(f"(position * {n_shards}) div {max(1, n)}").cast("int"))
    slot = F.col("position") - F.expr(f"(shard * {n}L + {n_shards - 1}) div {n_shards}")
    return df.select("row", "g", "size", "text_crc32", "position", "shard", slot.cast("long").alias("slot"))


def sharded_documents(docs: DataFrame, n_shards: int = N_SHARDS) -> DataFrame:
    """The documents' own columns with ``shard`` and ``slot``; columns of those names are replaced."""
    df = interleaved(docs, n_shards, keep=[c for c in docs.columns if c not in ("shard", "slot")])
    return df.select("row.*", "shard", "slot")


def query(spark, sf_dir: str) -> DataFrame:
    df = interleaved(read(spark, sf_dir, "documents"), keep=["doc_id"])
    return df.select("row.doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
