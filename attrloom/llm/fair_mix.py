"""Mixing sources to target weights by weighted fair queueing.

Each source is a queue of its documents in a seeded shuffle, served up to ``max_epochs`` times over. A copy's virtual
finish time is its source's running total of words divided by the source's target, so that all queues that the targets
fill reach time 1 together. Copies whose service begins before time 1 are eligible. The mixture is the eligible copies in
the order of their finish times, cut where the running total reaches the total budget: ``mixture`` takes whole copies, and
``taken`` counts words, where a copy that straddles time 1 gives those served before it. The order is cut in ranges of
finish time, whose totals are summed first, so that the running total needs no task of its own.

Targets: sources by code point, null last, weigh 1, 2, 3 in turn and share the budget (all words) by weight; none may
exceed ``max_epochs`` times its size, and what is cut off goes to the others by weight until none is above. One pass
over the sources in the order of size by weight finds that level.

No group of a source is ever ordered in one task: its shuffle keys are cut in ranges, totals of the ranges are summed
first, and only ranges are sorted.

Edge cases. Null, empty and blank texts have size 0: they take no words, and stay once in a mixture of rows. A null
source is a source of its own, the last. All sizes 0, or no rows: targets 0, nothing taken. Repeated rows and ids are
rows of their own; equal keys are ordered by id and size, so that reruns agree. Other columns pass through in ``row``,
whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from attrloom.llm.common import bucket_count, key_bucket, n_words, read, running_starts, saved, shuffle_key

CYCLE = 3
MAX_EPOCHS = 3
SEED = "mix"


def group_key(source: str) -> Column:
    """A source as a string that is never null and keeps the order of code points, null last."""
    return F.when(F.col(source).isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), F.col(source).cast("string")))


def targets(sources: DataFrame, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """``sources(g, source_size)``, a row a source, to the same with ``weight`` and ``target``."""
    one = Window.partitionBy(F.lit(0))
    df = sources.withColumn("weight", (F.row_number().over(one.orderBy("g")) - 1) % CYCLE + 1)
    df = df.withColumn("cap", max_epochs * F.col("source_size")).withColumn("ratio", F.col("cap") / F.col("weight"))
    by_ratio = one.orderBy("ratio", "g")
    df = df.withColumn("pos", F.row_number().over(by_ratio)).withColumn("budget", F.sum("source_size").over(one))
    below = F.coalesce(F.sum("cap").over(by_ratio.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rest = F.sum("weight").over(by_ratio.rowsBetween(0, Window.unboundedFollowing))
    df = df.withColumn("level", (F.col("budget") - below) / rest)
    level = F.min_by("level", F.when(F.col("level") <= F.col("ratio"), F.col("pos"))).over(one)
    return df.select("g", "source_size", "weight", F.least(F.col("cap").cast("double"), level * F.col("weight")).alias("target"))


def schedule(docs: DataFrame, text: str = "text", source: str = "source", key: str = "doc_id", seed: str = SEED, max_epochs: int = MAX_EPOCHS, keep: list[str] | None = None) -> DataFrame:
    """``row`` (the columns ``keep`` of ``docs``, by default all), ``g``, ``size``, ``source_size``, ``target``, ``shuffle``, ``start`` (the source's
    words before) and ``copies``, an array of ``(epoch, finish, served)`` for the eligible copies."""
    nb = bucket_count(docs.count())
    row = F.struct(*[F.col(f"`{c}`") for c in keep or docs.columns]).alias("row")
    df = docs.select(row, group_key(source).alias("g"), shuffle_key(seed, key).alias("shuffle"), n_words(F.col(f"`{text}`")).alias("size"))
    df = df.withColumn("bucket", key_bucket(F.col("shuffle"), nb))
    totals = saved(df.groupBy("g", "bucket").agg(F.sum("size").alias("total")))
    share = targets(totals.groupBy("g").agg(F.sum("total").alias("source_size")), max_epochs)
    starts = saved(running_starts(totals, ["g"], "bucket", "total", "before").drop("total").join(share, "g"))
    inside = Window.partitionBy("g", "bucket").orderBy("shuffle", F.col("row")[key], "size").rowsBetween(Window.unboundedPreceding, 0)
    df = df.withColumn("inside", F.sum("size").over(inside)).join(starts, ["g", "bucket"])
    start = F.col("before") + F.col("inside") - F.col("size")
    goal = F.floor("target").cast("long")

    def copy(e: Column) -> Column:
        begins = e * F.col("source_size") + start
        finish = F.coalesce((begins + F.col("size")) / F.nullif(F.col("target"), F.lit(0.0)), F.lit(0.0))
        return F.struct(e.cast("int").alias("epoch"), finish.alias("finish"), F.greatest(F.lit(0), F.least(F.col("size"), goal - begins)).cast("long").alias("served"))

    copies = F.filter(F.transform(F.sequence(F.lit(0), F.lit(max_epochs - 1)), copy), lambda c: c["served"] > 0)
    return df.select("row", "g", "size", "source_size", "target", "shuffle", start.alias("start"), copies.alias("copies"))


ORDER = ["finish", "g", "epoch", "shuffle", "start"]


def in_order(copies: DataFrame, size: str, ranges: int, by: list[str]) -> DataFrame:
    """``copies`` with ``before``, the total of ``size`` of the copies that stand before in the order ``by``, of which the
    first is a finish time. Times after 1 are one range: of each source, one copy has such a time."""
    df = copies.withColumn("range", F.floor(F.least(F.lit(1.0), F.col("finish")) * ranges).cast("long"))
    df = df.withColumn("range", F.when(F.col("finish") > 1, ranges + 1).otherwise(F.col("range")))
    totals = saved(df.groupBy("range").agg(F.sum(size).alias("total")))
    starts = running_starts(totals, [], "range", "total", "ahead").select("range", "ahead")
    inside = Window.partitionBy("range").orderBy(*by).rowsBetween(Window.unboundedPreceding, -1)
    df = df.withColumn("inside", F.coalesce(F.sum(size).over(inside), F.lit(0)))
    return df.join(starts, "range").withColumn("before", F.col("ahead") + F.col("inside")).drop("range", "ahead", "inside")


def taken(docs: DataFrame, keep: list[str], **how) -> DataFrame:
    """The columns ``keep``, ``size``, ``source_size``, ``target`` and ``taken``: the words that the mixture takes of each row."""
    plan = saved(schedule(docs, keep=keep, **how))
    row = [F.col("row")[c].alias(c) for c in keep]
    figures = ["size", "source_size", "target"]
    budget, n = plan.agg(F.sum("size").alias("b"), F.count("*").alias("n")).first()
    copies = plan.select("row", "g", "start", "shuffle", *figures, F.explode("copies").alias("c")).select("*", "c.epoch", F.least(F.lit(1.0), "c.finish").alias("finish"), "c.served").drop("c")
    cut = in_order(copies, "served", bucket_count(n), ORDER).withColumn("served", F.greatest(F.lit(0), F.least("served", F.lit(budget or 0) - F.col("before"))).cast("long"))
    # a row with words is known by its source and what stands before it
    some = cut.groupBy("g", "start").agg(F.first("row").alias("row"), *[F.first(c).alias(c) for c in figures], F.sum("served").alias("taken"))
    none = plan.where(F.size("copies") == 0).withColumn("taken", F.lit(0).cast("long"))
    return some.select(*row, *figures, "taken").unionAll(none.select(*row, *figures, "taken"))


def mixture(docs: DataFrame, **how) -> DataFrame:
    """The mixture as whole rows in the order of virtual finish times (a range sort), cut at the copy that comes nearest to
    the budget. Rows without words are in it once."""
    df = schedule(docs, **how)
    empty = F.array(F.struct(F.lit(0).alias("epoch"), F.lit(0.0).alias("finish"), F.lit(0).cast("long").alias("served")))
    figures = saved(df.select("g", "shuffle", "start", "size", "copies"))
    budget = figures.agg(F.sum("size")).first()[0] or 0
    copies = figures.select("g", "shuffle", "start", "size", F.explode("copies").alias("c")).select("*", "c.epoch", "c.finish")
    # those that finish by time 1 are within the budget; of each source one copy more is eligible
    sure = copies.where("finish <= 1").agg(F.sum("size")).first()[0] or 0
    late = Window.orderBy(*ORDER).rowsBetween(Window.unboundedPreceding, -1)
    late = copies.where("finish > 1").withColumn("before", F.coalesce(F.sum("size").over(late), F.lit(0)) + sure)
    last = late.where(2 * F.col("before") + F.col("size") <= 2 * budget).agg(F.max(F.struct("finish", "g")).alias("m")).first()["m"]
    df = df.withColumn("copy", F.explode(F.when(F.col("size") == 0, empty).otherwise(F.col("copies"))))
    ahead = F.col("copy.finish") <= 1
    if last is not None:
        ahead |= F.struct("copy.finish", "g") <= F.struct(F.lit(last["finish"]), F.lit(last["g"]))
    return df.where(ahead).orderBy("copy.finish", "g", "copy.epoch", "shuffle").select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    return taken(read(spark, sf_dir, "documents"), ["doc_id"])
