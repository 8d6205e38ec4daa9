"""Quality rules with host-level verdicts.

Every text gets base figures and a base verdict. Failures are summed by host (a column, ``source`` here), the
hosts' rates are shrunk towards the pooled rate under a beta prior whose two parameters come from the hosts
themselves (method of moments), and hosts whose shrunk rate is above ``max_rate`` take their rows with them.

Edge cases. Null, empty and blank texts: all figures 0, so the base rule fails them (fewer than ten words). Null
host: no host verdict, the base rule alone decides. No rows: no rows. Repeated rows: each is judged, and counted in
its host, on its own. Ties: none, the verdict depends on totals. Extra columns pass through ``judge`` whatever their
names, as the work is done beside them in one struct.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import BLANKS, let, read, saved, words

SYMBOLS = "#*$%&|<>"
WINDOW = 5
MIN_WORDS, MAX_REPEAT_PERCENT = 10, 20
#: A host with a larger shrunk failure rate loses all its documents.
MAX_RATE = 0.6
#: The prior's weight, in documents, when hosts differ no more than chance makes them.
MAX_PRIOR = 1e6


def _covered(grams: Column) -> Column:
    """Words inside windows whose hash occurs at least twice. Sorting brings equal windows together."""

    def count(s: Column) -> Column:
        same = lambda x, k: F.coalesce(F.get(s, k)["h"] == x["h"], F.lit(False))
        at = F.sort_array(F.transform(F.filter(s, lambda x, k: same(x, k - 1) | same(x, k + 1)), lambda x: x["i"]))
        return let(at, lambda p: F.aggregate(F.transform(p, lambda x, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - x, F.lit(WINDOW)))), F.lit(0), lambda a, b: a + b))

    return let(F.sort_array(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i")))), count)


def repeat_words(ws: Column) -> Column:
    """Words in windows of five words that occur twice or more, the first included; distinct texts end at the size test."""
    grams = F.transform(F.sequence(F.lit(1), F.size(ws) - (WINDOW - 1)), lambda i: F.xxhash64(F.slice(ws, i, F.lit(WINDOW))))
    counted = let(grams, lambda g: F.when(F.size(F.array_distinct(g)) < F.size(g), _covered(g)).otherwise(0))
    return F.when(F.size(ws) > WINDOW, counted).otherwise(0).cast("long")


def figures(text: Column) -> dict[str, Column]:
    """The base figures of a text, all native expressions."""
    text = F.coalesce(text, F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda line: F.btrim(line, F.lit(BLANKS)) != "")
    counts = let(words(text), lambda ws: F.struct(F.size(ws).cast("long").alias("n"), repeat_words(ws).alias("r")))
    return {
        "_counts": counts,
        "word_chars": F.length(F.translate(text, BLANKS, "")).cast("long"),
        "n_symbols": (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long"),
        "n_dup_lines": let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
    }


def measured(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` as the struct ``row`` beside the base figures and ``base_failed``."""
    df = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    df = df.select("row", *[c.alias(k) for k, c in figures(F.col(f"row.`{text}`")).items()])
    df = df.select("row", F.col("_counts.n").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", F.col("_counts.r").alias("n_repeat_words"))
    return df.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words")))


def host_rates(marks: DataFrame, max_rate: float = MAX_RATE) -> DataFrame:
    """``marks(host, failed boolean)`` to ``(host, n, n_failed, shrunk_rate, host_rejected)``. The rows of a host are
    pre-aggregated before the shuffle; the prior is two numbers from one row of totals."""
    hosts = marks.where("host is not null").groupBy("host").agg(F.count("*").alias("n"), F.sum(F.col("failed").cast("long")).alias("n_failed"))
    hosts = saved(hosts)
    t = hosts.agg(F.sum("n").alias("all_n"), F.sum("n_failed").alias("all_f"), F.count("*").alias("all_h"), F.sum(F.col("n_failed") * F.col("n_failed") / F.col("n")).alias("ss"))
    p = F.col("all_f") / F.col("all_n")
    between = (F.col("ss") - F.col("all_f") * p) / F.col("all_n")
    excess = between - p * (1 - p) * F.col("all_h") / F.col("all_n")
    prior = F.when(excess > 0, F.least(F.lit(MAX_PRIOR), F.greatest(F.lit(1e-6), (p * (1 - p) - between) / F.when(excess > 0, excess)))).otherwise(MAX_PRIOR)
    t = t.where("all_n > 0").select(p.alias("p"), prior.alias("k"))
    hosts = hosts.crossJoin(F.broadcast(t))  # one row of totals
    rate = (F.col("n_failed") + F.col("k") * F.col("p")) / (F.col("n") + F.col("k"))
    return hosts.select("host", "n", "n_failed", rate.alias("shrunk_rate"), (rate > max_rate).alias("host_rejected"))


def judge(docs: DataFrame, text: str = "text", host: str = "source", max_rate: float = MAX_RATE, keep: list[str] | None = None) -> DataFrame:
    """``row`` (the columns ``keep``, by default all columns of ``docs``), the base figures, ``base_failed``, ``host``, ``host_rejected`` and ``kept``.

    The measured rows are written once, as their figures cost most. The table of host verdicts is written too, so that
    its size is known: Spark broadcasts it below its threshold and else joins by sort and splits hot hosts."""
    df = measured(docs, text).withColumn("host", F.col(f"row.`{host}`"))
    if keep is not None:
        df = df.withColumn("row", F.struct(*[F.col(f"row.`{c}`") for c in keep]))
    df = saved(df)
    hosts = saved(host_rates(df.select("host", F.col("base_failed").alias("failed")), max_rate))
    df = df.join(hosts.select("host", "host_rejected", "shrunk_rate"), "host", "left")
    return df.withColumn("host_rejected", F.coalesce("host_rejected", F.lit(False))).withColumn("kept", ~F.col("base_failed") & ~F.col("host_rejected"))


def kept_documents(docs: DataFrame) -> DataFrame:
    """The documents that pass, with their own columns."""
    return judge(docs).where("kept").select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    df = judge(read(spark, sf_dir, "documents").select("doc_id", "source", "text"), keep=["doc_id"])
    return df.select("row.doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "host_rejected")
