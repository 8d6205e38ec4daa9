"""Relational operators around the methods, each as a query on the given tables with its SQL twin."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from attrloom.functions.text import dice, longest_common, trigrams
from attrloom.sources.catalog import HOST, load


def _t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return load(spark, d, name)


def scan_pruned(s, d):
    return _t(s, d, "lineitem").where((F.col("l_quantity") >= 49) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_quantity")


def scan_nested(s, d):
    return _t(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.col("embedding")[0].cast("double").alias("head"))


def project_revenue(s, d):
    return _t(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))


def filter_mixed(s, d):
    o = _t(s, d, "orders")
    return o.where(o["o_orderstatus"].isin("F", "O") & o["o_totalprice"].between(1000, 50000) & o["o_orderpriority"].contains("URGENT") & ~o["o_custkey"].eqNullSafe(F.lit(1))).select("o_orderkey", "o_totalprice")


def join_broadcast(s, d):
    n, r = _t(s, d, "nation"), _t(s, d, "region")
    return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select("n_name", "r_name")  # r has a fixed size


def join_shuffled(s, d):
    li, o = _t(s, d, "lineitem"), _t(s, d, "orders")
    return li.hint("merge").join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


def join_shuffled_hash(s, d):
    li, p = _t(s, d, "lineitem"), _t(s, d, "part")
    return li.join(p.hint("shuffle_hash"), li["l_partkey"] == p["p_partkey"]).groupBy("p_brand").agg(F.count("*").alias("n"))


def join_outer(s, d):
    c, o = _t(s, d, "customer"), _t(s, d, "orders")
    per = o.groupBy("o_custkey").agg(F.count("*").alias("n_orders"))
    return c.join(per, c["c_custkey"] == per["o_custkey"], "left").select("c_custkey", F.coalesce("n_orders", F.lit(0)).cast("long").alias("n_orders"))


def join_full_outer(s, d):
    a = _t(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = _t(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").select("k", "customers", "suppliers")


def join_semi(s, d):
    doc, lab = _t(s, d, "documents"), _t(s, d, "labels")
    return doc.join(lab.where("toxic = 1"), "doc_id", "left_semi").select("doc_id", "lang")


def join_anti(s, d):
    return _t(s, d, "documents").join(_t(s, d, "labels"), "doc_id", "left_anti").select("doc_id", "source")


def join_range(s, d):
    """Values to bands of 500: both sides carry the band's number, so the range condition has an equality beside it."""
    bands = s.range(0, 5).select((F.col("id") * 500).cast("double").alias("low"), ((F.col("id") + 1) * 500).cast("double").alias("high"), F.col("id").alias("band"))
    p = _t(s, d, "part").withColumn("band", F.floor(F.col("p_retailprice") / 500))
    j = p.join(F.broadcast(bands), "band").where((F.col("p_retailprice") >= F.col("low")) & (F.col("p_retailprice") < F.col("high")))
    return j.groupBy("low").agg(F.count("*").alias("n"))


def join_asof(s, d):
    """Each event with the user's last purchase before it: one sorted pass over both, no product."""
    e = _t(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.select("event_id", last.alias("last_purchase"))


def join_interval(s, d):
    """Pairs of a user's events within an hour. Hours are buckets, each event looks into its own and the next."""
    e = _t(s, d, "events").select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("at")).withColumn("hour", F.floor(F.col("at") / 3600))
    a = e.select(F.col("event_id").alias("first"), "user_id", F.col("at").alias("at_a"), F.explode(F.array("hour", F.col("hour") + 1)).alias("hour"))
    b = e.select(F.col("event_id").alias("second"), "user_id", F.col("at").alias("at_b"), "hour")
    return a.join(b, ["user_id", "hour"]).where((F.col("at_b") - F.col("at_a")).between(0, 3600) & (F.col("first") != F.col("second"))).select("first", "second")


def join_salted(s, d):
    """A join on a skewed key: the small side repeats once for each salt."""
    n = 8
    li = _t(s, d, "lineitem").select("l_returnflag", "l_quantity", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(n)).alias("salt"))
    flags = _t(s, d, "lineitem").select("l_returnflag").distinct().withColumn("rank", F.dense_rank().over(Window.orderBy("l_returnflag"))).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(n - 1)).cast("array<bigint>")))
    return li.join(flags, ["l_returnflag", "salt"]).groupBy("rank").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


def agg_basic(s, d):
    return _t(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.round(F.avg("l_extendedprice"), 4).alias("mean_price"), F.min("l_tax").alias("least"), F.max("l_tax").alias("most"), F.round(F.stddev("l_discount"), 8).alias("spread"))


def agg_distinct(s, d):
    return _t(s, d, "orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("customers"))


def agg_sketch(s, d):
    """Distinct customers within 5 % by three sketches."""
    o = _t(s, d, "orders")
    exact = o.agg(F.countDistinct("o_custkey").alias("exact"))
    near = o.agg(F.approx_count_distinct("o_custkey", 0.01).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("h"), F.theta_sketch_estimate(F.theta_sketch_agg("o_custkey")).alias("t"))
    close = lambda c: F.abs(F.col(c) / F.col("exact") - 1) <= 0.05
    return exact.crossJoin(near).select(close("a").alias("approx_close"), close("h").alias("hll_close"), close("t").alias("theta_close"))


def agg_collect(s, d):
    return _t(s, d, "nation").groupBy("n_regionkey").agg(F.concat_ws(",", F.sort_array(F.collect_set("n_name"))).alias("names"))


def agg_percentile(s, d):
    return _t(s, d, "part").groupBy("p_brand").agg(F.percentile("p_retailprice", 0.5).alias("median"), F.mode("p_size", True).alias("mode"))


def agg_cube(s, d):
    return _t(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


def agg_rollup(s, d):
    return _t(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


def agg_grouping_sets(s, d):
    return s.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {o} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", o=_t(s, d, "orders"))


def pivot(s, d):
    return _t(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


def unpivot(s, d):
    return _t(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


def window_ranks(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    p = _t(s, d, "part").select("p_partkey", "p_brand", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.ntile(4).over(w).alias("tile"))
    return p


def window_top(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return _t(s, d, "part").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("p_brand", "p_partkey", "rn")


def window_frames(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return _t(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"))


def window_range(s, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal").rangeBetween(-500, 500)
    return _t(s, d, "customer").select("c_custkey", F.count("*").over(w).alias("near"))


def sort_top(s, d):
    return _t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


def sort_offset(s, d):
    return _t(s, d, "customer").orderBy("c_name").offset(10).limit(10).select("c_name")


def set_operations(s, d):
    c, u = _t(s, d, "customer").select(F.col("c_nationkey").alias("k")), _t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))
    parts = [("both", c.intersect(u)), ("all", c.intersectAll(u)), ("less", c.exceptAll(u)), ("either", c.union(u).distinct())]
    out = None
    for name, df in parts:
        row = df.groupBy("k").agg(F.count("*").alias("n")).withColumn("op", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def union_by_name(s, d):
    return _t(s, d, "nation").select(F.col("n_name").alias("name"), "n_regionkey").unionByName(_t(s, d, "region").select(F.col("r_name").alias("name")), allowMissingColumns=True)


def string_functions(s, d):
    p = _t(s, d, "part")
    return p.select("p_partkey", F.upper("p_name").alias("up"), F.soundex("p_brand").alias("sx").cast("string"), F.levenshtein("p_name", "p_brand").alias("lev"), F.concat_ws("-", F.substring("p_brand", 1, 5), F.instr("p_name", "e").cast("string")).alias("cut"), F.translate("p_type", "aeiou", "*****").alias("tr"), F.regexp_replace("p_name", "[0-9]+", "#").alias("rx"), F.trim(F.lpad("p_brand", 12, " ")).alias("pad")).drop("sx")


def url_parts(s, d):
    return _t(s, d, "pages").select("page_id", F.regexp_extract("url", HOST, 1).alias("host"), F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang"))


def date_functions(s, d):
    o = _t(s, d, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01").cast("date"))).alias("days"), F.max(F.date_format(F.add_months("o_orderdate", 1), "yyyy-MM-dd")).alias("next"))


def math_functions(s, d):
    return _t(s, d, "customer").select("c_custkey", F.round(F.log(F.abs("c_acctbal") + 1), 9).alias("lg"), F.round(F.sqrt(F.abs("c_acctbal")), 9).alias("rt"), F.greatest("c_nationkey", F.lit(10)).alias("big"), F.pmod(F.col("c_custkey"), F.lit(7)).alias("m"))


def array_functions(s, d):
    words = F.split("text", r"[^a-zA-Z]+", -1)
    w = F.array_distinct(F.transform(F.filter(words, lambda x: F.length(x) > 3), lambda x: F.lower(x)))
    return _t(s, d, "benchmark").select("item_id", F.size(w).alias("n"), F.aggregate(w, F.lit(0), lambda a, x: a + F.length(x)).alias("chars"), F.array_join(F.slice(F.array_sort(w), 1, 3), " ").alias("first"), F.exists(w, lambda x: x == "that").alias("has"))


def map_functions(s, d):
    m = F.map_from_arrays(F.array(F.lit("q"), F.lit("t")), F.array("quality", "toxic"))
    kept = F.map_filter(F.transform_values(m, lambda k, v: v * 10), lambda k, v: v > 0)
    return _t(s, d, "labels").select("doc_id", F.array_join(F.sort_array(F.map_keys(kept)), ",").alias("keys"), F.coalesce(F.element_at(F.map_zip_with(m, kept, lambda k, a, b: a + F.coalesce(b, F.lit(0))), "q"), F.lit(-1)).alias("q"))


def json_functions(s, d):
    e = _t(s, d, "events")
    j = F.from_json("props", "k int")
    return e.select("event_id", j["k"].alias("k"), F.variant_get(F.parse_json("props"), "$.k", "int").alias("v"), F.get_json_object(F.to_json(F.struct(j["k"].alias("k"))), "$.k").alias("back"))


#: Query vectors that one broadcast holds: 4,096 of 64 numbers are 2 MB.
QUERY_BLOCK = 4096


def vector_nearest(s, d):
    """The nearest other vector by cosine for vectors divisible by 20: a stated query set against all, broadcast where it is
    one block, else in blocks that each row meets by number."""
    e = _t(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    e = e.withColumn("norm", F.sqrt(F.aggregate(F.transform("v", lambda x: x * x), F.lit(0.0), lambda a, b: a + b)))
    q = e.where("vec_id % 20 = 0").toDF("query", "qv", "qn")
    blocks = -(-q.count() // QUERY_BLOCK)
    dot = F.aggregate(F.zip_with("v", "qv", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    if blocks <= 1:
        pairs = e.join(F.broadcast(q), F.col("vec_id") != F.col("query"))
    else:
        rows = e.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("part", F.pmod(F.xxhash64("vec_id"), F.lit(64)))
        asked = q.withColumn("block", F.pmod(F.xxhash64("query"), F.lit(blocks)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(63))))
        pairs = rows.join(asked, ["block", "part"]).where("vec_id != query")
    c = pairs.select("query", "vec_id", F.round(dot / (F.col("norm") * F.col("qn")), 9).alias("cosine"))
    return c.groupBy("query").agg(F.max(F.struct("cosine", (-F.col("vec_id")).alias("i"))).alias("m")).select("query", (-F.col("m.i")).alias("nearest"), F.col("m.cosine").alias("cosine"))


def null_handling(s, d):
    c = _t(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") > 0, F.col("c_acctbal")).alias("b"))
    return c.select("c_custkey", F.coalesce("b", F.lit(0.0)).alias("filled"), F.nvl2("b", F.lit("has"), F.lit("none")).alias("state"), F.nullif(F.col("c_custkey") % 2, F.lit(0)).alias("odd"))


def subqueries(s, d):
    return s.sql(
        """SELECT o_orderkey FROM {o} AS o WHERE o_totalprice > (SELECT avg(i.o_totalprice) FROM {o} AS i WHERE i.o_custkey = o.o_custkey)
        AND EXISTS (SELECT 1 FROM {c} AS c WHERE c.c_custkey = o.o_custkey AND c.c_mktsegment = 'BUILDING') AND o_orderpriority IN (SELECT max(o_orderpriority) FROM {o})""",
        o=_t(s, d, "orders"), c=_t(s, d, "customer"),
    )


def lateral(s, d):
    return s.sql("SELECT n.n_name, x.most FROM {n} AS n, LATERAL (SELECT max(c_acctbal) AS most FROM {c} AS c WHERE c.c_nationkey = n.n_nationkey) AS x", n=_t(s, d, "nation"), c=_t(s, d, "customer"))


def recursion(s, d):
    return s.sql("WITH RECURSIVE r(n, f) AS (SELECT 1, CAST(1 AS BIGINT) UNION ALL SELECT n + 1, f * (n + 1) FROM r WHERE n < 10) SELECT n, f FROM r")


def sample_hash(s, d):
    """A sample that reruns agree on: by a hash of the row's key."""
    return _t(s, d, "orders").where(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 4), 16, 10).cast("int") < 6554).agg(F.count("*").alias("n"))


def udf_common_substring(s, d):
    """A pandas function beside the native form it stands in for; both agree."""
    @F.pandas_udf("int")
    def longest(a: pd.Series, b: pd.Series) -> pd.Series:
        from difflib import SequenceMatcher

        return pd.Series([SequenceMatcher(None, x, y, autojunk=False).find_longest_match().size for x, y in zip(a, b, strict=True)])

    n = _t(s, d, "nation").select("n_name", F.lit("NATION_1").alias("other"))
    return n.select("n_name", longest("n_name", "other").alias("vectorised"), longest_common(F.col("n_name"), F.col("other")).alias("native"))


def udaf_group(s, d):
    """Grouped pandas on pre-aggregated groups, each bounded by the days in the data."""
    daily = _t(s, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))

    def spread(g):
        return g.groupby("event_type", as_index=False).agg(most=("n", "max"), least=("n", "min"))

    return daily.groupBy("event_type").applyInPandas(spread, T.StructType([T.StructField("event_type", T.StringType()), T.StructField("most", T.LongType()), T.StructField("least", T.LongType())]))


def udtf_grams(s, d):
    """Trigrams of names as rows, by a table function."""

    @F.udtf(returnType="gram string")
    class Grams:
        def eval(self, text: str):
            for i in range(max(1, len(text) - 2)):
                yield (text[i : i + 3],)

    s.udtf.register("name_grams", Grams)
    return s.sql("SELECT r_name, gram FROM {r}, LATERAL name_grams(r_name)", r=_t(s, d, "region"))


def name_dice(s, d):
    n = _t(s, d, "region").select(F.col("r_name").alias("a"))
    m = _t(s, d, "region").select(F.col("r_name").alias("b"))
    return n.join(F.broadcast(m), F.col("a") < F.col("b")).select("a", "b", F.round(dice(trigrams(F.col("a")), trigrams(F.col("b"))), 9).alias("dice"))


QUERIES = {f"ops_{f.__name__}": f for f in (scan_pruned, scan_nested, project_revenue, filter_mixed, join_broadcast, join_shuffled, join_shuffled_hash, join_outer, join_full_outer, join_semi, join_anti, join_range, join_asof, join_interval, join_salted, agg_basic, agg_distinct, agg_sketch, agg_collect, agg_percentile, agg_cube, agg_rollup, agg_grouping_sets, pivot, unpivot, window_ranks, window_top, window_frames, window_range, sort_top, sort_offset, set_operations, union_by_name, string_functions, url_parts, date_functions, math_functions, array_functions, map_functions, json_functions, vector_nearest, null_handling, subqueries, lateral, recursion, sample_hash, udf_common_substring, udaf_group, udtf_grams, name_dice)}

_DOT = "list_sum(list_transform(list_zip(a.v, b.v), lambda p: p[1] * p[2]))"
_GRAMS = "list_distinct([{0}[i:i+2] for i in range(1, length({0}) - 1)])"
ORACLE = {
    "ops_scan_pruned": "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 49 AND l_returnflag = 'R'",
    "ops_scan_nested": "SELECT vec_id, len(embedding)::INT AS n, embedding[1]::DOUBLE AS head FROM embeddings",
    "ops_project_revenue": "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_extendedprice * (1 - l_discount), 4) AS revenue FROM lineitem",
    "ops_filter_mixed": "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 1000 AND 50000 AND contains(o_orderpriority, 'URGENT') AND o_custkey IS DISTINCT FROM 1",
    "ops_join_broadcast": "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey",
    "ops_join_shuffled": "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
    "ops_join_shuffled_hash": "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "ops_join_outer": "SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1",
    "ops_join_full_outer": "SELECT k, customers, suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier GROUP BY 1) USING (k)",
    "ops_join_semi": "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)",
    "ops_join_anti": "SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)",
    "ops_join_range": "SELECT floor(p_retailprice / 500) * 500 AS low, count(*) AS n FROM part WHERE p_retailprice >= 0 AND p_retailprice < 2500 GROUP BY 1",
    "ops_join_asof": "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events",
    "ops_join_interval": "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND floor(epoch(b.ts)) - floor(epoch(a.ts)) BETWEEN 0 AND 3600",
    "ops_join_salted": "SELECT rank::INT AS rank, count(*) AS n, sum(l_quantity) AS quantity FROM (SELECT dense_rank() OVER (ORDER BY l_returnflag) AS rank, l_quantity FROM lineitem) GROUP BY 1",
    "ops_agg_basic": "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity, round(avg(l_extendedprice), 4) AS mean_price, min(l_tax) AS least, max(l_tax) AS most, round(stddev(l_discount), 8) AS spread FROM lineitem GROUP BY 1, 2",
    "ops_agg_distinct": "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1",
    "ops_agg_sketch": "SELECT true AS approx_close, true AS hll_close, true AS theta_close",
    "ops_agg_collect": "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1",
    "ops_agg_percentile": "SELECT p_brand, quantile_cont(p_retailprice, 0.5) AS median, (SELECT p_size FROM part q WHERE q.p_brand = p.p_brand GROUP BY p_size ORDER BY count(*) DESC, p_size LIMIT 1) AS mode FROM part p GROUP BY p_brand",
    "ops_agg_cube": "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)",
    "ops_agg_rollup": "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)",
    "ops_agg_grouping_sets": "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
    "ops_pivot": "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O') AS \"O\", count(*) FILTER (WHERE o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1",
    "ops_unpivot": "SELECT doc_id, 'quality' AS name, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels",
    "ops_window_ranks": "SELECT p_partkey, p_brand, row_number() OVER w::INT AS rn, rank() OVER w::INT AS rk, dense_rank() OVER w::INT AS dr, round(percent_rank() OVER w, 9) AS pr, ntile(4) OVER w::INT AS tile FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)",
    "ops_window_top": "SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)::INT AS rn FROM part QUALIFY rn <= 3",
    "ops_window_frames": "SELECT o_orderkey, round(sum(o_totalprice) OVER (w ROWS UNBOUNDED PRECEDING), 2) AS running, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "ops_window_range": "SELECT c_custkey, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS near FROM customer",
    "ops_sort_top": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20",
    "ops_sort_offset": "SELECT c_name FROM customer ORDER BY c_name LIMIT 10 OFFSET 10",
    "ops_set_operations": "WITH c AS (SELECT c_nationkey AS k FROM customer), u AS (SELECT s_nationkey AS k FROM supplier) SELECT k, count(*) AS n, 'both' AS op FROM (SELECT k FROM c INTERSECT SELECT k FROM u) GROUP BY k UNION ALL SELECT k, count(*), 'all' FROM (SELECT k FROM c INTERSECT ALL SELECT k FROM u) GROUP BY k UNION ALL SELECT k, count(*), 'less' FROM (SELECT k FROM c EXCEPT ALL SELECT k FROM u) GROUP BY k UNION ALL SELECT k, count(*), 'either' FROM (SELECT k FROM c UNION SELECT k FROM u) GROUP BY k",
    "ops_union_by_name": "SELECT n_name AS name, n_regionkey FROM nation UNION ALL BY NAME SELECT r_name AS name FROM region",
    "ops_string_functions": "SELECT p_partkey, upper(p_name) AS up, levenshtein(p_name, p_brand)::INT AS lev, concat_ws('-', substr(p_brand, 1, 5), CAST(instr(p_name, 'e') AS VARCHAR)) AS cut, translate(p_type, 'aeiou', '*****') AS tr, regexp_replace(p_name, '[0-9]+', '#', 'g') AS rx, trim(lpad(p_brand, 12, ' ')) AS pad FROM part",
    "ops_url_parts": "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS lang FROM pages",
    "ops_date_functions": "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::INT AS days, max(strftime(o_orderdate + INTERVAL 1 MONTH, '%Y-%m-%d')) AS next FROM orders GROUP BY 1",
    "ops_math_functions": "SELECT c_custkey, round(ln(abs(c_acctbal) + 1), 9) AS lg, round(sqrt(abs(c_acctbal)), 9) AS rt, greatest(c_nationkey, 10) AS big, c_custkey % 7 AS m FROM customer",
    "ops_array_functions": "SELECT item_id, len(w)::INT AS n, list_sum(list_transform(w, lambda x: length(x)))::INT AS chars, array_to_string(list_sort(w)[1:3], ' ') AS first, list_contains(w, 'that') AS has FROM (SELECT item_id, list_distinct(list_transform(list_filter(string_split_regex(text, '[^a-zA-Z]+'), lambda x: length(x) > 3), lambda x: lower(x))) AS w FROM benchmark)",
    "ops_map_functions": "SELECT doc_id, concat_ws(',', CASE WHEN quality > 0 THEN 'q' END, CASE WHEN toxic > 0 THEN 't' END) AS keys, coalesce(quality + CASE WHEN quality > 0 THEN quality * 10 ELSE 0 END, -1)::INT AS q FROM labels",
    "ops_json_functions": "SELECT event_id, CAST(props->>'$.k' AS INT) AS k, CAST(props->>'$.k' AS INT) AS v, props->>'$.k' AS back FROM events",
    "ops_vector_nearest": f"WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), n AS (SELECT vec_id, v, sqrt(list_sum(list_transform(v, lambda x: x * x))) AS s FROM e), c AS (SELECT b.vec_id AS query, a.vec_id AS i, round({_DOT} / (a.s * b.s), 9) AS cosine FROM n a JOIN n b ON b.vec_id % 20 = 0 AND a.vec_id <> b.vec_id) SELECT query, i AS nearest, cosine FROM c QUALIFY row_number() OVER (PARTITION BY query ORDER BY cosine DESC, i) = 1",
    "ops_null_handling": "SELECT c_custkey, CASE WHEN c_acctbal > 0 THEN c_acctbal ELSE 0.0 END AS filled, CASE WHEN c_acctbal > 0 THEN 'has' ELSE 'none' END AS state, nullif(c_custkey % 2, 0) AS odd FROM customer",
    "ops_subqueries": "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(i.o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey) AND EXISTS (SELECT 1 FROM customer c WHERE c.c_custkey = o.o_custkey AND c.c_mktsegment = 'BUILDING') AND o_orderpriority IN (SELECT max(o_orderpriority) FROM orders)",
    "ops_lateral": "SELECT n_name, max(c_acctbal) AS most FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY n_nationkey, n_name",
    "ops_recursion": "WITH RECURSIVE r(n, f) AS (SELECT 1, 1::BIGINT UNION ALL SELECT n + 1, f * (n + 1) FROM r WHERE n < 10) SELECT n, f FROM r",
    "ops_sample_hash": "SELECT count(*) AS n FROM orders WHERE ('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 4))::INT < 6554",
    "ops_udf_common_substring": "SELECT n_name, m::INT AS vectorised, m::INT AS native FROM (SELECT n_name, list_max([n for n in range(1, 9) if len([i for i in range(1, 10 - n) if contains(n_name, 'NATION_1'[i:i+n-1])]) > 0]) AS m FROM nation)",
    "ops_udaf_group": "SELECT event_type, max(n) AS most, min(n) AS least FROM (SELECT event_type, ts::DATE AS day, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1",
    "ops_udtf_grams": "SELECT r_name, r_name[i:i+2] AS gram FROM (SELECT r_name, unnest(range(1, greatest(2, length(r_name) - 1))) AS i FROM region)",
    "ops_name_dice": f"SELECT a, b, round(2.0 * len(list_intersect(ga, gb)) / (len(ga) + len(gb)), 9)::DOUBLE AS dice FROM (SELECT x.r_name AS a, y.r_name AS b, {_GRAMS.format('x.r_name')} AS ga, {_GRAMS.format('y.r_name')} AS gb FROM region x JOIN region y ON x.r_name < y.r_name)",
}
