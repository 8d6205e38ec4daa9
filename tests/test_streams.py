import json

from attrloom.streaming import streams


def test_registrations_arrive_once(spark, tmp_path):
    rows = [{"source": s, "path": f"/p/{s}", "format": "parquet", "ts": "2024-01-01T00:00:00"} for s in ("a", "b", "a")]
    (tmp_path / "in").mkdir()
    for i, r in enumerate(rows):
        (tmp_path / "in" / f"{i}.json").write_text(json.dumps(r))
    seen = []
    assert streams.register_sources(spark, str(tmp_path / "in"), lambda *x: seen.append(x[0])) == 2
    assert sorted(seen) == ["a", "b"]


def test_feedback_is_worked_in_order(spark, tmp_path):
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "x.json").write_text("\n".join(json.dumps({"step": i, "view_id": "v", "kind": "valid", "query_id": f"q{i}"}) for i in (3, 1, 2, 1)))
    seen = []
    assert streams.feedback_stream(spark, str(tmp_path / "in"), lambda m: seen.append(m["step"])) == 3
    assert seen == [1, 2, 3]


def test_listing_sinks_and_sql(spark, sf, tmp_path):
    from attrloom import sql
    from attrloom.sources import listing, sinks

    got = {r["source"]: r["format"] for r in listing.listed(spark, sf).collect()}
    assert got["region"] == "parquet" and len(got) == 14
    df = spark.read.parquet(f"{sf}/orders.parquet")
    sinks.write_partitioned(df, f"{tmp_path}/p", "o_orderstatus", files=2)
    assert spark.read.parquet(f"{tmp_path}/p").count() == df.count()
    sinks.snapshot(df, f"{tmp_path}/v", 1)
    sinks.snapshot(df.limit(3), f"{tmp_path}/v", 2)
    assert sinks.latest(spark, f"{tmp_path}/v").count() == 3
    sql.register(spark, sf)
    assert spark.sql("SELECT * FROM top_trees('region', 'orders', 2)").count() == 2
    assert {r[0] for r in spark.sql("SELECT * FROM near_relations('region', 1.5)").collect()} == {"region", "nation"}
    assert spark.sql("SELECT count(*) FROM nodes").first()[0] == 54
