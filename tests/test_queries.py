"""Registered queries where inputs outgrow what the given tables show."""

from pyspark.sql import functions as F

from coldstore.operators import dictionary as dc
from coldstore.queries import codec_queries as cq
from coldstore.queries import relational_queries as rel


def test_theta_join_covers_all_bytes(spark, tmp_path):
    """40 MB of documents: more than one span of 64 stretches."""
    docs = spark.range(40).select(F.col("id").alias("doc_id"), F.repeat(F.lit("a"), 1_000_000).alias("text"), F.lit("en").alias("lang"), F.lit("s").alias("source"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.range(200).select(F.col("id").alias("event_id"), (F.col("id") % 5).alias("user_id")).write.parquet(f"{tmp_path}/events.parquet")
    want = {r["part"]: r["n"] for r in rel.requests(spark, str(tmp_path)).groupBy(F.floor((F.col("bale_id") * rel.BALE + F.col("start")) / 500_000).alias("part")).agg(F.count("*").alias("n")).collect()}
    assert sum(want.values()) == 200 and max(want) >= 64
    assert {r["part"]: r["requests"] for r in rel.join_theta_blocks(spark, str(tmp_path)).collect()} == want


def test_fast_scores_count_all_grams(spark, data, monkeypatch):
    """Scores stay those of the joins where a unit has more grams than the dictionary builder keeps."""
    monkeypatch.setattr(dc, "LEAST_GRAMS", 16)
    monkeypatch.setattr(dc, "MOST_GRAMS", 16)
    want = {r["block_no"]: r["score"] for r in cq.segment_scores(spark, data).where("start = 0").collect()}
    got = {r["block_no"]: r["score"] for r in cq.segment_scores_fast(spark, data).where("start = 0").collect()}
    assert want and got == want


def test_cost_queries_read_given_tables(spark, data):
    """Spark scans a table for each, and its rows are those of the SQL."""
    import duckdb

    import __spark_entry__

    db = duckdb.connect()
    for name in ("events", "orders", "part"):
        db.sql(f"CREATE VIEW {name} AS SELECT * FROM '{data}/{name}.parquet'")
    queries, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    for name in ("agg_pivot_methods", "compliance", "daily_ledger", "derive_prices", "max_bale", "pool_overhead", "pooled_cost_short", "rank_plans", "recursive_parse", "region_map", "region_summary"):
        df = queries[name](spark, data)
        assert "parquet" in df._jdf.queryExecution().executedPlan().toString().lower(), name
        cols = ", ".join(df.columns)
        key = lambda r: tuple(str(round(float(x), 3) + 0.0) if isinstance(x, float) else str(x) for x in r)
        got, want = sorted(map(tuple, df.collect()), key=key), sorted(db.sql(f"SELECT {cols} FROM ({sql[name]})").fetchall(), key=key)
        assert len(got) == len(want) > 0 and list(map(key, got)) == list(map(key, want)), name
        exact = sum(a != b for a, b in zip(got, want, strict=True))
        assert exact == 0, (name, exact)
