"""Streaming, SQL functions, entry point and oracle equality on the smallest tables."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from farspread.functions.sql import register
from farspread.sources.tables import load
from farspread.sources.views import points
from farspread.operators import baselines
from farspread.streaming.windows import doubling, read_latest, save_latest, stream_coreset, windowed_features

DATA = "/root/testdata/sf0.001"


def test_sql_surface(spark):
    register(spark)
    row = spark.sql("SELECT fs_l1(array(1L, 5L), array(4L, 1L)) AS a, fs_l2(array(0.0D, 3.0D), array(4.0D, 0.0D)) AS b, fs_jaccard(array(1L, 2L), array(2L, 3L)) AS c").first()
    assert row["a"] == 7 and math.isclose(row["b"], 5) and math.isclose(row["c"], 2 / 3)
    points(spark, DATA, "customer_bal", store=False).df.createOrReplaceTempView("fs_points")
    got = spark.sql("SELECT * FROM fs_farthest_first(TABLE(SELECT shard, id, coord FROM fs_points) PARTITION BY (shard), 3)")
    from farspread.operators.coreset import shard_coreset

    want = shard_coreset(points(spark, DATA, "customer_bal", store=False), 3).select("shard", "rank", "id", "ins")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_stream_equals_batch(spark, tmp_path):
    source = str(tmp_path / "in")
    events = load(spark, DATA, "events")
    events.repartition(3).write.parquet(source)
    stream = spark.readStream.schema(events.schema).parquet(source)
    q = windowed_features(stream).writeStream.format("memory").queryName("feat").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c1")).start()
    q.awaitTermination(120)
    batch = windowed_features(events)
    key = lambda df: sorted((r["start"], r["event_type"], r["n"], r["cents"]) for r in df.collect())
    assert key(spark.table("feat")) == key(batch)


def test_stream_coreset(spark, tmp_path):
    source = str(tmp_path / "in")
    rows = load(spark, DATA, "events").select(F.to_timestamp(F.col("ts").cast("string")).alias("at"), (F.col("event_id") % 2).cast("int").alias("shard"), F.col("event_id").alias("id"), F.floor(F.col("value") * 100).cast("bigint").alias("coord"))
    rows.repartition(1).write.parquet(source)
    stream = spark.readStream.schema(rows.schema).parquet(source)
    out = str(tmp_path / "out")
    q = stream_coreset(stream, 3).writeStream.outputMode("update").foreachBatch(save_latest(out)).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c2")).start()
    q.awaitTermination(120)
    got = read_latest(spark, out)
    for g in rows.withColumn("start_us", F.unix_micros(F.window("at", "1 day")["start"])).groupBy("start_us", "shard").agg(F.collect_list("coord").alias("xs")).collect():
        own = got.where((F.col("start_us") == g["start_us"]) & (F.col("shard") == g["shard"])).collect()
        cover = max(min(abs(x - r["coord"]) for r in own) for x in g["xs"])
        assert cover <= 2 * own[0]["reach"] and cover <= 8 * baselines.line_kcenter(np.array(g["xs"]), 3)
        if len(own) > 5:
            break
    groups = got.groupBy("start_us", "shard").agg(F.max("rank").alias("k")).collect()
    assert len(groups) > 20 and all(1 <= g["k"] <= 3 for g in groups)


def test_doubling_keeps_its_factor():
    from farspread.functions.metrics import METRICS

    rng = np.random.default_rng(3)
    for trial in range(20):
        x = rng.integers(0, [20, 5000][trial % 2], 200)
        centers, reach = [], 0
        for lo in range(0, 200, 7):
            centers, reach = doubling(np.arange(lo, min(lo + 7, 200)), x[lo : lo + 7], centers, reach, 4, METRICS["abs1d"])
        cover = max(min(abs(int(v) - c) for _, c in centers) for v in x)
        assert len(centers) <= 4 and cover <= 2 * reach and cover <= 8 * baselines.line_kcenter(x, 4)


def _duck(folder):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    return con


FAST = ["ff_customer_k8", "shard_coreset_customer", "merge_coreset_customer", "diversity_two_round_customer", "ksupplier_start", "threshold_edges_band_customer", "approx_degrees_customer", "local_max_nested", "assignment_customer", "nearest_supplier", "nearest_supplier_asof", "tree_merge_customer", "kbmis_round1_customer", "biased_samples_stratified", "interval_join_events", "greedy_mis_supplier", "view_lineitem", "event_windows_batch"]


@pytest.mark.parametrize("name", FAST)
def test_oracles(spark, name):
    import __spark_entry__

    df = __spark_entry__.queries()[name](spark, DATA)
    cols = sorted(df.columns)
    con = _duck(DATA)
    want = con.sql(f"SELECT {', '.join(cols)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    assert sorted(map(repr, (tuple(r) for r in df.select(*cols).collect()))) == sorted(map(repr, want))


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
