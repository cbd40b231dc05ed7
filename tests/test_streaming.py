"""Streams: idempotent batches, stateful chains, table functions."""

import numpy as np
from pyspark.sql import functions as F

from spanforest.functions.portable import register
from spanforest.graph import canonical_edges
from spanforest.operators.components import component_labels
from spanforest.streaming import incremental as inc

SF = "/root/testdata/sf0.001"


def test_stream_forest_equals_batch(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet").limit(400)
    src = str(tmp_path / "in")
    ev.repartition(3).write.parquet(src)
    f = inc.IncrementalForest(spark, str(tmp_path / "state"))
    q = inc.stream_events(spark, src).writeStream.foreachBatch(f.sink()).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    batches = q.lastProgress["batchId"] + 1
    whole = component_labels(canonical_edges(inc.prop_edges(ev), "a", "b", "event_id"))
    pairs = lambda df: sorted(map(tuple, df.select("id", "root").collect()))
    assert pairs(f.labels(batches - 1)) == pairs(whole)
    n, c = whole.count(), whole.select("root").distinct().count()
    assert f.tree(batches).count() == n - c
    f.add(canonical_edges(inc.prop_edges(ev.limit(0)), "a", "b", "event_id"), batches)  # an empty batch
    assert pairs(f.labels(batches)) == pairs(whole)


def test_user_chains_by_state(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet").limit(200)
    src = str(tmp_path / "in")
    ev.coalesce(1).write.parquet(src)
    q = inc.chain_edges(inc.stream_events(spark, src)).writeStream.format("memory").queryName("chains").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    users = ev.select("user_id").distinct().count()
    assert spark.table("chains").count() == 200 - users


def test_windowed_components_by_union_find(spark):
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    got = {(r.day, r.component): r.n for r in inc.windowed_components(e).collect()}
    rows = inc.prop_edges(e).select(F.unix_date(F.to_date("ts")).alias("d"), "a", "b").collect()
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for d, a, b in rows:
        x, y = root((d, a)), root((d, b))
        up[max(x, y)] = min(x, y)
    want = {}
    for v in list(up):
        r = root(v)
        want[r] = want.get(r, 0) + 1
    assert got == want


def test_sql_functions(spark):
    register(spark)
    spark.createDataFrame([(1, 2, 1, 0), (2, 3, 2, 0), (1, 3, 3, 0), (4, 5, 4, 1)], "src long, dst long, eid long, part int").createOrReplaceTempView("edges_t")
    assert spark.sql("SELECT * FROM local_forest(TABLE(edges_t) PARTITION BY part)").count() == 3
    assert spark.sql("SELECT forest_size(src, dst) AS n FROM edges_t").first().n == 3
    assert spark.sql("SELECT inverse_ackermann(100) AS a").first().a == 3
