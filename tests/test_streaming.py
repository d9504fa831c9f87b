"""Streams end in the same state as a batch over the same rows."""

import pandas as pd
from pyspark.sql import functions as F

from fwdshift.streaming import feed


def split(spark, tmp_path, parts=3):
    e = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    n = e.count()
    for i in range(parts):
        e.where(f"event_id >= {i * n // parts} and event_id < {(i + 1) * n // parts}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    return f"{tmp_path}/in", e.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("k", F.from_json("props", "k int").getField("k"))


def drain(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").start()
    q.processAllAvailable()
    q.stop()
    return df.sparkSession.table(name)


def same(a, b):
    return sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_churn_windows_and_flaps(spark, tmp_path):
    path, batch = split(spark, tmp_path)
    live = feed.events(spark, path, 1)
    assert same(drain(feed.hourly_churn(live), "churn", tmp_path, "complete"), feed.hourly_churn(batch))
    assert same(drain(feed.hourly_churn(live, slide="15 minutes"), "slide", tmp_path, "complete"), feed.hourly_churn(batch, slide="15 minutes"))
    assert same(drain(feed.flaps(live), "flaps", tmp_path, "complete"), feed.flaps(batch))


def test_state_joins_and_batches(spark, tmp_path):
    path, batch = split(spark, tmp_path)
    live = feed.events(spark, path, 1)
    got = drain(feed.latest_routes(live), "latest", tmp_path, "append").groupBy("entity", "kind").agg(F.sum("diff").alias("n")).where("n <> 0")
    pdf = batch.select("event_id", "user_id", "event_type").toPandas().sort_values("event_id")
    kinds = pdf.event_type.map({"click": "up", "purchase": "changed", "error": "down"})
    last = pd.DataFrame({"u": pdf.user_id, "k": kinds}).dropna().groupby("u").k.last()
    assert sorted((r["entity"], r["kind"], r["n"]) for r in got.collect()) == sorted((u, k, 1) for u, k in last.items())
    pairs = drain(feed.withdraw_then_announce(live, feed.events(spark, path, 1), "12 hours"), "pairs", tmp_path)
    assert same(pairs, feed.withdraw_then_announce(batch, batch, "12 hours"))
    top = spark.range(1, 51).withColumnRenamed("id", "scenario").withColumn("a", F.col("scenario") * 2)
    assert drain(feed.enriched(live, top), "rich", tmp_path).where("a is null").count() == 0
    assert drain(feed.deduplicated(live), "dedup", tmp_path).count() <= batch.count()
    seen = []
    q = feed.run(live, lambda df, i: seen.append((i, df.count())), f"{tmp_path}/ck")
    q.awaitTermination()
    assert sum(n for _, n in seen) == batch.count()
