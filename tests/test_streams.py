"""Streams against the same rows in one batch: live index, windows, late rows, sessions, drift, joins, repeats, deletions."""

import datetime as dt
import random

import numpy as np
from pyspark.sql import functions as F

from overlapkit.operators import sketches as K
from overlapkit.operators.slice_index import SliceIndex
from overlapkit.streaming import live

T0 = dt.datetime(2024, 1, 1)


def stream_of(spark, path, parts, schema):
    """A stream that gets one part a batch, in order."""
    import os
    import time

    for i, rows in enumerate(parts):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{path}/in")
        time.sleep(0.05)
        for f in os.listdir(f"{path}/in"):
            if f.endswith(".parquet") and not f.startswith("done"):
                os.rename(f"{path}/in/{f}", f"{path}/in/done{i}.parquet")
                os.utime(f"{path}/in/done{i}.parquet", (1e9 + i, 1e9 + i))
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")


def drain(df, path, mode="append"):
    """All rows that a stream puts out, in the order of batches."""
    out = []
    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/cp").foreachBatch(lambda b, i: out.append([r.asDict() for r in b.collect()])).trigger(availableNow=True).start()
    q.awaitTermination(120)
    progress = q.recentProgress
    assert q.exception() is None
    return out, progress


def test_live_index_equals_one_built_at_once(spark, tmp_path):
    rng = random.Random(1)
    rows = [(f"s{i}", str(v)) for i in range(12) for v in range(i * 20, i * 20 + 200)]
    rng.shuffle(rows)
    parts = [rows[:900], rows[900:1700] + rows[:50], rows[1700:]]
    s = stream_of(spark, str(tmp_path), parts, "set_id string, value string")
    q = s.writeStream.foreachBatch(live.index_into(str(tmp_path / "ix"), 64)).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(180)
    assert q.exception() is None
    index = live.read_live_index(spark, str(tmp_path / "ix"), 64)
    d = spark.createDataFrame(rows, "set_id string, value string")
    sigs = K.one_permutation(d, 64)
    key = lambda r: (r.set_id, r.slice, r.slice_hash)
    want = SliceIndex.create(64).slices_of(sigs.withColumn("card", F.lit(200))).collect()
    assert sorted(map(key, index.rows.collect())) == sorted(map(key, want))
    assert index.rows.where(F.abs(F.col("card") - 200) > 20).isEmpty()
    asked = live.ask(sigs.where("set_id = 's3'").withColumn("card", F.lit(200)), index, js_threshold=0.5).collect()
    assert {"s2", "s4"} <= {r.key for r in asked} and all(r.query == "s3" for r in asked)


def test_windows_accept_late_rows_until_the_watermark(spark, tmp_path):
    at = lambda h: T0 + dt.timedelta(hours=h)
    parts = [[(at(1), "a"), (at(2), "b")], [(at(26), "c"), (at(23.5), "late")], [(at(50), "d")], [(at(51), "d")], [(at(3), "too late")], [(at(80), "e")]]  # a watermark holds for rows from the second batch on
    s = stream_of(spark, str(tmp_path), parts, "ts timestamp, user string")
    w = live.windowed_domains(s, "ts", "user", watermark="4 hours")
    out, progress = drain(w.groupBy("set_id", F.window("ts", "1 day")).agg(F.collect_set("value").alias("v")).select("set_id", "v"), str(tmp_path))
    sets = {r["set_id"]: sorted(r["v"]) for batch in out for r in batch}
    assert sets["2024-01-01 00:00"] == ["a", "b", "late"] and sets["2024-01-02 00:00"] == ["c"]
    assert sum(op.get("numRowsDroppedByWatermark", 0) for p in progress for op in p["stateOperators"]) >= 1


def test_sliding_windows_and_sessions(spark, tmp_path):
    at = lambda m: T0 + dt.timedelta(minutes=m)
    rows = [(at(0), "a"), (at(10), "a"), (at(70), "a"), (at(5), "b"), (at(700), "z")]
    s = stream_of(spark, str(tmp_path), [rows, [(at(3000), "y")]], "ts timestamp, user string")
    out, _ = drain(live.session_domains(s, "ts", "user"), str(tmp_path))
    got = sorted((r["user"], r["n"]) for b in out for r in b)
    assert got == [("a", 1), ("a", 2), ("b", 1), ("z", 1)]
    batch = spark.createDataFrame(rows, "ts timestamp, user string")
    slid = live.windowed_domains(batch, "ts", "user", "1 hour", "30 minutes", None).where("value = 'b'").collect()
    assert sorted(r.set_id for r in slid) == ["2023-12-31 23:30", "2024-01-01 00:00"]


def test_drift_between_versions(spark, tmp_path):
    k = 16
    first, second = [("s", v * 7919 + 1) for v in range(200)], [("s", v) for v in range(30)]
    s = stream_of(spark, str(tmp_path), [first, second], "set_id string, h long")
    out, _ = drain(live.drift(s, k), str(tmp_path), "update")
    got = [(r["version"], r["js"]) for b in out for r in b]

    def minima(rows):
        m = np.full(k, -1)
        for _, h in rows:
            if m[h % k] < 0 or h // k < m[h % k]:
                m[h % k] = h // k
        return m

    a, b = minima(first), minima(first + second)
    assert got == [(1, 0.0), (2, float((a == b).mean()))] and 0 < got[1][1] < 1


def test_interval_join_of_two_streams(spark, tmp_path):
    at = lambda m: T0 + dt.timedelta(minutes=m)
    left = stream_of(spark, str(tmp_path / "l"), [[(1, at(0)), (2, at(30))]], "k int, ts timestamp")
    right = stream_of(spark, str(tmp_path / "r"), [[(1, at(59)), (1, at(61)), (2, at(20)), (2, at(30))]], "k int, ts timestamp")
    out, _ = drain(live.interval_join(left, right, "k", "ts").select("a.k", F.col("b.ts").alias("t")), str(tmp_path))
    assert sorted((r["k"], r["t"]) for b in out for r in b) == [(1, at(59)), (2, at(30))]


def test_repeats_within_the_watermark_go_once(spark, tmp_path):
    parts = [[(1, T0), (1, T0), (2, T0)], [(1, T0 + dt.timedelta(minutes=5)), (3, T0)]]
    out, _ = drain(live.deduplicated(stream_of(spark, str(tmp_path), parts, "k int, ts timestamp"), ["k"], "ts"), str(tmp_path))
    assert sorted(r["k"] for b in out for r in b) == [1, 2, 3]


def test_deletion_merges_the_parts_that_remain(spark):
    d = spark.range(600).select(F.lit("s").alias("set_id"), F.col("id").cast("string").alias("value"), (F.col("id") % 3).alias("part"))
    parts = [K.bucket_minima(d.where(F.col("part") == i), 32) for i in range(3)]
    key = lambda df: sorted(map(tuple, df.select("set_id", "bucket", "val").collect()))
    assert key(live.without_part([parts[0], parts[2]], 32)) == key(K.bucket_minima(d.where("part <> 1"), 32))
