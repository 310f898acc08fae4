"""Live sketches over Structured Streaming.

Bucket minima are commutative, associative and idempotent under merging, so late, repeated and
reordered rows give the same sketch as one batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from overlapkit.functions.hashing import base_hash
from overlapkit.operators.related import related
from overlapkit.operators.sketches import assemble, densify
from overlapkit.operators.slice_index import SliceIndex


def live_minima(stream: DataFrame, k: int = 64, family: str = "native") -> DataFrame:
    """(set_id, bucket, val) of a stream of (set_id, value); write in update or complete mode."""
    h = stream.select("set_id", base_hash(F.col("value"), family).alias("h"))
    return h.groupBy("set_id", F.pmod("h", F.lit(k)).cast("int").alias("bucket")).agg(F.min(F.expr(f"h div {k}")).alias("val"))


def windowed_domains(stream: DataFrame, ts: str, value: str, length: str = "1 day", slide: str | None = None, watermark: str | None = "1 hour") -> DataFrame:
    """One set for each window; rows later than the watermark are dropped by Spark and counted in its progress."""
    s = stream.withWatermark(ts, watermark) if watermark else stream
    w = F.window(F.col(ts), length, slide) if slide else F.window(F.col(ts), length)
    return s.where(F.col(value).isNotNull()).select(w.alias("w"), F.col(value).cast("string").alias("value"), ts).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("set_id"), "value", ts)


def session_domains(stream: DataFrame, ts: str, user: str, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    """(user, start, n) of sessions."""
    return stream.withWatermark(ts, watermark).groupBy(user, F.session_window(ts, gap).alias("s")).agg(F.count("*").alias("n")).select(user, F.col("s.start").alias("start"), "n")


def upsert_into(path: str, k: int = 64, family: str = "native"):
    """A foreachBatch function that adds a batch's minima as a new version; replays change nothing."""

    def write(batch: DataFrame, batch_id: int) -> None:
        live_minima(batch, k, family).write.mode("overwrite").parquet(f"{path}/version={batch_id}")

    return write


def read_versions(spark, path: str) -> DataFrame:
    """Minima over all versions: the current raw sketch."""
    return spark.read.parquet(path).groupBy("set_id", "bucket").agg(F.min("val").alias("val"))


def _fused_minima(domains: DataFrame, k: int, family: str) -> DataFrame:
    """(set_id, bucket, val, hll): minima and a cardinality state of each bucket, from one pass."""
    h = domains.select("set_id", base_hash(F.col("value"), family).alias("h"))
    return h.groupBy("set_id", F.pmod("h", F.lit(k)).cast("int").alias("bucket")).agg(F.min(F.expr(f"h div {k}")).alias("val"), F.hll_sketch_agg("h", 8).alias("hll"))


def index_into(path: str, k: int = 64, step: float = 0.05, family: str = "native"):
    """A foreachBatch function that keeps a slice index of a stream of (set_id, value).

    A batch adds its minima as a version; the sets it touches are merged over all versions, densified
    and cut again, and their slices are written under the same version. Replays write the same.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        _fused_minima(batch, k, family).write.mode("overwrite").parquet(f"{path}/minima/version={batch_id}")
        touched = batch.select("set_id").distinct()
        known = spark.read.parquet(f"{path}/minima").where(F.col("version") <= batch_id).join(touched, "set_id", "left_semi")
        merged = known.groupBy("set_id", "bucket").agg(F.min("val").alias("val"), F.hll_union_agg("hll").alias("hll"))
        card = merged.groupBy("set_id").agg(F.sum(F.hll_sketch_estimate("hll")).alias("card"))
        sigs = assemble(merged, k).select("set_id", densify("raw_sig", k).alias("sig")).join(card, "set_id")
        SliceIndex.create(k, step, family=family).slices_of(sigs).write.mode("overwrite").parquet(f"{path}/slices/version={batch_id}")

    return write


def read_live_index(spark, path: str, k: int = 64, step: float = 0.05, family: str = "native") -> SliceIndex:
    """The index that index_into() keeps: of each set the slices of its latest version."""
    rows = spark.read.parquet(f"{path}/slices")
    last = rows.groupBy("set_id").agg(F.max("version").alias("version"))
    index = SliceIndex.create(k, step, family=family)
    return SliceIndex(index.grid, family, rows.join(last, ["set_id", "version"], "left_semi").drop("version"))


def ask(stream_sigs: DataFrame, index: SliceIndex, **options) -> DataFrame:
    """Incoming signatures (set_id, card, sig) against a stored index, inside foreachBatch."""
    return related(stream_sigs, index, **options)


def deduplicated(stream: DataFrame, keys: list[str], ts: str, watermark: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, watermark).dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """Rows of right at most `within` after a row of left with the same key, of two streams."""
    a, b = left.withWatermark(ts, watermark).alias("a"), right.withWatermark(ts, watermark).alias("b")
    return a.join(b, F.expr(f"a.{key} = b.{key} and b.{ts} >= a.{ts} and b.{ts} <= a.{ts} + interval {within}"))


def drift(stream: DataFrame, k: int = 64) -> DataFrame:
    """(set_id, version, js): similarity of each set's sketch to that before its latest rows.

    stream has (set_id, h): hashed values. State is one raw sketch of k numbers a set.
    """

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        old = np.array(state.get[0] if state.exists else [-1] * k, np.int64)
        version = (state.get[1] if state.exists else 0) + 1
        new = old.copy()
        for f in frames:
            h = f["h"].to_numpy()
            for b, v in zip(h % k, h // k):
                if new[b] < 0 or v < new[b]:
                    new[b] = v
        both = (new >= 0) | (old >= 0)
        js = float((new == old)[both].mean()) if both.any() else 1.0
        state.update(([int(x) for x in new], version))
        yield pd.DataFrame({"set_id": [key[0]], "version": [version], "js": [js]})

    return stream.groupBy("set_id").applyInPandasWithState(update, "set_id string, version int, js double", "sketch array<bigint>, version int", "update", GroupStateTimeout.NoTimeout)


def without_part(parts: list[DataFrame], k: int) -> DataFrame:
    """Raw sketches merged from those of the parts that remain: minima cannot forget, so deletion
    keeps sketches for each partition and merges the others again."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("set_id", "bucket").agg(F.min("val").alias("val"))
