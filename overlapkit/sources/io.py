"""Readers and writers: given tables, CSV and other files, index tables."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> dict[str, DataFrame]:
    return {n: load_table(spark, sf_dir, n) for n in names}


def shared_path(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; in local mode one of the machine serves instead."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return "/tmp/checkpoints"


@contextmanager
def stored(df: DataFrame) -> Iterator[DataFrame]:
    """df as a table in the shared folder, made once and gone at the end; plans that read it do not hold the plan that made it."""
    spark = df.sparkSession
    path = f"{shared_path(spark)}/stored/{uuid.uuid4().hex}"
    df.write.parquet(path)
    try:
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def in_memory(df: DataFrame) -> Iterator[DataFrame]:
    """df made once and persisted, for what would be as large on disk as the input it came from; gone at the end, with the shuffle files of what read it."""
    df = df.persist()
    try:
        yield df
    finally:
        df.unpersist()
        released(df.sparkSession)


def released(spark: SparkSession) -> None:
    """What earlier jobs left on disk goes now: Spark drops shuffle files when the driver collects its garbage, which may be much later."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def read_files(spark: SparkSession, path: str, kind: str = "csv", schema=None, **options) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet files. CSV has a header; broken rows go to _corrupt_record where the schema has it."""
    reader = spark.read.format(kind)
    if kind == "csv":
        options = {"header": True, "mode": "PERMISSIVE", "enforceSchema": False} | options
    return (reader.schema(schema) if schema is not None else reader).options(**options).load(path)


def catalog(tables: dict[str, DataFrame]) -> DataFrame:
    """(table_name, column_name, dtype, n_rows, n_distinct) of every scalar column: one scan a table."""
    out = None
    for name, df in tables.items():
        cols = [(f.name, f.dataType.simpleString()) for f in df.schema.fields if not f.dataType.simpleString().startswith(("array", "map", "struct"))]
        agg = df.agg(F.count("*").alias("n_rows"), *[F.count_distinct(F.col(f"`{c}`")).alias(f"d{i}") for i, (c, _) in enumerate(cols)])
        one = agg.select(F.explode(F.array(*[F.struct(F.lit(name).alias("table_name"), F.lit(c).alias("column_name"), F.lit(t).alias("dtype"), F.col("n_rows"), F.col(f"d{i}").alias("n_distinct")) for i, (c, t) in enumerate(cols)])).alias("x")).select("x.*")
        out = one if out is None else out.unionByName(one)
    return out


def write_index(df: DataFrame, path: str, mode: str = "append", group: int = 16) -> None:
    """Slices partitioned by groups of positions, so that a query reads only the groups it needs."""
    df.withColumn("slice_group", F.floor(F.col("slice") / group).cast("int")).write.mode(mode).partitionBy("slice_group").parquet(path)


def read_index(spark: SparkSession, path: str, slices: tuple[int, int] | None = None, group: int = 16) -> DataFrame:
    """An index, or the positions from slices[0] to below slices[1] of it."""
    df = spark.read.parquet(path)
    if slices is None:
        return df
    lo, hi = slices
    return df.where(F.col("slice_group").between(lo // group, (hi - 1) // group) & (F.col("slice") >= lo) & (F.col("slice") < hi))
