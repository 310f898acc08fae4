"""What the operators of this subpackage share: table access, Arrow helpers, materialisation, components."""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; the path may be in any store that Spark reads."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def utf8_list(column: pa.Array) -> list:
    """A string column as Python bytes (None stays None), without decoding."""
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def free_names(taken: Iterable[str], *names: str) -> list[str]:
    """names, each with underscores at its end until no column of taken has it (Spark ignores case)."""
    used = {t.lower() for t in taken}
    out = []
    for n in names:
        while n.lower() in used:
            n += "_"
        used.add(n.lower())
        out.append(n)
    return out


def places(n: int) -> list[str]:
    """Names of n columns by their places: inside a pass no name of a user's column can clash."""
    return [f"c{i}" for i in range(n)]


def placed(types: list[str]) -> str:
    """Schema text of columns named by their places."""
    return ", ".join(f"c{i} {t}" for i, t in enumerate(types))


def whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Sorted batches as tables that never cut a run of equal values of the first column."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        code = b.column(0).to_numpy(zero_copy_only=False)
        start = int(np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))[-1])
        if start:
            yield pa.Table.from_batches([*held, b.slice(0, start)]).combine_chunks()
            held = [b.slice(start)]
        elif held and last != code[0]:
            yield pa.Table.from_batches(held).combine_chunks()
            held = [b]
        else:
            held.append(b)
        last = code[-1]
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.

    Only in local mode, where all is one machine (tests), a folder of that machine serves instead.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return "/tmp/checkpoints"


_written: list[str] = []  # tables of this driver that are still there


def materialise(df: DataFrame) -> DataFrame:
    """Write df as a Parquet table to the shared folder and read it back.

    Lineage is cut, every executor can read the files, and unlike checkpoint() nothing is
    computed twice.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def delete(spark: SparkSession, path: str) -> None:
    to = spark._jvm.org.apache.hadoop.fs.Path(path)
    to.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(to, True)


def forget(df: DataFrame | None) -> None:
    """Delete a table of materialise() that nothing will read again."""
    path = getattr(df, "_written_to", None)
    if path in _written:
        _written.remove(path)
        delete(df.sparkSession, path)


def tables_written() -> int:
    """How many tables of materialise() there are; sweep() takes the number."""
    return len(_written)


def sweep(spark: SparkSession, since: int = 0) -> None:
    """Delete the tables of materialise() that came after the first `since`; results that read them must be written by then."""
    while len(_written) > since:
        delete(spark, _written.pop())


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Smallest reachable id of every vertex of an undirected edge list: (id long, component long).

    Alternates two star contractions. Both take minima by partial aggregation and then one
    join, so a vertex with very many neighbours never has its list gathered in one task, and
    AQE may split its join partition. Each round writes its state; rounds grow with
    the logarithm of the largest component. Self-loops and nulls are ignored; vertices without
    an edge do not appear.
    """
    e = edges.select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")).where("u > v").distinct()
    e = materialise(e)
    seen = None
    for _ in range(max_rounds):
        # large star: every larger neighbour points at the smallest of the neighbourhood
        both = e.select("u", "v").union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # small star: smaller neighbours point at the smallest one
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        old, e = e, materialise(large.join(least, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("x")).select("x.*").where("u > v").distinct())
        forget(old)
        state = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if seen == state:
            break
        seen = state
    else:
        raise RuntimeError("components did not settle")
    lows = e.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return e.select(F.col("u").alias("id"), F.col("v").alias("component")).union(lows)
