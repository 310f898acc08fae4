"""Sets of values: one row (set_id, value) for each member, from columns, groups of rows or texts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from overlapkit.functions.canon import canon, is_scalar, leaf_columns
from overlapkit.functions.hashing import base_hash
from overlapkit.operators.baselines import short
from overlapkit.operators.packed import packed
from overlapkit.sources.io import TABLES, load_tables

GROUP = 8  # columns read together; one of doubles, whose strings need more code, counts as three


def _members(df: DataFrame) -> DataFrame:
    return df.where(F.col("value").isNotNull())


def extract_domains(tables: dict[str, DataFrame], columns: set[str] | None = None, include_types: tuple[type, ...] | None = None) -> DataFrame:
    """Every scalar column of every table as a set named table.column; a narrow pass over each table.

    A wide table is read in a few groups of columns, each once: the code for all columns of a row would be too long to be compiled.
    Arrays give a set of their elements, maps one of keys and one of values. Only the columns
    asked for are read. Rows repeat where the column repeats; sketches do not mind.
    """
    out = None
    for name, df in tables.items():
        groups: list[list] = []
        size = GROUP
        for path, dtype in leaf_columns(df.schema):
            set_id = f"{name}.{path}"
            if columns is not None and set_id not in columns or include_types is not None and not isinstance(dtype, include_types):
                continue
            col = F.col(".".join(f"`{p}`" for p in path.split(".")))
            if is_scalar(dtype):
                own = 3 if isinstance(dtype, (T.FloatType, T.DoubleType)) else 1
                if size + own > GROUP:
                    groups.append([])
                    size = 0
                groups[-1].append(F.struct(F.lit(set_id).alias("set_id"), canon(col, dtype).alias("value")))
                size += own
        for parts in groups:
            one = df.select(F.explode(F.array(*parts)).alias("x")).select("x.set_id", "x.value")
            out = one if out is None else out.union(one)
    if out is None:
        raise ValueError("no column is left")
    return _members(out)


def extract_nested(df: DataFrame, name: str) -> DataFrame:
    """Elements of array columns, keys and values of map columns, as sets."""
    out = None
    for f in df.schema.fields:
        c, t = F.col(f"`{f.name}`"), f.dataType
        found = []
        if isinstance(t, T.ArrayType) and is_scalar(t.elementType):
            found.append((f"{name}.{f.name}[]", F.explode(c), t.elementType))
        elif isinstance(t, T.MapType):
            found += [(f"{name}.{f.name}.keys", F.explode(F.map_keys(c)), t.keyType), (f"{name}.{f.name}.values", F.explode(F.map_values(c)), t.valueType)]
        for set_id, each, dtype in found:
            one = df.select(F.lit(set_id).alias("set_id"), each.alias("v")).select("set_id", canon(F.col("v"), dtype).alias("value"))
            out = one if out is None else out.union(one)
    return _members(out)


def extract_grouped(df: DataFrame, key: str, value: str, prefix: str = "") -> DataFrame:
    """One set for each value of key: the values of another column."""
    return _members(df.where(F.col(key).isNotNull()).select(F.concat(F.lit(prefix), canon(F.col(key), df.schema[key].dataType)).alias("set_id"), canon(F.col(value), df.schema[value].dataType).alias("value")))


def gram_list(df: DataFrame, id_col: str, text_col: str, w: int = 3, unit: str = "word", prefix: str = "") -> DataFrame:
    """(set_id, grams): overlapping n-grams of w words or characters of each text, lower-cased; shorter texts have none."""
    text = F.lower(F.col(text_col))
    parts = F.filter(F.split(text, "[ \t\n\r\x0b\x0c]+"), lambda x: x != "") if unit == "word" else F.filter(F.split(text, ""), lambda x: x != "")
    cut = lambda p: F.when(F.size(p) >= w, F.transform(F.sequence(F.lit(1), F.size(p) - w + 1), lambda i: F.array_join(F.slice(p, i, F.lit(w)), " " if unit == "word" else ""))).otherwise(F.array().cast("array<string>"))
    grams = F.element_at(F.transform(F.array(parts), cut), 1)  # bound as p, else the parts would be made again for each gram
    return df.select(F.concat(F.lit(prefix), F.col(id_col).cast("string")).alias("set_id"), grams.alias("grams"))


def shingle(df: DataFrame, id_col: str, text_col: str, w: int = 3, unit: str = "word", prefix: str = "") -> DataFrame:
    """(set_id, value): the grams of gram_list one by one."""
    return gram_list(df, id_col, text_col, w, unit, prefix).select("set_id", F.explode("grams").alias("value"))


def held(domains: DataFrame, family: str = "native") -> DataFrame:
    """(set_id, value, h_<family>): every value of a set once, with its hash, to be persisted where a collection is read many times.

    Sketches take the hash instead of making it again. Long values are held as their digests (baselines.short).
    """
    value, long = F.col("value"), F.octet_length("value") > 64
    once = domains.select("set_id", short(value).alias("value"), F.when(long, base_hash(value, family)).alias("long")).distinct()
    return once.select("set_id", "value", F.coalesce("long", base_hash(value, family)).alias(f"h_{family}"))


def prune_domains(sigs: DataFrame, min_card: int = 0, max_card: int | None = None) -> DataFrame:
    """Optional filter of sets by size; loses real matches, so nothing uses it by default."""
    out = sigs.where(F.col("card") >= min_card)
    return out if max_card is None else out.where(F.col("card") <= max_card)


# Collections of sets on the given tables.


def columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_domains(load_tables(spark, sf_dir, TABLES))


def doc_grams(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    return shingle(load_tables(spark, sf_dir, ("documents",))["documents"], "doc_id", "text", w, prefix="d")


def doc_sets(spark: SparkSession, sf_dir: str, w: int = 3, family: str = "native") -> DataFrame:
    """The sets of doc_grams, packed: one row each."""
    return packed(load_tables(spark, sf_dir, ("documents",))["documents"], "doc_id", "text", w, "d", family)


def bench_grams(spark: SparkSession, sf_dir: str, w: int = 3) -> DataFrame:
    return shingle(load_tables(spark, sf_dir, ("benchmark",))["benchmark"], "item_id", "text", w, prefix="b")


def users_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load_tables(spark, sf_dir, ("events",))["events"].select(F.date_format("ts", "yyyy-MM-dd").alias("day"), "user_id")
    return extract_grouped(e, "day", "user_id")


def props_by_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_grouped(load_tables(spark, sf_dir, ("events",))["events"], "user_id", "props")


def parts_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A chain of sets: the parts of line items of at most q pieces, q from 1 to 50."""
    rows = load_tables(spark, sf_dir, ("lineitem",))["lineitem"].where("l_quantity <= 50 and l_partkey is not null").groupBy("l_partkey").agg(F.min("l_quantity").alias("least"))
    return rows.select(F.explode(F.sequence(F.greatest(F.ceil("least"), F.lit(1)).cast("int"), F.lit(50))).alias("q"), "l_partkey").select(F.lpad(F.col("q").cast("string"), 2, "0").alias("set_id"), F.col("l_partkey").cast("string").alias("value"))


def custs_by_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load_tables(spark, sf_dir, ("orders",))["orders"].select(F.date_format("o_orderdate", "yyyy-MM").alias("month"), "o_custkey")
    return extract_grouped(o, "month", "o_custkey")


def parts_by_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_grouped(load_tables(spark, sf_dir, ("lineitem",))["lineitem"], "l_suppkey", "l_partkey")


COLLECTIONS = {"columns": columns, "docs": doc_grams, "users_by_day": users_by_day, "props_by_user": props_by_user, "parts_nested": parts_nested, "custs_by_month": custs_by_month, "parts_by_supp": parts_by_supp}
