"""Relational operators around the methods, one registered query each, with SQL that checks it."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from overlapkit.functions.canon import canon
from overlapkit.operators import sketches as K
from overlapkit.operators.tiles import all_overlaps
from overlapkit.sources.io import TABLES, catalog, load_table, load_tables, read_files, read_index, shared_path, write_index
from overlapkit.sqltext import H60, SCALARS, canon_sql
from overlapkit.workloads import query


def scratch(spark, name: str) -> str:
    """A folder of its own in the shared folder of the session."""
    return f"{shared_path(spark)}/{name}/{uuid.uuid4().hex}"


@query(" union all ".join(f"select '{c}' as column_name, count(*) as n_rows, count(*) - count({c}) as n_null, count(distinct {c}) as n_distinct, min(length({c}::varchar)) as shortest from customer" for c in ("c_custkey", "c_name", "c_nationkey", "c_mktsegment")))
def scan_profile(spark, sf) -> DataFrame:
    c = load_table(spark, sf, "customer")
    cols = ("c_custkey", "c_name", "c_nationkey", "c_mktsegment")
    one = c.agg(F.count("*").alias("n"), *[x for i, k in enumerate(cols) for x in (F.count(k).alias(f"v{i}"), F.count_distinct(k).alias(f"d{i}"), F.min(F.length(F.col(k).cast("string"))).alias(f"s{i}"))])
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("column_name"), F.col("n").alias("n_rows"), (F.col("n") - F.col(f"v{i}")).alias("n_null"), F.col(f"d{i}").alias("n_distinct"), F.col(f"s{i}").alias("shortest")) for i, k in enumerate(cols)])).alias("x")).select("x.*")


@query("select n_nationkey, n_name, n_regionkey from nation")
def csv_roundtrip(spark, sf):
    n = load_table(spark, sf, "nation")
    path = scratch(spark, "csv")
    n.write.option("header", True).csv(path)
    return read_files(spark, path, "csv", n.schema)


@query("select event_type, (props->>'k')::int as k, count(*) as n from events where props is not null group by 1, 2")
def json_props(spark, sf):
    e = load_table(spark, sf, "events").where("props is not null")
    return e.select("event_type", F.from_json("props", "k int").k.alias("k")).groupBy("event_type", "k").agg(F.count("*").alias("n"))


@query(" union all ".join(f"select '{t}' as table_name, '{c}' as column_name, count(*) as n_rows, count(distinct {c}) as n_distinct from {t}" for t, cols in SCALARS.items() for c in (x.split(":")[0] for x in cols.split())))
def catalog_columns(spark, sf):
    return catalog(load_tables(spark, sf, TABLES)).drop("dtype")


@query(f"with h as (select distinct {H60.format('o_custkey::varchar')} as h from orders) select h % 64 as slice, min(h // 64)::varchar as slice_hash from h where h % 64 between 16 and 31 group by 1")
def slices_roundtrip(spark, sf):
    """Slices written by groups of positions and read back with a partition filter."""
    d = load_table(spark, sf, "orders").select(F.lit("o_custkey").alias("set_id"), F.col("o_custkey").cast("string").alias("value"))
    s = K.bucket_minima(d, 64, "portable").select("set_id", F.col("bucket").alias("slice"), F.col("val").cast("string").alias("slice_hash"))
    path = scratch(spark, "slices")
    write_index(s, path)
    return read_index(spark, path, (16, 32)).select("slice", "slice_hash")


PART = ("p_partkey:i", "p_name:s", "p_size:i", "p_retailprice:d")


@query("select " + ", ".join(f"{canon_sql(c, k)} as {c}" for c, k in (x.split(":") for x in PART)) + " from part")
def project_canon(spark, sf):
    p = load_table(spark, sf, "part")
    return p.select(*[canon(F.col(c), p.schema[c].dataType).alias(c) for c, _ in (x.split(":") for x in PART)])


@query("select o_orderkey, case when o_totalprice > 200000 then 'large' when o_totalprice > 50000 then 'middle' else 'small' end as size_class from orders where o_orderpriority in ('1-URGENT', '2-HIGH') and o_orderstatus like '%O%' and o_totalprice between 1000 and 400000 and o_orderstatus is not distinct from 'O'")
def filter_predicates(spark, sf):
    o = load_table(spark, sf, "orders")
    o = o.where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderstatus").like("%O%") & F.col("o_totalprice").between(1000, 400000) & F.col("o_orderstatus").eqNullSafe("O"))
    return o.select("o_orderkey", F.when(F.col("o_totalprice") > 200000, "large").when(F.col("o_totalprice") > 50000, "middle").otherwise("small").alias("size_class"))


@query("select distinct l_returnflag, l_linestatus from lineitem")
def distinct_values(spark, sf):
    return load_table(spark, sf, "lineitem").select("l_returnflag", "l_linestatus").distinct()


@query("select c_mktsegment, count(*) as n_orders from orders join customer on o_custkey = c_custkey group by 1")
def join_inner(spark, sf):
    o, c = load_table(spark, sf, "orders"), load_table(spark, sf, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n_orders"))


@query("select case when a.k is null then 'fp' when b.k is null then 'fn' else 'tp' end as kind, count(*) as n from (select distinct o_custkey as k from orders where o_custkey % 3 <> 0) a full join (select c_custkey as k from customer where c_custkey % 2 = 0) b on a.k = b.k group by 1")
def join_outer(spark, sf):
    a = load_table(spark, sf, "orders").where("o_custkey % 3 <> 0").select(F.col("o_custkey").alias("k")).distinct()
    b = load_table(spark, sf, "customer").where("c_custkey % 2 = 0").select(F.col("c_custkey").alias("k"))
    j = a.alias("a").join(b.alias("b"), F.col("a.k") == F.col("b.k"), "full_outer")
    return j.groupBy(F.when(F.col("a.k").isNull(), "fp").when(F.col("b.k").isNull(), "fn").otherwise("tp").alias("kind")).agg(F.count("*").alias("n"))


@query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey)")
def join_semi(spark, sf):
    return load_table(spark, sf, "customer").join(load_table(spark, sf, "orders"), F.expr("o_custkey = c_custkey"), "left_semi").select("c_custkey")


@query("select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")
def join_anti(spark, sf):
    return load_table(spark, sf, "orders").join(load_table(spark, sf, "lineitem"), F.expr("o_orderkey = l_orderkey"), "left_anti").select("o_orderkey")


@query("select n_name, r_name from nation, region where n_regionkey <> r_regionkey and n_name < r_name")
def join_cross_theta(spark, sf):
    return load_table(spark, sf, "nation").join(F.broadcast(load_table(spark, sf, "region")), F.expr("n_regionkey <> r_regionkey and n_name < r_name")).select("n_name", "r_name")  # fixed small tables


@query("with c as (select l_suppkey, count(distinct l_partkey) as card from lineitem group by 1) select l_suppkey, card, card // 100 as part from c")
def join_range(spark, sf):
    """Cardinalities into size parts [lo, hi): a range join through bins."""
    card = load_table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("card")).withColumn("bin", F.floor(F.col("card") / 500))
    parts = spark.range(0, 1000).select(F.col("id").alias("part"), (F.col("id") * 100).alias("lo"), (F.col("id") * 100 + 100).alias("hi")).withColumn("bin", F.floor(F.col("lo") / 500))
    return card.join(parts, "bin").where("card >= lo and card < hi").select("l_suppkey", "card", "part")


@query("select a.s_suppkey as a, b.s_suppkey as b from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")
def join_self(spark, sf):
    s = load_table(spark, sf, "supplier").select("s_suppkey", "s_nationkey")
    return s.alias("a").join(s.alias("b"), F.expr("a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b"))


@query("select p.event_id, max_by(c.event_id, (c.ts, c.event_id)) as click_id from (select * from events where event_type = 'purchase') p join (select * from events where event_type = 'click') c on c.user_id = p.user_id and c.ts <= p.ts group by 1")
def join_asof(spark, sf):
    """Each purchase with the last click before it: one window over the union, no range join."""
    e = load_table(spark, sf, "events").where("event_type in ('purchase', 'click')")
    w = W.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id").rowsBetween(W.unboundedPreceding, 0)
    x = e.withColumn("click_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w))
    return x.where("event_type = 'purchase' and click_id is not null").select("event_id", "click_id")


@query("select c.event_id as click_id, p.event_id as purchase_id from events c join events p on c.user_id = p.user_id and c.event_type = 'click' and p.event_type = 'purchase' and p.ts >= c.ts and p.ts <= c.ts + interval 1 hour")
def join_interval(spark, sf):
    e = load_table(spark, sf, "events")
    c, p = e.where("event_type = 'click'").alias("c"), e.where("event_type = 'purchase'").alias("p")
    return c.join(p, F.expr("c.user_id = p.user_id and p.ts >= c.ts and p.ts <= c.ts + interval 1 hour")).select(F.col("c.event_id").alias("click_id"), F.col("p.event_id").alias("purchase_id"))


@query("select o_custkey, o_orderkey, n from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as n from orders) where n <= 3")
def join_lateral(spark, sf):
    """Three largest orders of each customer (per-group top-k)."""
    w = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return load_table(spark, sf, "orders").withColumn("n", F.row_number().over(w)).where("n <= 3").select("o_custkey", "o_orderkey", "n")


@query(f"select h % 64 as bucket, min(h // 64) as val from (select {H60.format('o_custkey::varchar')} as h from orders) group by 1")
def agg_hash(spark, sf):
    return K.bucket_minima(load_table(spark, sf, "orders").select(F.lit("x").alias("set_id"), F.col("o_custkey").cast("string").alias("value")), 64, "portable").select("bucket", "val")


@query("select l_suppkey, count(distinct l_partkey) as parts from lineitem group by 1")
def agg_distinct(spark, sf):
    return load_table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@query("select l_suppkey, true as close from lineitem group by 1")
def agg_approx(spark, sf):
    g = load_table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.02).alias("e"))
    return g.select("l_suppkey", (F.abs(F.col("e") - F.col("n")) <= F.greatest(F.lit(1.0), 0.1 * F.col("n"))).alias("close"))


@query("select o_custkey, bit_or(1::bigint << (o_orderkey % 60)::int) as bits from orders group by 1")
def agg_bitset(spark, sf):
    return load_table(spark, sf, "orders").groupBy("o_custkey").agg(F.bit_or(F.expr("shiftleft(1L, cast(o_orderkey % 60 as int))")).alias("bits"))


def _grouping(kind: str) -> str:
    return f"select o_orderstatus, o_orderpriority, count(*) as n, grouping(o_orderstatus) * 2 + grouping(o_orderpriority) as gid from orders group by {kind}"


@query(_grouping("rollup (o_orderstatus, o_orderpriority)"))
def agg_rollup(spark, sf):
    return load_table(spark, sf, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query(_grouping("cube (o_orderstatus, o_orderpriority)"))
def agg_cube(spark, sf):
    return load_table(spark, sf, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query(_grouping("grouping sets ((o_orderstatus), (o_orderpriority), ())"))
def agg_grouping_sets(spark, sf):
    o = load_table(spark, sf, "orders")
    return o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query("select user_id, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'purchase') as purchase from events where user_id is not null group by 1")
def agg_pivot(spark, sf):
    e = load_table(spark, sf, "events").where("user_id is not null")
    return e.groupBy("user_id").pivot("event_type", ["click", "purchase"]).count().na.fill(0, ["click", "purchase"])


@query("select p_partkey, 'p_size' as name, p_size::double as value from part union all select p_partkey, 'p_retailprice', p_retailprice from part")
def agg_unpivot(spark, sf):
    p = load_table(spark, sf, "part").select("p_partkey", F.col("p_size").cast("double").alias("p_size"), "p_retailprice")
    return p.unpivot("p_partkey", ["p_size", "p_retailprice"], "name", "value")


@query("select l_returnflag, count(*) filter (where l_quantity > 25) as large, count(*) filter (where l_discount = 0) as undiscounted from lineitem group by 1")
def agg_conditional(spark, sf):
    return load_table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 25).alias("large"), F.count_if(F.col("l_discount") == 0).alias("undiscounted"))


@query("select round(quantile_cont(n, 0.25), 6) as p25, round(quantile_cont(n, 0.5), 6) as p50, round(quantile_cont(n, 0.75), 6) as p75 from (select count(distinct l_partkey) as n from lineitem group by l_suppkey)")
def agg_percentile(spark, sf):
    n = load_table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("n"))
    return n.agg(*[F.round(F.percentile("n", q), 6).alias(a) for q, a in ((0.25, "p25"), (0.5, "p50"), (0.75, "p75"))])


@query("select l_suppkey, count(distinct l_partkey) as parts from lineitem group by 1 having count(distinct l_partkey) > 500")
def agg_having(spark, sf):
    return agg_distinct(spark, sf).where("parts > 500")


@query("select c_custkey, row_number() over w as rn, rank() over w as rk, dense_rank() over (partition by c_nationkey order by c_mktsegment) as dr from customer window w as (partition by c_nationkey order by c_acctbal desc, c_custkey)")
def win_rank(spark, sf):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load_table(spark, sf, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(W.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("dr"))


@query("select s_suppkey, ntile(8) over w as part, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from supplier window w as (order by s_acctbal, s_suppkey)")
def win_ntile(spark, sf):
    w = W.orderBy("s_acctbal", "s_suppkey")
    return load_table(spark, sf, "supplier").select("s_suppkey", F.ntile(8).over(w).alias("part"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("select i / 50 as delta, coalesce(lead(i) over (order by i) / 50, 1.0) as upper_bound, lag(i) over (order by i) / 50 as lower_bound from (select distinct l_quantity as i from lineitem where l_quantity is not null)")
def win_lag_lead(spark, sf):
    """The quantities that are sold, as shares of 50, with the next and the last one: thresholds of the nested chain."""
    w = W.orderBy("i")  # distinct quantities are few
    i = load_table(spark, sf, "lineitem").where("l_quantity is not null").select(F.col("l_quantity").alias("i")).distinct()
    return i.select((F.col("i") / 50).alias("delta"), F.coalesce(F.lead("i").over(w) / 50, F.lit(1.0)).alias("upper_bound"), (F.lag("i").over(w) / 50).alias("lower_bound"))


@query(f"with raw as (select h % 64 as bucket, min(h // 64) as val from (select {H60.format('n_nationkey::varchar')} as h from nation) group by 1) select p as pos, (select arg_min(val, (bucket - p + 64) % 64) from raw) as val from (select unnest(range(64)) as p)")
def win_fill(spark, sf):
    """Nearest filled bucket to the right, over the buckets twice around."""
    raw = K.bucket_minima(load_table(spark, sf, "nation").select(F.lit("x").alias("set_id"), F.col("n_nationkey").cast("string").alias("value")), 64, "portable")
    twice = spark.range(128).select(F.col("id").alias("place"), (F.col("id") % 64).cast("int").alias("bucket")).join(raw.select("bucket", "val"), "bucket", "left")
    w = W.orderBy("place").rowsBetween(0, W.unboundedFollowing)
    return twice.withColumn("v", F.first("val", ignorenulls=True).over(w)).where("place < 64").select(F.col("place").alias("pos"), F.col("v").alias("val"))


@query("select event_id, count(*) over (partition by user_id order by ts, event_id rows between 3 preceding and current row) as by_rows, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as by_range from events")
def win_frames(spark, sf):
    e = load_table(spark, sf, "events").withColumn("us", F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), F.col("ts")))
    return e.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)).alias("by_rows"), F.count("*").over(W.partitionBy("user_id").orderBy("us").rangeBetween(-3600000000, 0)).alias("by_range"))


@query("select m, sum(n) over (order by m) as total from (select m, count(*) as n from (select o_custkey, min(strftime(o_orderdate, '%Y-%m')) as m from orders group by 1) group by 1)")
def win_running(spark, sf):
    """Customers seen so far, by month of their first order."""
    first = load_table(spark, sf, "orders").groupBy("o_custkey").agg(F.min(F.date_format("o_orderdate", "yyyy-MM")).alias("m")).groupBy("m").agg(F.count("*").alias("n"))
    return first.select("m", F.sum("n").over(W.orderBy("m")).alias("total"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def sort_topk(spark, sf):
    return load_table(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


def _keys(spark, sf):
    return load_table(spark, sf, "customer").select(F.col("c_nationkey").alias("k")), load_table(spark, sf, "supplier").select(F.col("s_nationkey").alias("k"))


@query("select c_nationkey as k from customer union select s_nationkey from supplier")
def set_union(spark, sf):
    a, b = _keys(spark, sf)
    return a.union(b).distinct()


@query("select c_nationkey as k from customer intersect select s_nationkey from supplier")
def set_intersect(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersect(b)


@query("select k, count(*) as n from (select c_nationkey as k from customer intersect all select s_nationkey from supplier) group by 1")
def set_intersect_all(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersectAll(b).groupBy("k").agg(F.count("*").alias("n"))


@query("select c_custkey as k from customer except select o_custkey from orders")
def set_except(spark, sf):
    return load_table(spark, sf, "customer").select(F.col("c_custkey").alias("k")).subtract(load_table(spark, sf, "orders").select("o_custkey"))


@query("select k, count(*) as n from (select c_nationkey as k from customer except all select s_nationkey from supplier) group by 1")
def set_except_all(spark, sf):
    a, b = _keys(spark, sf)
    return a.exceptAll(b).groupBy("k").agg(F.count("*").alias("n"))


@query("with p as (select l_suppkey as s, list(distinct l_partkey) as v from lineitem where l_suppkey <= 20 group by 1) select a.s as a, b.s as b, len(list_intersect(a.v, b.v)) as both, len(a.v) + len(b.v) - len(list_intersect(a.v, b.v)) as either, len(a.v) - len(list_intersect(a.v, b.v)) as only_a from p a join p b on a.s < b.s")
def array_sets(spark, sf):
    p = load_table(spark, sf, "lineitem").where("l_suppkey <= 20").groupBy("l_suppkey").agg(F.collect_set("l_partkey").alias("v"))
    a, b = p.toDF("a", "va"), p.toDF("b", "vb")
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.size(F.array_intersect("va", "vb")).alias("both"), F.size(F.array_union("va", "vb")).alias("either"), F.size(F.array_except("va", "vb")).alias("only_a"))


@query("with p as (select distinct l_suppkey as s, l_partkey as k from lineitem where l_suppkey is not null and l_partkey is not null), c as (select s, count(*) as n from p group by 1), i as (select a.s as a, b.s as b, count(*) as n from p a join p b on a.k = b.k and a.s < b.s group by 1, 2) select x.s as a, y.s as b, coalesce(i.n, 0) as both, x.n + y.n - coalesce(i.n, 0) as either, x.n - coalesce(i.n, 0) as only_a from c x join c y on x.s < y.s left join i on i.a = x.s and i.b = y.s")
def array_sets_all(spark, sf):
    """array_sets over every supplier: blocks of sets meet in tiles, so pairs are never shuffled or sorted."""
    p = load_table(spark, sf, "lineitem").select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("k")).where("s is not null and k is not null")
    return all_overlaps(p).select("a", "b", "both", (F.col("na") + F.col("nb") - F.col("both")).alias("either"), (F.col("na") - F.col("both")).alias("only_a"))


@query("select p_partkey, upper(p_brand) as up, regexp_replace(p_name, '[aeiou]', '', 'g') as bare, substr(p_type, 1, 5) as head, levenshtein(p_brand, 'Brand#11') as distance from part")
def fn_string(spark, sf):
    return load_table(spark, sf, "part").select("p_partkey", F.upper("p_brand").alias("up"), F.regexp_replace("p_name", "[aeiou]", "").alias("bare"), F.substring("p_type", 1, 5).alias("head"), F.levenshtein("p_brand", F.lit("Brand#11")).alias("distance"))


@query(f"select p_partkey, md5(p_name) as digest, {H60.format('p_name')} as h, sha256(p_name) as sha from part")
def fn_hash(spark, sf):
    from overlapkit.functions.hashing import h60

    return load_table(spark, sf, "part").select("p_partkey", F.md5("p_name").alias("digest"), h60(F.col("p_name")).alias("h"), F.sha2("p_name", 256).alias("sha"))


@query("select p_partkey, p_partkey % 7 as r, round(pow(p_size / 50.0, 3), 6) as cube, bit_count(p_partkey)::int as ones, greatest(p_size, 25) as most from part")
def fn_math(spark, sf):
    return load_table(spark, sf, "part").select("p_partkey", F.pmod("p_partkey", F.lit(7)).alias("r"), F.round(F.pow(F.col("p_size") / 50.0, F.lit(3)), 6).alias("cube"), F.bit_count("p_partkey").alias("ones"), F.greatest("p_size", F.lit(25)).alias("most"))


@query("select strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as m, strftime(o_orderdate::date + interval 3 month, '%Y-%m') as later, count(*) as n from orders group by 1, 2")
def fn_date(spark, sf):
    o = load_table(spark, sf, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.date_format(F.add_months(F.to_date("o_orderdate"), 3), "yyyy-MM").alias("later")).agg(F.count("*").alias("n"))


@query("select o_custkey, list_sum(list_transform(v, lambda x: x % 10)) as s, len(list_filter(v, lambda x: x % 2 = 0)) as even from (select o_custkey, list(o_orderkey) as v from orders group by 1)")
def fn_array_hof(spark, sf):
    v = load_table(spark, sf, "orders").groupBy("o_custkey").agg(F.collect_list("o_orderkey").alias("v"))
    return v.select("o_custkey", F.aggregate(F.transform("v", lambda x: x % 10), F.lit(0).cast("bigint"), lambda s, x: s + x).alias("s"), F.size(F.filter("v", lambda x: x % 2 == 0)).alias("even"))


@query("select user_id, count(distinct event_type) as kinds, count(*) filter (where event_type = 'click') as clicks from events group by 1")
def fn_map(spark, sf):
    n = load_table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.size(F.map_keys("m")).alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"))


@query("select page_id, length(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', '', 'g'), '<[^>]*>', '', 'g')) as n from pages")
def fn_html_text(spark, sf):
    return load_table(spark, sf, "pages").select("page_id", F.length(F.regexp_replace(F.regexp_replace("html", "(?s)<(script|style)[^>]*>.*?</(script|style)>", ""), "<[^>]*>", "")).alias("n"))


@query("select page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) as host from pages")
def fn_url(spark, sf):
    return load_table(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))


@query("select 64 as places, 64 as agree_arrow, 64 as agree_pandas, 4 as slices_of_16")
def udf_surface(spark, sf):
    """One sketch by expression, Arrow fold and pandas aggregate; slices by a table function."""
    from overlapkit.functions.udfs import minhash_agg, slices_of

    d = load_table(spark, sf, "orders").select(F.lit("x").alias("set_id"), F.col("o_custkey").cast("string").alias("value"))
    e = K.minhash(d, 64, "portable").select(F.col("sig").alias("e"))
    a = K.minhash(d, 64, "portable", impl="arrow").select(F.col("sig").alias("a"))
    p = d.groupBy("set_id").agg(minhash_agg(64)(F.col("value")).alias("p")).select("p")
    one = e.crossJoin(a).crossJoin(p)  # one row each
    same = lambda x, y: F.size(F.filter(F.zip_with(x, y, lambda i, j: i == j), lambda t: t))
    spark.udtf.register("slices_of", slices_of)
    one.select(F.col("e").alias("sig")).createOrReplaceTempView("one_signature")
    n = spark.sql("select count(*) as n from one_signature, lateral slices_of(sig, 16)").first().n
    return one.select(F.size("e").alias("places"), same("e", "a").alias("agree_arrow"), same("e", "p").alias("agree_pandas"), F.lit(int(n)).alias("slices_of_16"))


# Widths that Spark gives and other engines do not: whole numbers of 32 bits, sums of 64.
_NARROW = {
    "scan_profile": "shortest", "slices_roundtrip": "slice", "join_lateral": "n", "agg_hash": "bucket", "win_rank": "rn rk dr", "win_ntile": "part", "array_sets": "both either only_a", "fn_string": "distance", "fn_array_hof": "even", "fn_map": "kinds", "fn_html_text": "n",
    "slice_rows": "slice", "minhash_columns": "", "oph_columns": "pos", "ophr_columns": "pos", "ooph_columns": "pos", "ooph_probe_columns": "pos", "bottomk_columns": "pos", "merged_sketches": "pos", "asym_padding": "pos",
}
_WIDE = {"win_running": "total", "fn_array_hof": "s", "stream_session": "events_in", "candidate_stats": "n_candidates"}


def _align() -> None:
    from overlapkit.workloads import ORACLES

    for names, kind in ((_NARROW, "integer"), (_WIDE, "bigint")):
        for name, cols in names.items():
            if cols:
                ORACLES[name] = f"select * replace ({', '.join(f'"{c}"::{kind} as "{c}"' for c in cols.split())}) from ({ORACLES[name]})"


_align()
