"""SQL that other engines run to check the registered queries: common table expressions by name."""

from __future__ import annotations

from overlapkit.functions.hashing import P31, coefficients
from overlapkit.plans.bands import choose_bands, make_grid

# Scalar columns of the given tables by how their values become strings:
# s string, i integer, d double, t timestamp.
SCALARS = {
    "region": "r_regionkey:i r_name:s",
    "nation": "n_nationkey:i n_name:s n_regionkey:i",
    "customer": "c_custkey:i c_name:s c_nationkey:i c_acctbal:d c_mktsegment:s",
    "supplier": "s_suppkey:i s_name:s s_nationkey:i s_acctbal:d",
    "part": "p_partkey:i p_name:s p_brand:s p_type:s p_size:i p_retailprice:d",
    "orders": "o_orderkey:i o_custkey:i o_orderstatus:s o_totalprice:d o_orderdate:t o_orderpriority:s",
    "lineitem": "l_orderkey:i l_partkey:i l_suppkey:i l_linenumber:i l_quantity:d l_extendedprice:d l_discount:d l_tax:d l_returnflag:s l_linestatus:s l_shipdate:t",
    "events": "event_id:i ts:t user_id:i event_type:s value:d props:s",
    "documents": "doc_id:i text:s lang:s source:s n_chars:i",
    "embeddings": "vec_id:i label:i",
    "pages": "page_id:i url:s html:s",
    "benchmark": "item_id:i text:s",
    "labels": "doc_id:i quality:i toxic:i",
    "conversations": "conv_id:i turn:i role:s text:s",
}


def bands_of_sql(settings: list[tuple[int, float, str]]) -> str:
    """best(k, step, rows_from, delta, b, r): the optimiser's search itself, over all bands and rows that fit."""
    kinds = ", ".join(f"({k}, {s}::double, '{kind}')" for k, s, kind in settings)
    return (
        f"kind(k, step, rows_from) as (values {kinds}), delta as (select k, step, rows_from, round((i + 1) * step, 10) as delta from kind, (select unnest(range(0, 100)) as i) where i < round(1 / step)), "
        "combo as (select k, rows_from, r, b from (select distinct k, rows_from from kind), (select unnest(range(1, 513)) as r), (select unnest(range(1, 513)) as b) where r * b <= k and (rows_from = 'any' or k % r = 0)), "
        "cost as (select d.k, d.step, d.rows_from, d.delta, c.r, c.b, 0.5 * d.delta * avg(1 - pow(1 - pow((i + 0.5) / 200 * d.delta, c.r), c.b)) + 0.5 * (1 - d.delta) * avg(pow(1 - pow(d.delta + (i + 0.5) / 200 * (1 - d.delta), c.r), c.b)) as cost "
        "from delta d join combo c on c.k = d.k and c.rows_from = d.rows_from, (select unnest(range(0, 200)) as i) group by 1, 2, 3, 4, 5, 6), "
        "best as (select k, step, rows_from, delta, b, r from (select *, row_number() over (partition by k, step, rows_from, delta order by round(cost, 11), r, b) as n from cost) where n = 1)"
    )


def canon_sql(col: str, kind: str) -> str:
    if kind == "i":
        return f"cast({col} as varchar)"
    if kind == "d":
        return f"case when {col} = floor({col}) and abs({col}) < 1e15 then cast(cast({col} as bigint) as varchar) else rtrim(cast(cast({col} as decimal(18,6)) as varchar), '0') end"
    if kind == "t":
        return f"cast(epoch_us({col}) as varchar)"
    return f"trim({col})"


def members_sql(tables: tuple[str, ...] | None = None) -> str:
    """members(set_id, value), distinct, of all scalar columns."""
    parts = [f"select '{t}.{c}' as set_id, {canon_sql(c, k)} as value from {t}" for t, cols in SCALARS.items() if tables is None or t in tables for c, k in (x.split(":") for x in cols.split())]
    return "members as (select distinct set_id, value from (" + " union all ".join(parts) + ") where value is not null and value <> '')"


GRAMS = r"""{name} as (select distinct set_id, value from (
  select set_id, array_to_string(p[i : i + {w} - 1], ' ') as value from (
    select set_id, p, unnest(range(1, greatest(len(p) - {w} + 2, 1))) as i from (
      select '{prefix}' || {id} as set_id, list_filter(string_split_regex(lower(text), '[ \t\n\r\x0b\x0c]+'), lambda x: x <> '') as p from {table} where text is not null))))"""


def grams_sql(name: str, table: str, id_col: str, prefix: str, w: int = 3) -> str:
    return GRAMS.format(name=name, w=w, prefix=prefix, id=id_col, table=table)


def grouped_sql(key: str, value: str, table: str, where: str = "true") -> str:
    return f"members as (select distinct {key} as set_id, cast({value} as varchar) as value from {table} where {where} and {value} is not null)"


H60 = "('0x' || substr(md5({0}), 1, 15))::bigint"
CARDS = "cards as (select set_id, count(distinct value) as card from members group by 1)"


def hashed_sql() -> str:
    return f"hashed as (select distinct set_id, {H60.format('value')} as h from members)"


def minhash_sql(k: int, seed: int = 1) -> str:
    rows = ", ".join(f"({i}, {a}, {c})" for i, (a, c) in enumerate(coefficients(k, seed)))
    return f"{hashed_sql()}, coef(pos, a, c) as (values {rows}), sig as (select set_id, pos, min((a * (h % {P31}) + c) % {P31}) as val from hashed, coef group by 1, 2)"


def oph_sql(k: int) -> str:
    return f"{hashed_sql()}, raw as (select set_id, h % {k} as bucket, min(h // {k}) as val from hashed group by 1, 2)"


def dense_sql(k: int, how: str) -> str:
    """sig(set_id, pos, val) of a one-hash sketch."""
    base = oph_sql(k)
    places = f"places as (select set_id, pos from (select distinct set_id from raw), (select unnest(range({k})) as pos))"
    if how == "rotate":
        step = (1 << 60) // k + 1
        return f"{base}, {places}, sig as (select p.set_id, p.pos, arg_min(r.val, (r.bucket - p.pos + {k}) % {k}) + min((r.bucket - p.pos + {k}) % {k}) * {step} as val from places p join raw r on p.set_id = r.set_id group by 1, 2)"
    rank = H60.format("'r:' || p.pos || ':' || r.bucket")
    copied = f"select p.set_id, p.pos, arg_min(r.val, case when r.bucket = p.pos then -1 else {rank} end) as val from places p join raw r on p.set_id = r.set_id group by 1, 2"
    if how == "rendezvous":
        return f"{base}, {places}, sig as ({copied})"
    probe = H60.format("'d:' || pos || ':' || j")
    probes = f"probes as (select pos, j, {probe} % {k} as target from (select unnest(range({k})) as pos), (select unnest(range(1, {8 * k + 1})) as j) union all select pos, 0, pos from (select unnest(range({k})) as pos))"
    found = "found as (select r.set_id, q.pos, arg_min(r.val, q.j) as val from raw r join probes q on q.target = r.bucket group by 1, 2)"
    return f"{base}, {places}, {probes}, {found}, fallback as ({copied}), sig as (select b.set_id, b.pos, coalesce(f.val, b.val) as val from fallback b left join found f on b.set_id = f.set_id and b.pos = f.pos)"


def bottomk_sql(k: int) -> str:
    return f"{hashed_sql()}, sig as (select set_id, n - 1 as pos, h as val from (select set_id, h, row_number() over (partition by set_id order by h) as n from hashed) where n <= {k})"


def sketch_sql(sketch: str, k: int) -> str:
    return minhash_sql(k) if sketch == "minhash" else bottomk_sql(k) if sketch == "bottomk" else dense_sql(k, {"ophr": "rotate", "ooph": "rendezvous", "ooph_probe": "random"}[sketch])


def plain_bands_sql(k: int, delta: float) -> str:
    """cand(query, key) of plain buckets, where two empty ones are equal."""
    b, r = choose_bands(k, delta)
    return f"places as (select set_id, pos from (select distinct set_id from raw), (select unnest(range({b * r})) as pos)), band as (select p.set_id, p.pos // {r} as band, string_agg(coalesce(cast(w.val as varchar), 'null'), ',' order by p.pos) as h from places p left join raw w on w.set_id = p.set_id and w.bucket = p.pos group by 1, 2), cand as (select distinct x.set_id as query, y.set_id as key from band x join band y on x.band = y.band and x.h = y.h and x.set_id < y.set_id)"


def bands_sql(k: int, delta: float) -> str:
    """cand(query, key): unordered pairs that share a band at one threshold."""
    b, r = choose_bands(k, delta)
    return f"band as (select set_id, pos // {r} as band, string_agg(cast(val as varchar), ',' order by pos) as h from sig where pos < {b * r} group by 1, 2 having count(*) = {r}), cand as (select distinct x.set_id as query, y.set_id as key from band x join band y on x.band = y.band and x.h = y.h and x.set_id < y.set_id)"


def slices_sql(k: int = 64, step: float = 0.05, rows_from: str = "any") -> str:
    """hits(query, key, card_q, card_k, js_raw, agree): highest threshold with a band in the matches."""
    g = make_grid(k, step, rows_from)
    w = g.g
    rows = ", ".join(f"({d}, {j}, {j * r // w}, {(j + 1) * r // w})" for d, (b, r) in zip(g.deltas, g.bands) for j in range(b))
    cut = "sig" if w == 1 else f"(select set_id, pos // {w} as pos, string_agg(cast(val as varchar), ',' order by pos) as val from sig group by 1, 2)"
    return (
        f"grid(delta, band, lo, hi) as (values {rows}), same as (select x.set_id as query, y.set_id as key, x.pos from {cut} x join {cut} y on x.pos = y.pos and x.val = y.val and x.set_id < y.set_id where x.pos < {g.n_slices}), "
        f"reached as (select query, key, max(delta) as js_raw from (select query, key, delta, band from same join grid on pos >= lo and pos < hi group by query, key, delta, band, lo, hi having count(*) = hi - lo) group by 1, 2), "
        f"hits as (select r.query, r.key, a.card as card_q, b.card as card_k, cast(r.js_raw as double) as js_raw, s.n / {float(g.n_slices)} as agree from reached r join (select query, key, count(*) as n from same group by 1, 2) s on r.query = s.query and r.key = s.key join cards a on a.set_id = r.query join cards b on b.set_id = r.key)"
    )


def coupled_sql(source: str = "hits", js: str = "js_raw", correct: bool = True) -> str:
    """coupled(query, key, card_q, card_k, js_raw, js, jc_q, jc_k, corrected)."""
    small, large = "least(card_q, card_k)::double", "greatest(card_q, card_k)::double"
    a = f"(({small} - {js} * {large}) / (1 + {js}))"
    fixed = f"greatest({a}, 0.0)" if correct else a
    over = f"({a} < -1e-9)" if correct else "false"
    return f"coupled as (select query, key, card_q, card_k, {js} as js_raw, case when {over} then {small} / {large} else {js} end as js, ({small} - {fixed}) / card_q as jc_q, ({small} - {fixed}) / card_k as jc_k, {over} as corrected from {source})"


EXACT = "cards as (select set_id, count(distinct value) as card from members group by 1), shared as (select x.set_id as a, y.set_id as b, count(*) as inter from members x join members y on x.value = y.value and x.set_id < y.set_id group by 1, 2), truth as (select a, b, x.card as card_a, y.card as card_b, inter, inter / (x.card + y.card - inter) as js, inter / x.card as jc_a, inter / y.card as jc_b from shared join cards x on x.set_id = a join cards y on y.set_id = b)"


def quality_sql(both: str, thresholds: list[float]) -> str:
    """Precision, recall and F of both(pred, true) for each threshold."""
    vals = ", ".join(f"({t}::double)" for t in thresholds)
    return f"select delta, tp, fp, fn, round(case when tp + fp > 0 then tp / (tp + fp) when tp + fn = 0 then 1 end, 6) as precision, round(case when tp + fn > 0 then tp / (tp + fn) end, 6) as recall, round(case when 2 * tp + fp + fn > 0 then 2 * tp / (2 * tp + fp + fn) else 1 end, 6) as f from (select delta, count(*) filter (where p > delta and t > delta) as tp, count(*) filter (where p > delta and t <= delta) as fp, count(*) filter (where p <= delta and t > delta) as fn from (select coalesce(pred, 0) as p, coalesce(true_, 0) as t from ({both})), (values {vals}) v(delta) group by delta)"


