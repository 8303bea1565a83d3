"""Surrounding relational queries: scans, joins, aggregates, windows, sets, functions, user functions.

Those that are plain SQL are one text for both engines.
"""

from __future__ import annotations

import uuid

import pandas as pd
import pyarrow as pa
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators.lineage import scratch, settled
from ..operators.theta import matrix_join
from ..sources import formats
from ..sources.tables import load, oracle, run_sql

#: One text for Spark and DuckDB.
COMMON: dict[str, str] = {
    "scan_parquet_pruned": "select l_orderkey, l_linenumber, l_quantity from lineitem where l_shipdate >= timestamp '1998-01-01' and l_shipdate < timestamp '1999-01-01'",
    "proj_expr": "select l_orderkey, l_linenumber, l_partkey, round(l_quantity * 2 + l_linenumber, 2) as x from lineitem",
    "filter_compound": "select l_orderkey, l_linenumber, l_partkey from lineitem where l_extendedprice between 1000 and 20000 and l_returnflag = 'R'",
    "filter_in_like": "select p_partkey, p_name from part where p_brand in ('Brand#11', 'Brand#23') or p_name like '%green%'",
    "filter_nullsafe": "select l_orderkey, l_linenumber, l_partkey from lineitem_gap where qty_gap is not distinct from null",
    "join_inner": "select c_custkey, o_orderkey from customer join orders on c_custkey = o_custkey where o_totalprice > 100000",
    "join_left": "select c_custkey, o_orderkey from customer left join (select * from orders where o_totalprice > 400000) o on c_custkey = o_custkey",
    "join_right": "select p_partkey, n from (select l_partkey, count(*) as n from lineitem where l_quantity > 48 group by l_partkey) l right join part on l_partkey = p_partkey",
    "join_full": "select p_partkey, l_partkey from (select p_partkey from part where p_partkey % 3 = 0) p full join (select distinct l_partkey from lineitem where l_partkey % 2 = 0) l on p_partkey = l_partkey",
    "join_semi": "select c_custkey from customer where c_custkey in (select o_custkey from orders where o_totalprice > 300000)",
    "join_anti": "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)",
    "join_cross": "select r_name, o_orderpriority from region cross join (select distinct o_orderpriority from orders) p",
    "join_interval": "select a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 10 minutes",
    "agg_hash": "select l_returnflag, l_linestatus, count(*) as n, cast(sum(l_linenumber) as bigint) as lines, min(l_quantity) as lo, max(l_extendedprice) as hi from lineitem group by l_returnflag, l_linestatus",
    "agg_having": "select l_orderkey, count(*) as n from lineitem group by l_orderkey having count(*) > 5",
    "agg_distinct": "select l_partkey, count(distinct l_suppkey) as n from lineitem group by l_partkey",
    "agg_rollup": "select l_returnflag, l_linestatus, count(*) as n, cast(grouping(l_returnflag) as bigint) as g1, cast(grouping(l_linestatus) as bigint) as g2 from lineitem group by rollup(l_returnflag, l_linestatus)",
    "agg_cube": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube(l_returnflag, l_linestatus)",
    "agg_gsets": "select l_returnflag, l_linestatus, l_linenumber, count(*) as n from lineitem group by grouping sets ((l_returnflag, l_linestatus), (l_linenumber), ())",
    "agg_filtered": "select user_id, count(*) filter (where event_type = 'click') as clicks, count(*) as n from events group by user_id",
    "agg_bool": "select o_custkey, bool_and(o_totalprice > 1000) as every_big, bool_or(o_orderstatus = 'F') as some_f from orders group by o_custkey",
    "win_rank": "select l_orderkey, l_linenumber, l_partkey, cast(row_number() over w as bigint) as rn, cast(rank() over w as bigint) as rk, cast(dense_rank() over w as bigint) as dr, cast(ntile(3) over w as bigint) as nt, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from lineitem where l_orderkey % 7 = 0 window w as (partition by l_orderkey order by l_extendedprice, l_partkey, l_linenumber, l_suppkey)",
    "win_frame_rows": "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 4) as m from events",
    "win_first_last": "select distinct user_id, first_value(event_type) over w as first_type, last_value(event_type) over w as last_type from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)",
    "topk_global": "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10",
    "topk_per_group": "select s, l_orderkey, l_linenumber, r from (select l_suppkey as s, l_orderkey, l_linenumber, row_number() over (partition by l_suppkey order by l_extendedprice desc, l_orderkey, l_linenumber, l_partkey) as r from lineitem) t where r <= 3",
    "limit_offset": "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 10 offset 10",
    "set_union_bag": "select l_partkey as k from lineitem where l_quantity > 49 union all select p_partkey from part where p_size > 45",
    "set_union": "select l_partkey as k from lineitem where l_quantity > 49 union select p_partkey from part where p_size > 45",
    "set_intersect": "select l_partkey as k from lineitem where l_quantity > 49 intersect select p_partkey from part where p_size > 25",
    "set_intersect_all": "select o_custkey as k from orders where o_orderstatus = 'F' intersect all select o_custkey from orders where o_orderstatus = 'O'",
    "set_except": "select p_partkey as k from part except select l_partkey from lineitem where l_quantity > 30",
    "set_except_all": "select o_custkey as k from orders where o_orderstatus = 'F' except all select o_custkey from orders where o_orderstatus = 'O'",
    "fn_string": "select c_custkey, lower(c_name) as lo, upper(substring(c_name, 1, 4)) as up, lpad(cast(c_nationkey as string), 4, '0') as pad, replace(c_name, '#', '-') as rep, reverse(c_name) as rev, length(c_name) as n, translate(c_name, 'Cu', 'Kv') as tr, concat_ws('/', c_name, c_mktsegment) as cw from customer",
    "fn_math": "select l_orderkey, l_linenumber, l_partkey, abs(l_linenumber - 4) as a, l_orderkey % 7 as m, cast(floor(l_quantity / 3) as bigint) as f, cast(ceil(l_quantity / 3) as bigint) as c, greatest(l_linenumber, 3) as g, least(l_linenumber, 3) as l, round(sqrt(l_quantity), 6) as s, power(l_linenumber, 2) as p from lineitem",
}

BOTH: dict[str, tuple] = {}


def query(name: str, sql: str | None):
    def mark(fn):
        BOTH[name] = (fn, oracle(sql) if sql else None)
        return fn

    return mark


# --- sources and sinks


def _round_trip(kind: str, nested: bool):
    def run(s, d):
        df = load(s, d, "conversations").select("conv_id", "turn", "role", "text")
        path = scratch(s, kind)
        formats.write(formats.nest_turns(df) if nested else df, path, kind)
        back = formats.read(s, path, kind, formats.NESTED if nested else formats.FLAT)
        return formats.flat_turns(back) if nested else back

    return run


for _kind, _nested in (("csv", False), ("json", True), ("xml", True), ("orc", True), ("parquet", True)):
    BOTH[{"csv": "scan_csv_roundtrip", "json": "scan_json_nested", "xml": "scan_xml_nested", "orc": "scan_orc", "parquet": "scan_parquet_nested"}[_kind]] = (
        _round_trip(_kind, _nested),
        "select conv_id, turn, role, text from conversations",
    )


@query("scan_corrupt_csv", "select count(*) as n, (select count(*) from region where r_regionkey % 2 = 1) as n_bad from region")
def corrupt(s, d):
    """Every second line of the regions breaks its number."""
    path = scratch(s, "broken")
    lines = load(s, d, "region").select(F.when(F.col("r_regionkey") % 2 == 1, F.concat(F.lit("x"), "r_regionkey", F.lit(","), "r_name")).otherwise(F.concat_ws(",", "r_regionkey", "r_name")).alias("value"))
    lines.write.text(path)
    found = settled(formats.read_broken_csv(s, path, "k int, name string"))
    return found.agg(F.count(F.lit(1)).alias("n"), F.count("_corrupt").alias("n_bad"))


@query("sink_violations", "select 'discount' as rule, count(*) as n from lineitem where l_discount >= 0.1 union all select 'quantity', count(*) from lineitem where l_quantity < 2")
def sink(s, d):
    df = load(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_discount", "l_quantity")
    bad = df.filter("l_discount >= 0.1").withColumn("rule", F.lit("discount")).unionByName(df.filter("l_quantity < 2").withColumn("rule", F.lit("quantity")))
    path = scratch(s, "violations")
    formats.store_violations(bad, path)
    return s.read.parquet(path).groupBy("rule").agg(F.count(F.lit(1)).alias("n"))


@query("scan_text", "select n_name as value, count(*) as n from nation group by n_name")
def scan_text(s, d):
    path = scratch(s, "lines")
    load(s, d, "nation").select(F.col("n_name").alias("value")).write.text(path)
    return s.read.text(path).groupBy("value").agg(F.count(F.lit(1)).alias("n"))


@query("scan_binary", "select true as is_parquet, true as sized, count(*) as n from (select 1)")
def scan_binary(s, d):
    """Files as bytes with their sizes; contents are cut to what is asked for before anything is shuffled."""
    files = s.read.format("binaryFile").load(f"{d}/nation.parquet")
    seen = files.select((F.substring(F.col("content"), 1, 4) == F.lit(b"PAR1")).alias("is_parquet"), (F.octet_length("content") == F.col("length")).alias("sized"))
    return seen.groupBy("is_parquet", "sized").agg(F.count(F.lit(1)).alias("n"))


@query("sink_csv", "select l_orderkey, l_linenumber, l_discount from lineitem where l_discount >= 0.1")
def sink_csv(s, d):
    path = scratch(s, "violations-csv")
    formats.write(load(s, d, "lineitem").filter("l_discount >= 0.1").select("l_orderkey", "l_linenumber", "l_discount"), path, "csv")
    return formats.read(s, path, "csv", "l_orderkey long, l_linenumber int, l_discount double")


@query("sink_xml", "select c_custkey, c_name from customer where c_acctbal < 0")
def sink_xml(s, d):
    path = scratch(s, "violations-xml")
    formats.write(load(s, d, "customer").filter("c_acctbal < 0").select("c_custkey", "c_name"), path, "xml")
    return formats.read(s, path, "xml", "c_custkey long, c_name string")


@query("sink_bucketed", "select l_orderkey, o_custkey, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by l_orderkey, o_custkey")
def sink_bucketed(s, d):
    """Two tables written in buckets of their join key: joining and grouping by it shuffles nothing."""
    names = []
    for name, key in (("lineitem", "l_orderkey"), ("orders", "o_orderkey")):
        names.append(f"bucketed_{name}_{uuid.uuid4().hex}")
        cols = [key] if name == "lineitem" else [key, "o_custkey"]
        load(s, d, name).select(*cols).write.bucketBy(8, key).sortBy(key).option("path", scratch(s, name)).saveAsTable(names[-1])
    left, right = (s.table(n) for n in names)
    return left.join(right.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_orderkey", "o_custkey").agg(F.count(F.lit(1)).alias("n"))


# --- joins



def checked_broadcast(df, most: int = 1_000_000):
    """``df`` marked for broadcast if it has at most ``most`` rows."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


_hinted = "select l_orderkey, l_linenumber, l_partkey, s_nationkey from lineitem join supplier on l_suppkey = s_suppkey"
for _name, _hint in (("join_broadcast", "checked"), ("join_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    BOTH[_name] = (
        lambda s, d, h=_hint: load(s, d, "lineitem").join(checked_broadcast(load(s, d, "supplier")) if h == "checked" else load(s, d, "supplier").hint(h), F.col("l_suppkey") == F.col("s_suppkey")).select("l_orderkey", "l_linenumber", "l_partkey", "s_nationkey"),
        _hinted,
    )

_bands = " union all ".join(f"select {i} as band, {i * 100000.0} as lo, {(i + 1) * 100000.0} as hi" for i in range(5))


@query("join_range", f"select band, count(*) as n from orders join ({_bands}) b on o_totalprice >= lo and o_totalprice < hi group by band")
def join_range(s, d):
    bands = F.broadcast(s.sql(_bands.replace(".0 as", ".0D as")))
    return load(s, d, "orders").join(bands, F.expr("o_totalprice >= lo and o_totalprice < hi")).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("join_asof", "select p.event_id, (select max(v.ts) from events v where v.event_type = 'view' and v.user_id = p.user_id and v.ts < p.ts) as last_view from events p where p.event_type = 'purchase'")
def join_asof(s, d):
    """The last view strictly before each purchase: one sort a user, no pairs."""
    ev = load(s, d, "events").filter("event_type in ('view', 'purchase')").select("event_id", "user_id", "event_type", "ts")
    viewed = F.when(F.col("event_type") == "view", F.col("ts"))
    # equal times: a window by value range keeps strictly earlier views only
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    before = Window.partitionBy("user_id").orderBy(micros).rangeBetween(Window.unboundedPreceding, -1)
    return ev.withColumn("last_view", F.max(viewed).over(before)).filter("event_type = 'purchase'").select("event_id", "last_view")


@query("join_theta", "select count(*) as n from (select * from lineitem where l_extendedprice < 930) a join lineitem b on a.l_extendedprice < b.l_extendedprice and a.l_discount > b.l_discount")
def join_theta(s, d):
    df = load(s, d, "lineitem").select("l_extendedprice", "l_discount")
    left = df.filter("l_extendedprice < 930").toDF("a_price", "a_disc")
    return matrix_join(left, "a_price", "<", df, "l_extendedprice", "a_disc > l_discount").agg(F.count(F.lit(1)).alias("n"))


@query("join_similarity", "select a.p_name as a, b.p_name as b from (select distinct p_name from part) a join (select distinct p_name from part) b on a.p_name < b.p_name and 100 * levenshtein(a.p_name, b.p_name) < 50 * greatest(length(a.p_name), length(b.p_name)) and len(list_intersect(list_transform(range(1, length(a.p_name) - 1), lambda i: substring(a.p_name, i, 3)), list_transform(range(1, length(b.p_name) - 1), lambda i: substring(b.p_name, i, 3)))) > 0")
def join_similarity(s, d):
    from ..functions.similarity import lev_match
    from ..operators.blocking import block_qgram
    from ..operators.pairs import pairs_in_blocks

    df = block_qgram(load(s, d, "part").select("p_name").distinct(), "p_name", 3)
    return pairs_in_blocks(df, "p_name", lev_match(F.col("a.p_name"), F.col("b.p_name"), 0.5), [F.col("a.p_name").alias("a"), F.col("b.p_name").alias("b")]).distinct()


@query("join_lateral", "select o_orderkey, l_linenumber, l_partkey from (select o_orderkey, l_linenumber, l_partkey, row_number() over (partition by o_orderkey order by l_extendedprice desc, l_partkey, l_linenumber, l_suppkey) as r from orders join lineitem on o_orderkey = l_orderkey) where r <= 2")
def join_lateral(s, d):
    joined = load(s, d, "orders").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    w = Window.partitionBy("o_orderkey").orderBy(F.desc("l_extendedprice"), "l_partkey", "l_linenumber", "l_suppkey")
    return joined.withColumn("r", F.row_number().over(w)).filter("r <= 2").select("o_orderkey", "l_linenumber", "l_partkey")


# --- aggregates and windows


@query("agg_sort", COMMON["agg_hash"])
def agg_sort(s, d):
    """The same groups from sorted partitions."""
    rows = load(s, d, "lineitem").repartition("l_returnflag", "l_linestatus").sortWithinPartitions("l_returnflag", "l_linestatus")
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("lines"), F.min("l_quantity").alias("lo"), F.max("l_extendedprice").alias("hi"))


@query("agg_approx", "select true as within")
def agg_approx(s, d):
    """Whether the sketch is within five per cent of the exact number."""
    return load(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("e")).select((F.abs(F.col("a") - F.col("e")) <= 0.05 * F.col("e")).alias("within"))


@query("agg_pivot", "select cast(ts as date) as day, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view, count(*) filter (where event_type = 'purchase') as purchase from events group by cast(ts as date)")
def agg_pivot(s, d):
    types = ["click", "view", "purchase"]
    out = load(s, d, "events").groupBy(F.to_date("ts").alias("day")).pivot("event_type", types).agg(F.count(F.lit(1)))
    return out.select("day", *[F.coalesce(t, F.lit(0)).alias(t) for t in types])


@query("agg_percentile", "select l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) as med from lineitem group by l_returnflag")
def agg_percentile(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("med"))


@query("agg_minby", "select l_orderkey, min(l_extendedprice) as price, arg_min(l_partkey, (l_extendedprice, l_partkey)) as part from lineitem group by l_orderkey")
def agg_minby(s, d):
    best = F.min(F.struct("l_extendedprice", "l_partkey"))
    return load(s, d, "lineitem").groupBy("l_orderkey").agg(best.alias("m")).select("l_orderkey", F.col("m.l_extendedprice").alias("price"), F.col("m.l_partkey").alias("part"))


@query("win_lag", "select event_id, epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts, event_id) as gap, lead(event_id) over (partition by user_id order by ts, event_id) as next_id from events")
def win_lag(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    return load(s, d, "events").select("event_id", (t - F.lag(t).over(w)).alias("gap"), F.lead("event_id").over(w).alias("next_id"))


@query("win_frame_range", "select event_id, count(*) over (partition by event_type order by epoch_us(ts) range between 3600000000 preceding and current row) as n from events")
def win_frame_range(s, d):
    w = Window.partitionBy("event_type").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return load(s, d, "events").select("event_id", F.count(F.lit(1)).over(w).alias("n"))


# --- functions


@query("fn_date", "select o_orderkey, year(o_orderdate)::int as y, month(o_orderdate)::int as m, day(o_orderdate)::int as dd, cast(date_trunc('month', o_orderdate) as date) as mo, date_diff('day', date '1992-01-01', cast(o_orderdate as date))::int as n, cast(cast(o_orderdate as date) + interval 1 month as date) as nx, strftime(o_orderdate, '%Y-%m-%d') as txt from orders")
def fn_date(s, d):
    t = F.col("o_orderdate")
    return load(s, d, "orders").select(
        "o_orderkey", F.year(t).alias("y"), F.month(t).alias("m"), F.day(t).alias("dd"), F.to_date(F.date_trunc("month", t)).alias("mo"),
        F.date_diff(F.to_date(t), F.lit("1992-01-01").cast("date")).alias("n"), F.add_months(F.to_date(t), 1).alias("nx"), F.date_format(t, "yyyy-MM-dd").alias("txt"),
    )


@query("fn_array", "select doc_id, len(w)::int as n, len(list_distinct(w))::int as k, array_to_string(list_sort(list_distinct(w))[1:3], ',') as head, len(list_intersect(w, ['the', 'of', 'de']))::int as common from (select doc_id, regexp_split_to_array(lower(split_part(text, chr(10), 1)), '[^a-z]+') as w from documents)")
def fn_array(s, d):
    w = F.split(F.lower(F.split_part("text", F.lit("\n"), F.lit(1))), "[^a-z]+")
    return load(s, d, "documents").select("doc_id", w.alias("w")).select(
        "doc_id", F.size("w").alias("n"), F.size(F.array_distinct("w")).alias("k"), F.array_join(F.slice(F.array_sort(F.array_distinct("w")), 1, 3), ",").alias("head"),
        F.size(F.array_intersect("w", F.array(F.lit("the"), F.lit("of"), F.lit("de")))).alias("common"),
    )


@query("fn_map", "select conv_id, string_agg(role || '=' || n, ',' order by role) as roles from (select conv_id, role, count(*) as n from conversations group by conv_id, role) group by conv_id")
def fn_map(s, d):
    counts = load(s, d, "conversations").groupBy("conv_id", "role").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("conv_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("role", "n")))).alias("m"))
    return maps.select("conv_id", F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string"))), ",").alias("roles"))


@query("fn_json", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as a, cast(json_extract_string(props, '$.k') as bigint) as b, cast(json_extract_string(props, '$.k') as bigint) as c from events")
def fn_json(s, d):
    return load(s, d, "events").select(
        "event_id", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k long")["k"].alias("b"), F.try_variant_get(F.try_parse_json("props"), "$.k", "long").alias("c")
    )


@query("fn_html", r"select page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) as title, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) as lang, len(regexp_extract_all(html, '<a '))::int as links from pages")
def fn_html(s, d):
    return load(s, d, "pages").select(
        "page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"), F.size(F.regexp_extract_all("html", F.lit("<a "), F.lit(0))).alias("links")
    )


@query("fn_vector", "select vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double))), 4) as norm, round(list_sum(list_transform(embedding, lambda x: x::double)), 4) as total from embeddings")
def fn_vector(s, d):
    add = lambda f: F.aggregate(F.transform("embedding", f), F.lit(0.0), lambda t, x: t + x)
    return load(s, d, "embeddings").select("vec_id", F.round(F.sqrt(add(lambda x: x.cast("double") * x.cast("double"))), 4).alias("norm"), F.round(add(lambda x: x.cast("double")), 4).alias("total"))


@query("sample_hash", "select l_orderkey, l_linenumber, l_partkey from lineitem where substr(md5(l_orderkey || '|' || l_linenumber || '|' || l_partkey), 1, 2) < '0d'")
def sample_hash(s, d):
    """A sample by hash: the same rows at every run."""
    return load(s, d, "lineitem").filter(F.substring(F.md5(F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey")), 1, 2) < "0d").select("l_orderkey", "l_linenumber", "l_partkey")


@query("sketch_heavy_keys", "select l_suppkey, count(*) as n from lineitem group by l_suppkey order by n desc, l_suppkey limit 5")
def heavy(s, d):
    """Top keys by a frequent-items sketch: a state of bounded size a task, exact while the keys fit in it."""
    found = load(s, d, "lineitem").agg(F.expr("approx_top_k(l_suppkey, 2000, 65536)").alias("k")).select(F.inline("k"))
    return found.select(F.col("item").alias("l_suppkey"), F.col("count").alias("n")).orderBy(F.desc("n"), "l_suppkey").limit(5)


# --- user functions, compared with built-in ones

_sim = "select p_partkey, round(1 - levenshtein(dirty_name, clean_name)::double / greatest(length(dirty_name), length(clean_name)), 6) as sim from part_dirty"


def _edit(a: str, b: str) -> float:
    from ..operators.blocking import _distance

    return 1 - _distance(a, b) / max(len(a), len(b), 1)


@query("udf_scalar", _sim)
def udf_scalar(s, d):
    return load(s, d, "part_dirty").select("p_partkey", F.round(F.udf(_edit, "double")("dirty_name", "clean_name"), 6).alias("sim"))


@query("udf_pandas", _sim)
def udf_pandas(s, d):
    def sims(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([_edit(x, y) for x, y in zip(a, b)], dtype="float64")

    return load(s, d, "part_dirty").select("p_partkey", F.round(F.pandas_udf(sims, "double")("dirty_name", "clean_name"), 6).alias("sim"))


@query("udf_arrow", _sim)
def udf_arrow(s, d):
    def sims(a: pa.Array, b: pa.Array) -> pa.Array:
        return pa.array([_edit(x, y) for x, y in zip(a.to_pylist(), b.to_pylist())], pa.float64())

    return load(s, d, "part_dirty").select("p_partkey", F.round(F.arrow_udf(sims, "double")("dirty_name", "clean_name"), 6).alias("sim"))


@query("udaf_concat", "select l_orderkey, l_linenumber, count(*) as n_rows, count(distinct l_suppkey) as n_rhs, array_to_string(list_sort(list_distinct(list(l_suppkey))), ',') as rhs_values from lineitem group by l_orderkey, l_linenumber having count(distinct l_suppkey) > 1")
def udaf_concat(s, d):
    from ..operators.baselines import fd_concat_agg

    return fd_concat_agg(load(s, d, "lineitem"), ["l_orderkey", "l_linenumber"], "l_suppkey", "pandas")


@query("udtf_qgrams", "select p_name, unnest(list_distinct(list_transform(range(1, length(p_name) - 1), lambda i: substring(p_name, i, 3)))) as gram from (select distinct p_name from part)")
def udtf_qgrams(s, d):
    class Grams:
        def eval(self, text: str, q: int):
            for g in dict.fromkeys(text[i : i + q] for i in range(max(1, len(text) - q + 1))):
                yield (g,)

    s.udtf.register("make_grams", F.udtf(Grams, returnType="gram string"))
    load(s, d, "part").select("p_name").distinct().createOrReplaceTempView("_gram_names")
    return s.sql("select p_name, gram from _gram_names, lateral make_grams(p_name, 3)")


@query("fn_registered", "select p_partkey, round(1 - levenshtein(dirty_name, clean_name)::double / greatest(length(dirty_name), length(clean_name)), 6) as sim from part_dirty")
def fn_registered(s, d):
    """A SQL function, which the optimizer inlines."""
    s.sql("create or replace temporary function lev_sim(a string, b string) returns double return 1 - levenshtein(a, b) / greatest(length(a), length(b))")
    load(s, d, "part_dirty").createOrReplaceTempView("_sim_names")
    return s.sql("select p_partkey, round(lev_sim(dirty_name, clean_name), 6) as sim from _sim_names")


def _common(sql: str):
    return lambda s, d: run_sql(s, d, sql)


QUERIES = {n: _common(q) for n, q in COMMON.items()} | {n: f for n, (f, _) in BOTH.items()}
ORACLES = {n: oracle(q) for n, q in COMMON.items()} | {n: q for n, (_, q) in BOTH.items() if q}
