"""Dependency queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines as B
from ..operators.dependency import check_cfd, check_fd, check_on_prefix, two_level
from ..sources.tables import load, oracle

PREFIXED = {"line": (["l_orderkey", "l_linenumber"], ["l_suppkey"]), "order": (["l_orderkey"], ["l_returnflag"]), "part": (["l_orderkey", "l_partkey"], ["l_quantity", "l_tax"])}
PHI = (["l_orderkey", "l_linenumber"], ["l_suppkey"])


def _groups(lhs: str, rhs: str, source: str) -> str:
    return oracle(
        f"select {lhs}, count(*) as n_rows, count(distinct {rhs}) as n_rhs, array_to_string(list_sort(list_distinct(list({rhs}))), ',') as rhs_values "
        f"from {source} group by {lhs} having count(distinct {rhs}) > 1"
    )


def ladder(spark, d):
    """Rows and violating groups at sizes in the ratio 3:6:9:12:14."""
    df = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey")
    out = None
    for bound in (3, 6, 9, 12, 14):
        part = df.filter(F.col("l_orderkey") % 14 < bound)
        one = part.agg(F.count(F.lit(1)).alias("n_rows")).crossJoin(check_fd(part, *PHI, output="count").select("n_bad")).withColumn("slot_bound", F.lit(bound))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES = {
    "fd_phi_groups": lambda s, d: check_fd(load(s, d, "lineitem"), *PHI),
    "fd_phi_rows": lambda s, d: check_fd(load(s, d, "lineitem"), *PHI, output="rows"),
    "fd_phi_count": lambda s, d: check_fd(load(s, d, "lineitem"), *PHI, output="count"),
    "fd_phi_skew": lambda s, d: check_fd(load(s, d, "lineitem_skew"), *PHI),
    "fd_sizes_ladder": ladder,
    "fd_address_prefix": lambda s, d: check_fd(load(s, d, "cust_dirty"), ["address"], ["substring(phone, 1, 2)"]),
    "fd_address_nation": lambda s, d: check_fd(load(s, d, "cust_dirty"), ["address"], ["c_nationkey"]),
    "fd_multi_rhs": lambda s, d: check_fd(load(s, d, "cust_dirty"), ["address"], ["substring(phone, 1, 2)", "c_nationkey"]).select("address", "n_rows", "n_rhs"),
    "fd_part_name_brand": lambda s, d: check_fd(load(s, d, "part"), ["p_name"], ["p_brand"]),
    "fd_holds_empty": lambda s, d: check_fd(load(s, d, "orders"), ["o_orderkey"], ["o_custkey"]),
    "fd_prefix_shared": lambda s, d: check_on_prefix(load(s, d, "lineitem"), ["l_orderkey"], PREFIXED),
    "fd_two_level": lambda s, d: two_level(load(s, d, "lineitem"), ["l_returnflag"], "l_suppkey").select("l_returnflag", "n_rows", F.size("values").cast("long").alias("n_values")),
    "cfd_filtered": lambda s, d: check_cfd(load(s, d, "cust_dirty"), "c_mktsegment = 'BUILDING'", ["address"], ["c_nationkey"]),
    "cfd_constant": lambda s, d: check_cfd(load(s, d, "labels").join(load(s, d, "documents").select("doc_id", "lang"), "doc_id"), "toxic = 1", [], [], {"quality": "0"}).select("doc_id", "quality", "toxic", "lang"),
    "fd_baseline_selfjoin": lambda s, d: B.fd_self_join(load(s, d, "lineitem"), PHI[0], PHI[1][0]),
    "fd_baseline_concat": lambda s, d: B.fd_concat_agg(load(s, d, "lineitem"), PHI[0], PHI[1][0]),
    "fd_baseline_hashblock": lambda s, d: B.fd_hash_blocks(load(s, d, "lineitem"), PHI[0], PHI[1][0]),
}

_phi = _groups("l_orderkey, l_linenumber", "l_suppkey", "lineitem")
ORACLES = {
    "fd_phi_groups": _phi,
    "fd_phi_rows": "select * from lineitem where (l_orderkey, l_linenumber) in (select (l_orderkey, l_linenumber) from lineitem group by l_orderkey, l_linenumber having count(distinct l_suppkey) > 1)",
    "fd_phi_count": "select count(*) as n_groups, sum(case when k > 1 then 1 else 0 end)::bigint as n_bad from (select count(distinct l_suppkey) as k from lineitem group by l_orderkey, l_linenumber)",
    "fd_phi_skew": _groups("l_orderkey, l_linenumber", "l_suppkey", "lineitem_skew"),
    "fd_sizes_ladder": " union all ".join(
        f"select {b}::int as slot_bound, (select count(*) from lineitem where l_orderkey % 14 < {b}) as n_rows, (select count(*) from (select 1 from lineitem where l_orderkey % 14 < {b} group by l_orderkey, l_linenumber having count(distinct l_suppkey) > 1)) as n_bad"
        for b in (3, 6, 9, 12, 14)
    ),
    "fd_address_prefix": _groups("address", "substring(phone, 1, 2)", "cust_dirty"),
    "fd_address_nation": _groups("address", "c_nationkey", "cust_dirty"),
    "fd_multi_rhs": oracle("select address, count(*) as n_rows, count(distinct substring(phone, 1, 2) || '|' || c_nationkey) as n_rhs from cust_dirty group by address having count(distinct substring(phone, 1, 2) || '|' || c_nationkey) > 1"),
    "fd_part_name_brand": _groups("p_name", "p_brand", "part"),
    "fd_holds_empty": _groups("o_orderkey", "o_custkey", "orders"),
    "fd_prefix_shared": " union all ".join(
        f"select '{rule}' as rule, count(*) as n_groups, count(*) filter (where k > 1) as n_bad from (select count(distinct ({', '.join(rhs)})) as k from lineitem group by {', '.join(lhs)})" for rule, (lhs, rhs) in PREFIXED.items()
    ),
    "fd_two_level": "select l_returnflag, count(*) as n_rows, count(distinct l_suppkey) as n_values from lineitem group by l_returnflag",
    "cfd_filtered": _groups("address", "c_nationkey", "(select * from cust_dirty where c_mktsegment = 'BUILDING')"),
    "cfd_constant": "select l.doc_id, l.quality, l.toxic, d.lang from labels l join documents d on l.doc_id = d.doc_id where l.toxic = 1 and l.quality <> 0",
    "fd_baseline_selfjoin": _phi,
    "fd_baseline_concat": _phi,
    "fd_baseline_hashblock": _phi,
}
