"""Transformation queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import transforms as T
from ..operators.baselines import plain_traversal
from ..sources.tables import load, oracle

KEYS = ["l_orderkey", "l_linenumber", "l_partkey"]
BOTH = [T.split_date("l_shipdate"), T.fill_missing("qty_gap", into="qty_filled")]


def filled(df):
    return df.withColumn("qty_filled", F.round("qty_filled", 6))


QUERIES = {
    "plain_projection": lambda s, d: plain_traversal(load(s, d, "lineitem_gap")),
    "split_date": lambda s, d: T.transform(load(s, d, "lineitem_gap"), [T.split_date("l_shipdate")]).select(*KEYS, "year", "month", "day"),
    "fill_quantity": lambda s, d: filled(T.transform(load(s, d, "lineitem_gap"), [T.fill_missing("qty_gap", into="qty_filled")])).select(*KEYS, "qty_filled"),
    "split_fill_two_step": lambda s, d: filled(T.transform(load(s, d, "lineitem_gap"), BOTH, fuse=False)).select(*KEYS, "year", "month", "day", "qty_filled"),
    "split_fill_one_step": lambda s, d: filled(T.transform(load(s, d, "lineitem_gap"), BOTH)).select(*KEYS, "year", "month", "day", "qty_filled"),
    "split_attribute": lambda s, d: T.transform(load(s, d, "cust_dirty"), [T.split_column("phone", "-", ["prefix", "number"])]).select("c_custkey", "prefix", "number"),
    "apply_formula": lambda s, d: T.transform(load(s, d, "lineitem"), [T.formula("charge", "round(l_quantity * 1.5 + l_linenumber, 2)")]).select(*KEYS, "charge"),
    "domain_check": lambda s, d: T.check_domain(load(s, d, "lineitem").select(*KEYS, "l_quantity", "l_discount", "l_returnflag"), {"quantity": "l_quantity between 2 and 49", "discount": "l_discount < 0.1", "flag": "l_returnflag in ('A', 'N', 'R')"}),
    "fill_group_mean": lambda s, d: filled(T.fill_group_mean(load(s, d, "lineitem_gap"), "qty_gap", ["l_returnflag"], "qty_filled")).select(*KEYS, "l_returnflag", "qty_filled"),
    "fill_constant": lambda s, d: T.transform(load(s, d, "lineitem_gap"), [T.fill_missing("qty_gap", "constant", 0.0, "qty_filled")]).select(*KEYS, "qty_filled"),
}
_k = "l_orderkey, l_linenumber, l_partkey"
_fill = "round(coalesce(qty_gap, (select avg(qty_gap) from lineitem_gap)), 6) as qty_filled"
_date = "year(l_shipdate)::int as year, month(l_shipdate)::int as month, day(l_shipdate)::int as day"
_both = oracle(f"select {_k}, {_date}, {_fill} from lineitem_gap")
ORACLES = {
    "plain_projection": oracle("select * from lineitem_gap"),
    "split_date": oracle(f"select {_k}, {_date} from lineitem_gap"),
    "fill_quantity": oracle(f"select {_k}, {_fill} from lineitem_gap"),
    "split_fill_two_step": _both,
    "split_fill_one_step": _both,
    "split_attribute": oracle("select c_custkey, split_part(phone, '-', 1) as prefix, split_part(phone, '-', 2) as number from cust_dirty"),
    "apply_formula": f"select {_k}, round(l_quantity * 1.5 + l_linenumber, 2) as charge from lineitem",
    "domain_check": f"select * from (select {_k}, l_quantity, l_discount, l_returnflag, concat_ws(',', case when not (l_discount < 0.1) then 'discount' end, case when not (l_returnflag in ('A', 'N', 'R')) then 'flag' end, case when not (l_quantity between 2 and 49) then 'quantity' end) as broken from lineitem) where broken <> ''",
    "fill_group_mean": oracle(f"select {_k}, g.l_returnflag, round(coalesce(qty_gap, m), 6) as qty_filled from lineitem_gap g join (select l_returnflag, avg(qty_gap) as m from lineitem_gap group by l_returnflag) a on g.l_returnflag = a.l_returnflag"),
    "fill_constant": oracle(f"select {_k}, coalesce(qty_gap, 0.0) as qty_filled from lineitem_gap"),
}
