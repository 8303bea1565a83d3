"""Comprehension and algebra queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import algebra as A
from ..plans import comprehension as C
from ..sources.formats import nest_turns
from ..sources.tables import load, oracle

V, K = C.Var, C.Const


def fld(v: str, f: str) -> C.Field:
    return C.Field(V(v), f)


def op(o: str, a, b) -> C.Op:
    wrap = lambda x: x if isinstance(x, C.Term) else K(x)
    return C.Op(o, wrap(a), wrap(b))


def rec(**items) -> C.Record:
    return C.Record(tuple(items.items()))


#: Comprehensions by name; each is normalised, translated and run.
COMPS = {
    "comp_sum_filter": C.Comp("sum", fld("x", "l_linenumber"), (C.Gen("x", C.Table("lineitem")), C.Pred(op("<", fld("x", "l_quantity"), 5.0)))),
    "comp_cross_set": C.Comp("set", rec(r=fld("r", "r_name"), p=fld("n", "n_regionkey")), (C.Gen("r", C.Table("region")), C.Gen("n", C.Table("nation")))),
    "comp_exists": C.Comp(
        "set", fld("c", "c_custkey"),
        (C.Gen("c", C.Table("customer")), C.Pred(C.Exists(C.Comp("bag", K(1), (C.Gen("o", C.Table("orders")), C.Pred(op("=", fld("o", "o_custkey"), fld("c", "c_custkey"))), C.Pred(op(">", fld("o", "o_totalprice"), 300000.0))))))),
    ),
    "comp_if_split": C.Comp("sum", C.If(op("<", fld("x", "l_quantity"), 10.0), K(1), fld("x", "l_linenumber")), (C.Gen("x", C.Table("lineitem")),)),
    "comp_nested_flatten": C.Comp(
        "bag", rec(name=fld("y", "n"), bal=fld("y", "b")),
        (C.Gen("y", C.Comp("bag", rec(n=fld("c", "c_name"), b=fld("c", "c_acctbal"), k=fld("c", "c_nationkey")), (C.Gen("c", C.Table("customer")), C.Pred(op(">", fld("c", "c_acctbal"), 5000.0))))), C.Pred(op("=", fld("y", "k"), 3))),
    ),
    "comp_empty": C.Comp(
        "sum", fld("x", "l_linenumber"),
        (C.Gen("x", C.Table("lineitem")), C.Pred(C.Not(C.Exists(C.Comp("bag", K(1), (C.Gen("o", C.Table("orders")), C.Pred(op("<", K(2), K(1))))))))),
    ),
    "comp_beta": C.Comp("sum", C.Apply(C.Lambda("z", op("*", V("z"), V("z"))), fld("x", "l_linenumber")), (C.Gen("x", C.Table("lineitem")), C.Bind("q", fld("x", "l_quantity")), C.Pred(op(">", V("q"), 45.0)))),
    "comp_selfjoin_fd": C.Comp(
        "set", rec(o_custkey=fld("a", "o_custkey")),
        (C.Gen("a", C.Table("orders")), C.Gen("b", C.Table("orders")), C.Pred(op("=", fld("a", "o_custkey"), fld("b", "o_custkey"))), C.Pred(op("<>", fld("a", "o_orderstatus"), fld("b", "o_orderstatus")))),
    ),
    "comp_max": C.Comp("max", fld("o", "o_totalprice"), (C.Gen("o", C.Table("orders")),)),
    "comp_all": C.Comp("all", op(">", fld("o", "o_totalprice"), 0.0), (C.Gen("o", C.Table("orders")),)),
}


def comp(name: str):
    def query(s, d):
        used: set[str] = set()

        def walk(x):
            if isinstance(x, C.Table):
                used.add(x.name)
            for p in C.parts(x):
                walk(p)

        walk(COMPS[name])
        out = A.run(COMPS[name], {t: load(s, d, t) for t in used})
        return out.select("value.*") if out.schema["value"].dataType.typeName() == "struct" else out

    return query


def nested(s, d) -> A.Context:
    return A.Context({"conv": nest_turns(load(s, d, "conversations")), "cust": load(s, d, "cust_dirty")})


TURNS = fld("c", "turns")
USER = op("=", fld("t", "role"), "user")


def unnest(s, d):
    plan = A.Reduce(A.Unnest(A.Scan("conv", "c"), TURNS, "t", USER), "bag", rec(conv_id=fld("c", "conv_id"), turn=fld("t", "turn")))
    return A.frame(plan, nested(s, d)).select("value.*")


def outer_unnest(s, d):
    late = op(">", fld("t", "turn"), 6)
    plan = A.Reduce(A.Unnest(A.Scan("conv", "c"), TURNS, "t", late, True), "bag", rec(conv_id=fld("c", "conv_id"), turn=fld("t", "turn")))
    return A.frame(plan, nested(s, d)).select("value.*")


def nest_having(s, d):
    plan = A.Nest(A.Scan("cust", "c"), (("address", fld("c", "address")),), (("n", "count", K(1)), ("least", "min", fld("c", "c_custkey"))), "n > 3")
    return A.frame(plan, nested(s, d))


def reduce_query(s, d):
    plan = A.Reduce(A.Select(A.Scan("cust", "c"), op("=", fld("c", "c_mktsegment"), "BUILDING")), "count", K(1))
    return A.frame(plan, nested(s, d))


def outer_join(s, d):
    ctx = A.Context({"n": load(s, d, "nation"), "s": load(s, d, "supplier").filter("s_acctbal > 8000")})
    plan = A.Reduce(A.Join(A.Scan("n", "n"), A.Scan("s", "s"), op("=", fld("n", "n_nationkey"), fld("s", "s_nationkey")), "left"), "bag", rec(nation=fld("n", "n_name"), supplier=fld("s", "s_suppkey")))
    return A.frame(plan, ctx).select("value.*")


def coalesced(s, d):
    """Two groupings of one input and key in one pass, each with its own condition."""
    key = (("address", fld("c", "address")),)
    one = A.Nest(A.Scan("cust", "c"), key, (("lo", "min", fld("c", "c_nationkey")), ("n", "count", K(1))), "n > 5")
    two = A.Nest(A.Scan("cust", "c"), key, (("hi", "max", fld("c", "c_nationkey")), ("m", "count", K(1))), "hi > 20")
    merged, where = A.coalesce_nests([one, two])
    ctx = nested(s, d)
    out = None
    for i, plan in enumerate((one, two)):
        k, names, having = where[i]
        cols = [F.col(names[n]).alias(n) for n in ["address", *[a[0] for a in plan.aggs]]]
        part = A.frame(merged[k], ctx).select(*cols).filter(having).select("address", F.lit(f"rule{i + 1}").alias("rule"))
        out = part if out is None else out.unionByName(part)
    return out


QUERIES = {
    **{n: comp(n) for n in COMPS},
    "alg_unnest": unnest,
    "alg_outer_unnest": outer_unnest,
    "alg_nest_having": nest_having,
    "alg_reduce": reduce_query,
    "alg_outer_join": outer_join,
    "nest_coalesced": coalesced,
}
ORACLES = {
    "comp_sum_filter": "select coalesce(sum(l_linenumber), 0)::bigint as value from lineitem where l_quantity < 5",
    "comp_cross_set": "select distinct r_name as r, n_regionkey as p from region, nation",
    "comp_exists": "select c_custkey as value from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)",
    "comp_if_split": "select sum(case when l_quantity < 10 then 1 else l_linenumber end)::bigint as value from lineitem",
    "comp_nested_flatten": "select c_name as name, c_acctbal as bal from customer where c_acctbal > 5000 and c_nationkey = 3",
    "comp_empty": "select coalesce(sum(l_linenumber), 0)::bigint as value from lineitem where not exists (select 1 from orders where 2 < 1)",
    "comp_beta": "select sum(l_linenumber * l_linenumber)::bigint as value from lineitem where l_quantity > 45",
    "comp_selfjoin_fd": "select o_custkey from orders group by o_custkey having count(distinct o_orderstatus) > 1",
    "comp_max": "select max(o_totalprice) as value from orders",
    "comp_all": "select bool_and(o_totalprice > 0) as value from orders",
    "alg_unnest": "select conv_id, turn from conversations where role = 'user'",
    "alg_outer_unnest": "select c.conv_id, t.turn from (select distinct conv_id from conversations) c left join (select * from conversations where turn > 6) t on c.conv_id = t.conv_id",
    "alg_nest_having": oracle("select address, count(*) as n, min(c_custkey) as least from cust_dirty group by address having count(*) > 3"),
    "alg_reduce": "select count(*) as value from customer where c_mktsegment = 'BUILDING'",
    "alg_outer_join": "select n_name as nation, s_suppkey as supplier from nation left join (select * from supplier where s_acctbal > 8000) on n_nationkey = s_nationkey",
    "nest_coalesced": oracle("select address, 'rule1' as rule from cust_dirty group by address having count(*) > 5 union all select address, 'rule2' from cust_dirty group by address having max(c_nationkey) > 20"),
}
