"""The experiment workloads: each function returns rows (experiment, setting, seconds, figures).

    python -m dqengine.experiments /root/testdata/sf0.01 [name ...]
"""

from __future__ import annotations

import json
import sys

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import baselines as B
from .operators import blocking as K
from .operators import measures as E
from .operators import transforms as X
from .operators.denial import check_dc, order_violators
from .operators.dependency import check_fd
from .operators.lineage import scratch
from .operators.duplicates import dedup, dedup_words
from .operators.terms import comparisons, kmeans_block, validate_terms
from .operators.theta import plan_regions, region_balance
from .operators.unified import FD, Dedup, clean, separate_outer_joins, standalone
from .registry import dups
from .sources import formats
from .sources.tables import load

LADDER = (3, 6, 9, 12, 14)


def _seconds(make, limit_s: float | None = None) -> dict:
    t = E.timed(make, limit_s=limit_s)
    return {"seconds": round(t.total, 3), "status": t.status}


def term_validation(s: SparkSession, d: str) -> list[dict]:
    """Blocking variants on the word dictionary: time split, comparisons, accuracy; and the cross product."""
    df, words = load(s, d, "word_dirty"), load(s, d, "word_dict")
    out = []
    made = {f"q={q}": (lambda x, c, q=q: K.block_qgram(x, c, q)) for q in (2, 3, 4)}
    for k in (5, 10, 20):
        centers = [r["center"] for r in K.pick_centers_step(words, "word", k).orderBy("ordinal").collect()]
        made[f"k={k}"] = kmeans_block(centers)
    brute = B.term_cross(df, "dirty_word", words, "word", 0.7).count()
    for name, block in made.items():
        raw, distinct, found = comparisons(df, "dirty_word", words, "word", block, 0.7)
        best = validate_terms(df, "dirty_word", words, "word", block, theta=0.7, mode="best")
        acc = E.accuracy(best, df, "dirty_word", "clean_word").first().asDict()
        t = E.timed_parts(lambda b=block: b(words, "word"), lambda _, b=block: validate_terms(df, "dirty_word", words, "word", b, theta=0.7))
        out.append({"setting": name, "seconds": round(t.total, 3), "blocking": round(t.blocking, 3), "comparisons": raw, "candidates": distinct, "completeness": round(E.completeness(found, brute), 4), **acc})
    out.append({"setting": "cross product", **_seconds(lambda: B.term_cross(df, "dirty_word", words, "word", 0.7))})
    return out


def noise(s: SparkSession, d: str) -> list[dict]:
    """Accuracy as names get dirtier and the threshold falls."""
    out = []
    for p, theta in ((20, 0.7), (30, 0.6), (40, 0.5)):
        view = f"part_dirty_{p}"
        for q in (2, 3, 4):
            best = validate_terms(load(s, d, view), "dirty_name", load(s, d, "part_dict"), "term", lambda x, c, q=q: K.block_qgram(x, c, q), theta=theta, mode="best")
            out.append({"setting": f"noise {p}, q={q}", **E.accuracy(best, load(s, d, view)).first().asDict()})
    return out


def unified(s: SparkSession, d: str) -> list[dict]:
    """Two dependencies and duplicates by address: one plan, outer joins, one by one."""
    df = load(s, d, "cust_dups")
    ops = [FD("prefix", ("address",), ("substring(phone, 1, 2)",)), FD("nation", ("address",), ("c_nationkey",)), Dedup("dup", ("address",), ("name", "phone"))]
    alone = sum(E.timed(lambda x=x: x).total for x in standalone(df, ops, "rec_id").values())
    return [
        {"setting": "one plan", **_seconds(lambda: clean(df, ops, "rec_id"))},
        {"setting": "outer joins", **_seconds(lambda: separate_outer_joins(df, ops, "rec_id"))},
        {"setting": "one by one", "seconds": round(alone, 3)},
    ]


def transformations(s: SparkSession, d: str) -> list[dict]:
    """Slowdown over a plain traversal."""
    df = load(s, d, "lineitem_gap")
    date, fill = X.split_date("l_shipdate"), X.fill_missing("qty_gap", into="filled")
    base = min(E.timed(lambda: B.plain_traversal(df)).total for _ in range(3))
    runs = {"split date": lambda: X.transform(df, [date]), "fill": lambda: X.transform(df, [fill]), "two steps": lambda: X.transform(df, [date, fill], fuse=False), "one step": lambda: X.transform(df, [date, fill])}
    return [{"setting": n, "seconds": round(t := min(E.timed(f).total for _ in range(3)), 3), "slowdown": round(t / base, 2)} for n, f in runs.items()]


def dependency_ladder(s: SparkSession, d: str) -> list[dict]:
    """(order, line) -> supplier at five sizes, from columns and from text, with its baselines."""
    out = []
    for bound in LADDER:
        df = load(s, d, "lineitem_skew").filter(F.col("l_orderkey") % 14 < bound)
        tmp = scratch(s, "ladder")
        for kind in ("parquet", "csv"):
            formats.write(df, f"{tmp}/{kind}", kind)
        schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema)
        text = formats.read(s, f"{tmp}/csv", "csv", schema)
        cols = s.read.parquet(f"{tmp}/parquet")
        lhs, rhs = ["l_orderkey", "l_linenumber"], "l_suppkey"
        runs = {
            "grouping, parquet": lambda: check_fd(cols, lhs, [rhs]), "grouping, csv": lambda: check_fd(text, lhs, [rhs]), "sorted concatenation, parquet": lambda: B.fd_concat_agg(cols, lhs, rhs),
            "hash blocks, parquet": lambda: B.fd_hash_blocks(cols, lhs, rhs), "self-join, parquet": lambda: B.fd_self_join(cols, lhs, rhs),
        }
        for n, f in runs.items():
            out.append({"setting": f"size {bound}, {n}", **_seconds(f)})
    return out


def denial_ladder(s: SparkSession, d: str) -> list[dict]:
    """Price lower, discount higher, price capped, at five sizes; plans that form all pairs are stopped after 60 s."""
    out = []
    psi = "t1.l_extendedprice < t2.l_extendedprice and t1.l_discount > t2.l_discount and t1.l_extendedprice < 910.0"
    for bound in LADDER:
        df = load(s, d, "lineitem_disc").filter(F.col("l_orderkey") % 14 < bound).select("l_orderkey", "l_extendedprice", "l_discount")
        left, right = df.filter("l_extendedprice < 910.0").toDF("a", "b", "c"), df
        on = ("b", "<", right, "l_extendedprice", "c > l_discount")
        runs = {
            "matrix": lambda: check_dc(df, psi, "count", "matrix"), "broadcast": lambda: check_dc(df, psi, "count", "broadcast"), "violators only": lambda: order_violators(df, "l_extendedprice", "l_discount", "l_extendedprice < 910.0"),
            "cross product": lambda: B.theta_cross(df.toDF("a", "b", "c"), df, "b < l_extendedprice and c > l_discount and b < 910.0"), "range overlap": lambda: B.theta_minmax(left, *on),
        }
        for n, f in runs.items():
            out.append({"setting": f"size {bound}, {n}", **_seconds(f, 60)})
        out[-1]["balance"] = round(region_balance(plan_regions(left, "b", right, "l_extendedprice", "<")[1])[0], 3)
    return out


def duplicates(s: SparkSession, d: str) -> list[dict]:
    """Customers with few and many copies, order and document blocks: split blocks against sorted whole rows."""
    out = []
    for view in ("cust_dups", "cust_dups_zipf"):
        df = load(s, d, view)
        out.append({"setting": f"{view}, split blocks", **_seconds(lambda df=df: dedup(K.block_exact(df, ["address"]), "rec_id", ["name", "phone"]))})
        out.append({"setting": f"{view}, sorted rows", **_seconds(lambda df=df: B.dedup_sorted_blocks(df, "rec_id", ["address"], ["name", "phone"], 0.8))})
        out[-2] |= E.block_stats(K.block_exact(df, ["address"])).first().asDict()
    orders = load(s, d, "orders").withColumn("price", F.col("o_totalprice").cast("decimal(18,2)").cast("string"))
    for name, df in (("all years", orders), ("one year", orders.filter("year(o_orderdate) = 1998"))):
        out.append({"setting": f"orders, {name}", **_seconds(lambda df=df: dedup(K.block_exact(df, ["year(o_orderdate)", "o_custkey"]), "o_orderkey", ["o_orderstatus", "o_orderpriority", "price"]))})
    out.append({"setting": "documents by prefix", **_seconds(lambda: dedup_words(K.block_prefix(load(s, d, "documents"), "text", 30), "doc_id", "text", 0.8))})
    return out


def nested_formats(s: SparkSession, d: str) -> list[dict]:
    """Duplicate publications from nested and flat forms of one input, with sizes on disk; and without frequent titles."""
    out = []
    for form in dups.FORMS:
        source, path = dups.stored_publications(s, d, form)
        out.append({"setting": form, **_seconds(lambda x=source: dups.publication_pairs(x)), "bytes": E.format_sizes({"x": path})["x"]})
    out.append({"setting": "uniform", **_seconds(lambda: dups.pub_uniform(s, d))})
    out.append({"setting": "sorted whole rows", **_seconds(lambda: dups.pub_sorted(s, d))})
    return out


EXPERIMENTS = {f.__name__: f for f in (term_validation, noise, unified, transformations, dependency_ladder, denial_ladder, duplicates, nested_formats)}


def main(args: list[str]) -> None:
    from .session import local_session

    spark = local_session()
    for name in args[1:] or EXPERIMENTS:
        for row in EXPERIMENTS[name](spark, args[0]):
            print(json.dumps({"experiment": name, **row}, default=str), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
