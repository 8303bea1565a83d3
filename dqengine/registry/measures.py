"""The measures themselves as queries: what they report that does not depend on the machine."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import measures as E
from ..operators.baselines import plain_traversal
from ..operators.blocking import block_exact, block_qgram
from ..operators.duplicates import dedup
from ..operators.lineage import scratch
from ..operators.terms import validate_terms
from ..operators.transforms import split_date, transform
from ..sources.tables import load
from .dups import FORMS, stored_publications


def timings(s, d):
    """Each clock over a cleaning task: how it ended, and whether its parts add up."""
    customers, lines = load(s, d, "cust_dups"), load(s, d, "lineitem")
    task = lambda: dedup(block_exact(customers, ["address"]), "rec_id", ["name", "phone"], once=True)
    path = scratch(s, "timed")
    whole = E.timed(task, path)
    parts = E.timed_parts(lambda: block_qgram(load(s, d, "part_dict"), "term", 3), lambda _: validate_terms(load(s, d, "part_dirty"), "dirty_name", load(s, d, "part_dict"), "term", lambda x, c: block_qgram(x, c, 3)))
    slow = E.slowdown(lambda: transform(lines, [split_date("l_shipdate")]), lambda: plain_traversal(lines))
    stopped = E.timed(lambda: lines.crossJoin(lines.withColumnsRenamed({c: f"{c}_2" for c in lines.columns})), limit_s=0.5)
    rows = [
        ("response time", whole.status, whole.total > 0 and not s.read.parquet(path).isEmpty()),
        ("blocking and similarity", parts.status, abs(parts.total - parts.blocking - parts.verify) < 0.01),
        ("slowdown", "done", slow > 0),
        ("stopped at its age", stopped.status, stopped.total >= 0.5),
    ]
    return s.createDataFrame(rows, "measure string, status string, holds boolean")


def sizes(s, d):
    """Whether each stored form has bytes, and text forms more than nested Parquet."""
    found = E.format_sizes({form: stored_publications(s, d, form)[1] for form in FORMS})
    return s.createDataFrame([(form, n > 0, n > found["nested_parquet"] or FORMS[form][0] == "parquet") for form, n in found.items()], "form string, written boolean, text_is_larger boolean")


def reduction(s, d):
    """Share of the cross product that blocks spare, and of all matches that they find."""
    terms, dirty = load(s, d, "part_dict"), load(s, d, "part_dirty").select(F.col("dirty_name").alias("term")).distinct().join(load(s, d, "part_dict"), "term", "left_anti")
    out = []
    for q in (2, 3, 4):
        a, b = block_qgram(dirty, "term", q), block_qgram(terms, "term", q).withColumnRenamed("term", "entry")
        met = a.join(b, "block_key").select("term", "entry").distinct().count()
        out.append((q, round(E.reduction(met, dirty.count(), terms.count()), 6)))
    return s.createDataFrame(out, "q int, spared double")


_dirty = "(select distinct dirty_name as term from part_dirty where dirty_name not in (select term from part_dict))"
QUERIES = {"measure_timings": timings, "measure_sizes": sizes, "measure_reduction": reduction}


def _oracles() -> dict[str, str]:
    from ..sources.tables import oracle
    from .terms import met_sql

    spared = " union all ".join(f"select {q} as q, round(1 - (select count(*) from ({met_sql((f'q{q}', q, None))}))::double / ((select count(*) from {_dirty}) * (select count(*) from part_dict)), 6) as spared" for q in (2, 3, 4))
    names = ("response time", "done"), ("blocking and similarity", "done"), ("slowdown", "done"), ("stopped at its age", "stopped")
    return {
        "measure_timings": " union all ".join(f"select '{n}' as measure, '{x}' as status, true as holds" for n, x in names),
        "measure_sizes": " union all ".join(f"select '{form}' as form, true as written, true as text_is_larger" for form in FORMS),
        "measure_reduction": oracle(spared),
    }


ORACLES = _oracles()
