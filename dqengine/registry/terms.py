"""Term-validation queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines as B
from ..operators.blocking import block_length, block_qgram, pick_centers_step
from ..operators.measures import accuracy
from ..operators.terms import apply_repairs, comparisons, kmeans_block, map_terms, validate_terms
from ..sources.tables import load, oracle

THETA = 0.7


def qgram(q: int):
    return lambda df, col: block_qgram(df, col, q)


def kmeans(s, d, k: int, delta: int = 0, dictionary: str = "part_dict", entry: str = "term"):
    centers = [r["center"] for r in pick_centers_step(load(s, d, dictionary), entry, k).orderBy("ordinal").collect()]
    return kmeans_block(centers, delta)


def terms(s, d, block, mode="all", theta=THETA, view="part_dirty"):
    out = validate_terms(load(s, d, view), "dirty_name", load(s, d, "part_dict"), "term", block, theta=theta, mode=mode)
    return out.select("term", "suggestion", F.round("score", 6).alias("score"))


def words(s, d, block, mode="best"):
    out = validate_terms(load(s, d, "word_dirty"), "dirty_word", load(s, d, "word_dict"), "word", block, theta=THETA, mode=mode)
    return out.select("term", "suggestion", F.round("score", 6).alias("score"))


CONFIGS = [("q2", 2, None), ("q3", 3, None), ("q4", 4, None), ("k5", 5, 0), ("k10", 10, 0), ("k20", 20, 0), ("k5d1", 5, 1), ("k10d1", 10, 1), ("k20d1", 20, 1)]


def block_for(s, d, config):
    _, n, delta = config
    return qgram(n) if delta is None else kmeans(s, d, n, delta)


def term_accuracy(s, d):
    out = None
    for config in CONFIGS:
        one = accuracy(terms(s, d, block_for(s, d, config), "best"), load(s, d, "part_dirty")).withColumn("config", F.lit(config[0]))
        out = one if out is None else out.unionByName(one)
    return out


NOISE = [(20, 0.7), (30, 0.6), (40, 0.5)]


def term_accuracy_noise(s, d):
    out = None
    for p, theta in NOISE:
        view = f"part_dirty_{p}"
        one = accuracy(terms(s, d, qgram(2), "best", theta, view), load(s, d, view)).withColumn("noise", F.lit(p))
        out = one if out is None else out.unionByName(one)
    return out


#: The surveyed thresholds: similarity above 1 - noise.
STRICT = [(20, 0.8), (30, 0.7), (40, 0.6)]


def accuracy_by_noise(s, d):
    """All blocking variants at growing noise."""
    out = None
    for p, theta in STRICT:
        view = f"part_dirty_{p}"
        for config in CONFIGS[:6]:
            one = accuracy(terms(s, d, block_for(s, d, config), "best", theta, view), load(s, d, view)).withColumn("noise", F.lit(p)).withColumn("config", F.lit(config[0]))
            out = one if out is None else out.unionByName(one)
    return out


WORDS = [("q3", 3, None), ("q4", 4, None), ("k5", 5, 0), ("k10", 10, 0), ("k20", 20, 0)]


def words_accuracy(s, d):
    """Precision and recall of the blocking variants on the large dictionary."""
    out = None
    for name, n, delta in WORDS:
        block = qgram(n) if delta is None else kmeans(s, d, n, delta, "word_dict", "word")
        one = accuracy(words(s, d, block), load(s, d, "word_dirty"), "dirty_word", "clean_word").withColumn("config", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def term_comparisons(s, d):
    rows = []
    df, dictionary = load(s, d, "part_dirty"), load(s, d, "part_dict")
    for config in CONFIGS:
        rows.append((config[0], *comparisons(df, "dirty_name", dictionary, "term", block_for(s, d, config), THETA)))
    return s.createDataFrame(rows, "config string, raw long, candidates long, found long")


def nations(s, d):
    aux = load(s, d, "nation").join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")
    out = map_terms(load(s, d, "nation_dirty"), "dirty_name", aux, "n_name", "r_name", qgram(3), THETA, "region")
    return out.select("n_nationkey", "dirty_name", "region")


QUERIES = {
    **{f"term_qgram_q{q}": (lambda s, d, q=q: terms(s, d, qgram(q))) for q in (2, 3, 4)},
    **{f"term_kmeans_k{k}": (lambda s, d, k=k: terms(s, d, kmeans(s, d, k))) for k in (5, 10, 20)},
    "term_kmeans_delta1": lambda s, d: terms(s, d, kmeans(s, d, 10, 1)),
    "term_length": lambda s, d: terms(s, d, lambda df, col: block_length(df, col, 3, 1)),
    "term_all_matches": lambda s, d: terms(s, d, qgram(3)),
    "term_best_repair": lambda s, d: terms(s, d, qgram(3), "best"),
    "term_applied": lambda s, d: apply_repairs(load(s, d, "part_dirty"), "dirty_name", terms(s, d, qgram(3), "best")).select("p_partkey", "dirty_name", "repaired"),
    "term_bruteforce_baseline": lambda s, d: B.term_cross(load(s, d, "part_dirty"), "dirty_name", load(s, d, "part_dict"), "term", THETA).withColumn("score", F.round("score", 6)),
    "term_udf_baseline": lambda s, d: B.term_cross(load(s, d, "part_dirty"), "dirty_name", load(s, d, "part_dict"), "term", THETA, True).withColumn("score", F.round("score", 6)),
    "term_multipass_baseline": lambda s, d: B.term_kmeans_multipass(load(s, d, "part_dirty"), "dirty_name", load(s, d, "part_dict"), "term", 5, THETA).withColumn("score", F.round("score", 6)),
    "term_accuracy": term_accuracy,
    "term_accuracy_noise": term_accuracy_noise,
    "term_comparisons": term_comparisons,
    "term_accuracy_by_noise": accuracy_by_noise,
    "term_words_accuracy": words_accuracy,
    "term_words_q3": lambda s, d: words(s, d, qgram(3)),
    "term_words_q4": lambda s, d: words(s, d, qgram(4)),
    "term_words_k10": lambda s, d: words(s, d, kmeans(s, d, 10, 0, "word_dict", "word")),
    "map_nation_region": nations,
}

_lev = "100 * levenshtein({a}, {b}) < {room} * greatest(length({a}), length({b}))"


def _dirty(view="part_dirty"):
    return f"(select distinct dirty_name as term from {view} where dirty_name not in (select term from part_dict))"


def grams_sql(x: str, q: int) -> str:
    return f"(case when length({x}) < {q} then [{x}] else list_distinct(list_transform(range(1, length({x}) - {q} + 2), lambda i: substring({x}, i, {q}))) end)"


def centers_sql(k: int, source="part_dict", col="term") -> str:
    return f"(select {col} as center from (select {col}, row_number() over (order by {col}) as rn, count(*) over () as n from {source}) where rn in (select greatest(1, (j * n) // {k}) from range(1, {k + 1}) t(j)))"


def _assigned(source: str, k: int, delta: int, dictionary="part_dict", col="term") -> str:
    return f"(select term, center from (select term, center, levenshtein(term, center) as d, min(levenshtein(term, center)) over (partition by term) as m from {source}, {centers_sql(k, dictionary, col)}) where d <= m + {delta})"


def met_sql(config, view="part_dirty", raw=False) -> str:
    """(term, suggestion) candidates."""
    name, n, delta = config
    if delta is None:
        a = f"(select term, unnest({grams_sql('term', n)}) as k from {_dirty(view)})"
        b = f"(select term, unnest({grams_sql('term', n)}) as k from part_dict)"
    else:
        a = f"(select term, center as k from {_assigned(_dirty(view), n, delta)})"
        b = f"(select term, center as k from {_assigned('part_dict', n, delta)})"
    return f"select {'' if raw else 'distinct'} x.term as term, y.term as suggestion from {a} x join {b} y on x.k = y.k"


def found_sql(met: str, theta=THETA) -> str:
    room = 100 - round(theta * 100)
    return f"select term, suggestion, round(1 - levenshtein(term, suggestion)::double / greatest(length(term), length(suggestion)), 6) as score from ({met}) where {_lev.format(a='term', b='suggestion', room=room)}"


def best_sql(found: str) -> str:
    return f"select term, arg_min(suggestion, (-score, suggestion)) as suggestion, max(score) as score from ({found}) group by term"


def _brute(view="part_dirty", theta=THETA) -> str:
    return found_sql(f"select t.term as term, e.term as suggestion from {_dirty(view)} t, part_dict e", theta)


def _accuracy(best: str, view: str) -> str:
    return (
        f"select errors, updates, correct, round(case when updates = 0 then 1 else correct::double / updates end, 6) as precision, round(case when errors = 0 then 1 else correct::double / errors end, 6) as recall, "
        f"round(case when correct = 0 then 0 else 2 * (correct::double / updates) * (correct::double / errors) / ((correct::double / updates) + (correct::double / errors)) end, 6) as f1 "
        f"from (select count(*) filter (where dirty_name <> clean_name) as errors, count(suggestion) as updates, count(*) filter (where suggestion = clean_name) as correct from {view} left join ({best}) r on dirty_name = r.term)"
    )


def _one(config) -> str:
    found = found_sql(met_sql(config))
    return f"select '{config[0]}' as config, (select count(*) from ({met_sql(config, raw=True)})) as raw, (select count(*) from ({met_sql(config)})) as candidates, (select count(*) from ({found})) as found"


def _words(q: int) -> str:
    dirty = "(select distinct dirty_word as term from word_dirty where dirty_word not in (select word from word_dict))"
    a, b = f"(select term, unnest({grams_sql('term', q)}) as k from {dirty})", f"(select word as term, unnest({grams_sql('word', q)}) as k from word_dict)"
    met = f"select distinct x.term as term, y.term as suggestion from {a} x join {b} y on x.k = y.k and 100 * abs(length(x.term) - length(y.term)) <= 30 * greatest(length(x.term), length(y.term))"
    return oracle(best_sql(found_sql(met)))


def _words_k(k: int) -> str:
    dirty = "(select distinct dirty_word as term from word_dirty where dirty_word not in (select word from word_dict))"
    a, b = (f"(select term, center as k from {_assigned(x, k, 0, 'word_dict', 'word')})" for x in (dirty, "(select word as term from word_dict)"))
    met = f"select distinct x.term as term, y.term as suggestion from {a} x join {b} y on x.k = y.k and 100 * abs(length(x.term) - length(y.term)) <= 30 * greatest(length(x.term), length(y.term))"
    return oracle(best_sql(found_sql(met)))


def _words_accuracy() -> str:
    parts = []
    for name, n, delta in WORDS:
        dirty = "(select distinct dirty_word as term from word_dirty where dirty_word not in (select word from word_dict))"
        if delta is None:
            a, b = f"(select term, unnest({grams_sql('term', n)}) as k from {dirty})", f"(select word as term, unnest({grams_sql('word', n)}) as k from word_dict)"
        else:
            a, b = (f"(select term, center as k from {_assigned(x, n, 0, 'word_dict', 'word')})" for x in (dirty, "(select word as term from word_dict)"))
        met = f"select distinct x.term as term, y.term as suggestion from {a} x join {b} y on x.k = y.k and 100 * abs(length(x.term) - length(y.term)) <= 30 * greatest(length(x.term), length(y.term))"
        one = _accuracy(best_sql(found_sql(met)), "word_dirty").replace("dirty_name", "dirty_word").replace("clean_name", "clean_word")
        parts.append(f"select '{name}' as config, * from ({one})")
    return oracle(" union all ".join(parts))


_q3 = found_sql(met_sql(("q3", 3, None)))
ORACLES = {
    **{f"term_qgram_q{q}": oracle(found_sql(met_sql((f"q{q}", q, None)))) for q in (2, 3, 4)},
    **{f"term_kmeans_k{k}": oracle(found_sql(met_sql((f"k{k}", k, 0)))) for k in (5, 10, 20)},
    "term_kmeans_delta1": oracle(found_sql(met_sql(("k10", 10, 1)))),
    "term_length": oracle(found_sql(f"select t.term as term, e.term as suggestion from {_dirty()} t join part_dict e on abs(length(t.term) // 3 - length(e.term) // 3) <= 1")),
    "term_all_matches": oracle(_q3),
    "term_best_repair": oracle(best_sql(_q3)),
    "term_applied": oracle(f"select p_partkey, dirty_name, coalesce(suggestion, dirty_name) as repaired from part_dirty left join ({best_sql(_q3)}) r on dirty_name = r.term"),
    "term_bruteforce_baseline": oracle(_brute()),
    "term_udf_baseline": oracle(_brute()),
    "term_accuracy": oracle(" union all ".join(f"select '{c[0]}' as config, * from ({_accuracy(best_sql(found_sql(met_sql(c))), 'part_dirty')})" for c in CONFIGS)),
    "term_accuracy_noise": oracle(" union all ".join(f"select {p} as noise, * from ({_accuracy(best_sql(found_sql(met_sql(('q2', 2, None), f'part_dirty_{p}'), theta)), f'part_dirty_{p}')})" for p, theta in NOISE)),
    "term_comparisons": oracle(" union all ".join(_one(c) for c in CONFIGS)),
    "term_accuracy_by_noise": oracle(" union all ".join(f"select {p} as noise, '{c[0]}' as config, * from ({_accuracy(best_sql(found_sql(met_sql(c, f'part_dirty_{p}'), theta)), f'part_dirty_{p}')})" for p, theta in STRICT for c in CONFIGS[:6])),
    "term_words_accuracy": _words_accuracy(),
    "term_words_q3": _words(3),
    "term_words_q4": _words(4),
    "term_words_k10": _words_k(10),
    "map_nation_region": oracle(
        "select n.n_nationkey, n.dirty_name, coalesce(r.r_name, r2.r_name) as region from nation_dirty n left join nation e on n.dirty_name = e.n_name left join region r on e.n_regionkey = r.r_regionkey "
        "left join (select dirty_name, arg_min(n_name, (levenshtein(dirty_name, n_name)::double / greatest(length(dirty_name), length(n_name)), n_name)) as near from nation_dirty, nation where dirty_name not in (select n_name from nation) and "
        + _lev.format(a="dirty_name", b="n_name", room=30)
        + f" and len(list_intersect({grams_sql('dirty_name', 3)}, {grams_sql('n_name', 3)})) > 0 group by dirty_name) b on n.dirty_name = b.dirty_name left join nation e2 on b.near = e2.n_name left join region r2 on e2.n_regionkey = r2.r_regionkey"
    ),
}
