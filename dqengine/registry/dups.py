"""Duplicate-detection queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.similarity import record_sim, words
from ..operators import baselines as B
from ..operators.blocking import block_exact, block_prefix, block_qgram, pick_centers_step
from ..operators.duplicates import dedup, dedup_vectors, dedup_words, exact_by_digest, exact_duplicates, key_duplicates, nearest_vectors
from ..operators.edit_pairs import near_in_cells, shared_grams
from ..operators.lineage import scratch, settled
from ..operators.measures import pair_accuracy
from ..operators.pairs import cells_of_meeting, components, pairs_in_blocks, survivors
from ..operators.word_pairs import alike_in_runs
from ..sources import formats
from ..sources.formats import nest_turns
from ..sources.tables import load, oracle

ATTRS = ["name", "phone"]
WITHIN = 6.0
#: Pairs of addresses that are broadcast.
NEAR_ROWS = 500_000
_lev = "100 * levenshtein({a}, {b}) < {room} * greatest(length({a}), length({b}))"


def rounded(df):
    return df.withColumn("score", F.round("score", 6))


def four_digits(x):
    """``round(x, 4)`` of a distance; decimals, which are dear, decide only where a tie is near."""
    scaled = x * 10_000
    tie = F.abs(scaled - F.floor(scaled) - 0.5) < 1e-6
    return F.when(tie, F.round(x, 4)).otherwise(F.floor(scaled + 0.5) / F.lit(10_000.0))


def customers(s, d, view="cust_dups"):
    return dedup(block_exact(load(s, d, view), ["address"]), "rec_id", ATTRS, theta=0.8, once=True)


def by_grams(s, d):
    """Token blocks on the address: a pair meets where its addresses share a gram.

    Grams are matched between different addresses, each once, and rows meet by the addresses that share one: a row is not
    sent once a gram, and no pair is compared under each of its common grams.  In a cell rows of addresses that share none
    are not compared, where addresses have many rows.
    """
    text = F.make_valid_utf8(F.concat_ws("|", *ATTRS))
    rows = load(s, d, "cust_dups").filter("address is not null").select("rec_id", "address", text.alias("_t"))
    keys = settled(block_qgram(rows.select("address").distinct(), "address", 3))
    near = settled(keys.join(keys.withColumnRenamed("address", "other"), "block_key").filter("address <= other").select("address", "other").distinct())
    # found pairs are many; that their addresses share a gram is looked up, as grams of each pair are dear
    known = F.broadcast(near) if near.count() <= NEAR_ROWS else near
    slim = rows.select(F.struct("rec_id", "address").alias("_item"), "_t", F.col("address").alias("block_key"))
    a, b = F.col("a.address"), F.col("b.address")
    met = lambda cell: shared_grams(cell.column("_item").combine_chunks().field("address"), 3)
    found = near_in_cells(cells_of_meeting(slim, near), "rec_id", 0.8, meeting_keys=met)
    found = found.join(known, (F.least(a, b) == F.col("address")) & (F.greatest(a, b) == F.col("other")), "left_semi")
    return rounded(found.select(F.col("a.rec_id").alias("id_a"), F.col("b.rec_id").alias("id_b"), "score"))


def order_text(s, d):
    df = load(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderstatus", "o_orderpriority", F.col("o_totalprice").cast("decimal(18,2)").cast("string").alias("price"))
    return rounded(dedup(block_exact(df, ["year(o_orderdate)", "o_custkey"]), "o_orderkey", ["o_orderstatus", "o_orderpriority", "price"], theta=0.8))


def docs_prefix(s, d):
    df = block_exact(load(s, d, "doc_titles"), ["title30"])
    near = 10 * F.least("a.n_chars", "b.n_chars") > 8 * F.greatest("a.n_chars", "b.n_chars")
    return pairs_in_blocks(df.select("doc_id", "n_chars", "block_key"), "doc_id", near, [F.col("a.doc_id").alias("id_a"), F.col("b.doc_id").alias("id_b")])


def docs_uniform(s, d):
    """The same without the most frequent titles: those of more than ten documents."""
    df = load(s, d, "doc_titles")
    often = df.groupBy("title30").count().filter("count > 10").select("title30")
    df = block_exact(df.join(often, "title30", "left_anti"), ["title30"])
    near = 10 * F.least("a.n_chars", "b.n_chars") > 8 * F.greatest("a.n_chars", "b.n_chars")
    return pairs_in_blocks(df.select("doc_id", "n_chars", "block_key"), "doc_id", near, [F.col("a.doc_id").alias("id_a"), F.col("b.doc_id").alias("id_b")])


def docs_jaccard(s, d):
    return rounded(dedup_words(block_prefix(load(s, d, "documents"), "text", 30), "doc_id", "text", 0.8))


#: Forms that publications are kept in: (format, nested).
FORMS = {"json": ("json", True), "nested_parquet": ("parquet", True), "csv": ("csv", False), "flat_parquet": ("parquet", False)}


def stored_publications(s, d, form: str):
    """The documents as publications, written in a form and read back by declared schema: (rows, path)."""
    kind, nested = FORMS[form]
    made = formats.publications(load(s, d, "documents"))
    path = scratch(s, f"publications-{form}")
    formats.write(made if nested else formats.flat_publications(made), path, kind)
    back = formats.read(s, path, kind, formats.PUBLICATIONS if nested else formats.FLAT_PUBLICATIONS)
    return (back if nested else formats.nest_publications(back)), path


def with_body(nested):
    return nested.select("doc_id", "journal", "title", F.array_join(F.transform("parts", lambda p: p["line"]), "\n").alias("body"))


def body_pairs(df):
    return rounded(dedup_words(block_exact(df, ["journal", "title"]), "doc_id", "body", 0.8))


def publication_pairs(nested):
    """Publications of one journal and title whose parts share over four fifths of their words."""
    return body_pairs(with_body(nested))


def pub(form: str):
    def run(s, d):
        rows = stored_publications(s, d, form)[0]
        if form == "nested_parquet":
            return publication_pairs(rows)
        # the pairs read their input several times: other forms are parsed, and put together, once
        path = scratch(s, f"parsed-{form}")
        formats.write(with_body(rows), path, "parquet")
        return body_pairs(s.read.parquet(path))

    return run


def pub_uniform(s, d):
    """The same without the most frequent titles: those of more than ten publications."""
    df = stored_publications(s, d, "nested_parquet")[0]
    often = df.groupBy("journal", "title").count().filter("count > 10").select("journal", "title")
    return publication_pairs(df.join(often, ["journal", "title"], "left_anti"))


def pub_sorted(s, d):
    """Baseline: whole rows shuffled and sorted on journal and title; a title meets in one task."""
    df = stored_publications(s, d, "nested_parquet")[0].select("doc_id", "journal", "title", words(F.array_join(F.transform("parts", lambda p: p["line"]), "\n")).alias("w"))
    rows = df.dropna().repartition("journal", "title").sortWithinPartitions("journal", "title")
    return rounded(alike_in_runs(rows, ["journal", "title"], "doc_id", "w", 0.8))


def by_metric(s, d, name: str, theta: float, mode: str = "concat"):
    """Customers of one address, similar by another metric or by the mean over attributes."""
    df = block_exact(load(s, d, "cust_dups").select("rec_id", "address", "name", "phone"), ["address"])
    score = record_sim(ATTRS, "a", "b", name, mode)
    return rounded(pairs_in_blocks(df, "rec_id", score > theta, [F.col("a.rec_id").alias("id_a"), F.col("b.rec_id").alias("id_b"), score.alias("score")]))


def conv_key(df):
    """Conversations of the same roles in order and a first turn of like length."""
    key = F.concat_ws("#", F.array_join(F.transform("turns", lambda t: t["role"]), ","), F.floor(F.length(F.get("turns", F.lit(0))["text"]) / 20).cast("string"))
    return df.select("conv_id", key.alias("block_key"))


def conv_nested(s, d):
    df = conv_key(nest_turns(load(s, d, "conversations")))
    return pairs_in_blocks(df, "conv_id", F.lit(True), [F.col("a.conv_id").alias("id_a"), F.col("b.conv_id").alias("id_b")])


def conv_flat(s, d):
    """From exploded turns: the key is put together again by grouping."""
    flat = load(s, d, "conversations")
    roles = flat.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("r"), F.min_by(F.length("text"), "turn").alias("n"))
    df = roles.select("conv_id", F.concat_ws("#", F.array_join(F.transform("r", lambda t: t["role"]), ","), F.floor(F.col("n") / 20).cast("string")).alias("block_key"))
    return pairs_in_blocks(df, "conv_id", F.lit(True), [F.col("a.conv_id").alias("id_a"), F.col("b.conv_id").alias("id_b")])


def vectors(s, d):
    df = load(s, d, "embeddings").select("vec_id", "embedding")
    picks = pick_centers_step(df, "vec_id", 10).orderBy("ordinal")
    centers = [r["embedding"] for r in df.join(F.broadcast(picks), df["vec_id"] == picks["center"]).orderBy("ordinal").collect()]
    found = dedup_vectors(nearest_vectors(df, "embedding", centers), "vec_id", "embedding", WITHIN, once=True)
    return found.select("id_a", "id_b", four_digits(F.col("dist")).alias("dist"))


def truth(df):
    a, b = df.select("rec_id", "truth_id").alias("a"), df.select("rec_id", "truth_id").alias("b")
    return a.join(b, (F.col("a.truth_id") == F.col("b.truth_id")) & (F.col("a.rec_id") < F.col("b.rec_id"))).select(F.col("a.rec_id").alias("id_a"), F.col("b.rec_id").alias("id_b"))


QUERIES = {
    "dup_exact_rows": lambda s, d: exact_duplicates(load(s, d, "cust_dups").select("address", F.substring("phone", 1, 4).alias("area")), ["address", "area"]),
    "dup_exact_docs": lambda s, d: exact_by_digest(load(s, d, "documents"), "text", "doc_id"),
    "dup_key_attrs": lambda s, d: key_duplicates(load(s, d, "orders"), ["o_custkey", "o_orderdate"]),
    "dup_customer_block": lambda s, d: rounded(customers(s, d)),
    "dup_customer_qgram": by_grams,
    "dup_customer_zipf": lambda s, d: rounded(customers(s, d, "cust_dups_zipf")),
    "dup_orders_year_cust": order_text,
    "dup_docs_prefix": docs_prefix,
    "dup_docs_uniform": docs_uniform,
    "dup_docs_jaccard": docs_jaccard,
    "dup_conv_nested": conv_nested,
    "dup_conv_flat": conv_flat,
    **{f"dup_pub_{form}": pub(form) for form in FORMS},
    "dup_pub_uniform": pub_uniform,
    "dup_pub_sorted_baseline": pub_sorted,
    "dup_customer_mean": lambda s, d: by_metric(s, d, "lev", 0.85, "mean"),
    "dup_customer_hamming": lambda s, d: by_metric(s, d, "hamming", 0.9),
    "dup_embeddings_euclid": vectors,
    "dup_clusters": lambda s, d: components(customers(s, d)),
    "dup_survivors": lambda s, d: survivors(load(s, d, "cust_dups").select("rec_id", "name"), "rec_id", components(customers(s, d))),
    "dup_quality": lambda s, d: pair_accuracy(customers(s, d), truth(load(s, d, "cust_dups")), once=True),
    "dup_quality_zipf": lambda s, d: pair_accuracy(customers(s, d, "cust_dups_zipf"), truth(load(s, d, "cust_dups_zipf")), once=True),
    "dup_sorted_baseline": lambda s, d: rounded(B.dedup_sorted_blocks(load(s, d, "cust_dups"), "rec_id", ["address"], ATTRS, 0.8)),
    "dup_crossproduct_baseline": lambda s, d: rounded(B.sim_cross(load(s, d, "cust_dups"), "rec_id", ATTRS, 0.8)),
}


def _pairs(view: str, on: str, extra: str = "") -> str:
    ta, tb = "(a.name || '|' || a.phone)", "(b.name || '|' || b.phone)"
    return f"select a.rec_id as id_a, b.rec_id as id_b, round(1 - levenshtein({ta}, {tb})::double / greatest(length({ta}), length({tb})), 6) as score from {view} a join {view} b on {on} and a.rec_id < b.rec_id and {_lev.format(a=ta, b=tb, room=20)} {extra}"


_cust = _pairs("cust_dups", "a.address = b.address")
_zipf = _pairs("cust_dups_zipf", "a.address = b.address")
_grams = "list_distinct(list_transform(range(1, length({0}.address) - 1), lambda i: substring({0}.address, i, 3)))"
_ot = "({0}.o_orderstatus || '|' || {0}.o_orderpriority || '|' || cast({0}.o_totalprice::decimal(18,2) as varchar))"
_w = "list_distinct(list_filter(regexp_split_to_array(lower({0}), '\\s+'), lambda x: x <> ''))"
_pub = (
    "with w as (select doc_id, lang as journal, substring(text, 1, 30) as title, " + _w.format("text") + " as ws from documents), "
    "u as (select * from w where {0}) select a.doc_id as id_a, b.doc_id as id_b, round(len(list_intersect(a.ws, b.ws))::double / (len(a.ws) + len(b.ws) - len(list_intersect(a.ws, b.ws))), 6) as score "
    "from u a join u b on a.journal = b.journal and a.title = b.title and a.doc_id < b.doc_id and len(list_intersect(a.ws, b.ws))::double / (len(a.ws) + len(b.ws) - len(list_intersect(a.ws, b.ws))) > 0.8"
)
_mean = "(1 - levenshtein(a.{0}, b.{0})::double / greatest(length(a.{0}), length(b.{0})))"
_means = f"({_mean.format('name')} + {_mean.format('phone')}) / 2"
_joined = "({0}.name || '|' || {0}.phone)"
_same = f"len(list_filter(list_zip(string_split({_joined.format('a')}, ''), string_split({_joined.format('b')}, '')), lambda z: z[1] = z[2]))::double / greatest(length({_joined.format('a')}), length({_joined.format('b')}))"
_by = "select a.rec_id as id_a, b.rec_id as id_b, round({0}, 6) as score from cust_dups a join cust_dups b on a.address = b.address and a.rec_id < b.rec_id and {0} > {1}"
_conv = "select a.conv_id as id_a, b.conv_id as id_b from k a join k b on a.key = b.key and a.conv_id < b.conv_id"
_conv_k = "with k as (select conv_id, string_agg(role, ',' order by turn) || '#' || (length(arg_min(text, turn)) // 20) as key from conversations group by conv_id) " + _conv
_quality = (
    "with f as ({0}), t as (select a.rec_id as id_a, b.rec_id as id_b from {1} a join {1} b on a.truth_id = b.truth_id and a.rec_id < b.rec_id), "
    "c as (select (select count(*) from t) as errors, (select count(*) from f) as updates, (select count(*) from f join t using (id_a, id_b)) as correct) "
    "select errors, updates, correct, round(correct::double / updates, 6) as precision, round(correct::double / errors, 6) as recall, round(2 * (correct::double / updates) * (correct::double / errors) / ((correct::double / updates) + (correct::double / errors)), 6) as f1 from c"
)
_closure = (
    "with recursive p as (" + _cust + "), e as (select id_a as u, id_b as v from p union all select id_b, id_a from p), "
    "r(u, v) as (select u, v from e union select r.u, e.v from r join e on r.v = e.u), "
    "c as (select u as rec_id, least(u, min(v)) as cluster_id from r group by u) "
)
ORACLES = {
    "dup_exact_rows": oracle("select address, substring(phone, 1, 4) as area, count(*) as n_rows from cust_dups group by address, substring(phone, 1, 4) having count(*) > 1"),
    "dup_exact_docs": "select md5(text) as digest, count(*) as n_rows, min(doc_id) as first_id from documents group by md5(text) having count(*) > 1",
    "dup_key_attrs": "select o_custkey, o_orderdate, count(*) as n_rows from orders group by o_custkey, o_orderdate having count(*) > 1",
    "dup_customer_block": oracle(_cust),
    "dup_customer_qgram": oracle(_pairs("cust_dups", f"len(list_intersect({_grams.format('a')}, {_grams.format('b')})) > 0")),
    "dup_customer_zipf": oracle(_zipf),
    "dup_orders_year_cust": f"select a.o_orderkey as id_a, b.o_orderkey as id_b, round(1 - levenshtein({_ot.format('a')}, {_ot.format('b')})::double / greatest(length({_ot.format('a')}), length({_ot.format('b')})), 6) as score from orders a join orders b on year(a.o_orderdate) = year(b.o_orderdate) and a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey and {_lev.format(a=_ot.format('a'), b=_ot.format('b'), room=20)}",
    "dup_docs_prefix": oracle(f"select a.doc_id as id_a, b.doc_id as id_b from doc_titles a join doc_titles b on a.title30 = b.title30 and a.doc_id < b.doc_id and 10 * least(a.n_chars, b.n_chars) > 8 * greatest(a.n_chars, b.n_chars)"),
    "dup_docs_uniform": oracle(f"select a.doc_id as id_a, b.doc_id as id_b from doc_titles a join doc_titles b on a.title30 = b.title30 and a.doc_id < b.doc_id and 10 * least(a.n_chars, b.n_chars) > 8 * greatest(a.n_chars, b.n_chars) where a.title30 not in (select title30 from doc_titles group by title30 having count(*) > 10)"),
    "dup_docs_jaccard": "with w as (select doc_id, substring(text, 1, 30) as k, " + _w.format("text") + " as ws from documents) select a.doc_id as id_a, b.doc_id as id_b, round(len(list_intersect(a.ws, b.ws))::double / (len(a.ws) + len(b.ws) - len(list_intersect(a.ws, b.ws))), 6) as score from w a join w b on a.k = b.k and a.doc_id < b.doc_id and len(list_intersect(a.ws, b.ws))::double / (len(a.ws) + len(b.ws) - len(list_intersect(a.ws, b.ws))) > 0.8",
    **{f"dup_pub_{form}": _pub.format("true") for form in (*FORMS, "sorted_baseline")},
    "dup_pub_uniform": _pub.format("(lang, substring(text, 1, 30)) not in (select (lang, substring(text, 1, 30)) from documents group by 1 having count(*) > 10)").replace("where (lang, substring(text, 1, 30)) not", "where (journal, title) not"),
    "dup_customer_mean": oracle(_by.format(_means, 0.85)),
    "dup_customer_hamming": oracle(_by.format(_same, 0.9)),
    "dup_conv_nested": _conv_k,
    "dup_conv_flat": _conv_k,
    "dup_embeddings_euclid": f"with r as (select vec_id, embedding, row_number() over (order by vec_id) as rn, count(*) over () as n from embeddings), c as (select vec_id as cid, embedding as ce, row_number() over (order by vec_id) as i from r where rn in (select (j * n) // 10 from range(1, 11) t(j))), a as (select vec_id, embedding, arg_min(i, (list_distance(embedding::double[], ce::double[]), i)) as b from r, c group by vec_id, embedding) select x.vec_id as id_a, y.vec_id as id_b, round(list_distance(x.embedding::double[], y.embedding::double[]), 4) as dist from a x join a y on x.b = y.b and x.vec_id < y.vec_id and list_distance(x.embedding::double[], y.embedding::double[]) < {WITHIN}",
    "dup_clusters": oracle(_closure + "select * from c"),
    "dup_survivors": oracle(_closure + "select rec_id, name from cust_dups where rec_id not in (select rec_id from c where rec_id <> cluster_id)"),
    "dup_quality": oracle(_quality.format(_cust, "cust_dups")),
    "dup_quality_zipf": oracle(_quality.format(_zipf, "cust_dups_zipf")),
    "dup_sorted_baseline": oracle(_cust),
    "dup_crossproduct_baseline": oracle(_pairs("cust_dups", "true")),
}
