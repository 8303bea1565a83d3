"""Blocking and clustering queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import blocking as K
from ..operators.measures import block_stats
from ..operators.pairs import components, correlation_clusters, density_clusters, hierarchical_complete, hierarchical_levels, hierarchical_single
from ..sources.tables import load, oracle
from .dups import _closure, _cust, customers
from .terms import _assigned, grams_sql


def names(s, d):
    return load(s, d, "part_dirty").select("dirty_name").distinct()


def centers(s, d, k=10):
    return [r["center"] for r in K.pick_centers_step(load(s, d, "part_dict"), "term", k).orderBy("ordinal").collect()]


def with_distance(s, d):
    return customers(s, d).withColumn("dist", 1 - F.col("score"))


def ids(s, d):
    return load(s, d, "cust_dups").select("rec_id")


def vector_kmeans(s, d):
    """Multi-pass k-means over vectors by the library's means, as a check of the string variant."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    df = load(s, d, "embeddings").select("vec_id", array_to_vector("embedding").alias("features"))
    model = KMeans(k=5, seed=1, maxIter=10).fit(df)
    return model.transform(df).select("vec_id", F.col("prediction").alias("cluster"))


QUERIES = {
    "block_exact_stats": lambda s, d: block_stats(K.block_exact(load(s, d, "cust_dirty"), ["address"])),
    "block_qgram_keys": lambda s, d: K.block_qgram(names(s, d), "dirty_name", 3).select("dirty_name", "block_key"),
    "block_words": lambda s, d: K.block_words(load(s, d, "part").select("p_partkey", "p_type"), "p_type").select("p_partkey", "block_key"),
    "block_kmeans_assign": lambda s, d: K.block_onepass_kmeans(names(s, d), "dirty_name", centers(s, d)).select("dirty_name", "block_key"),
    "block_length": lambda s, d: K.block_length(names(s, d), "dirty_name", 3, 1).select("dirty_name", "block_key"),
    "block_prefix": lambda s, d: K.block_prefix(names(s, d), "dirty_name", 3).select("dirty_name", "block_key"),
    "centers_step": lambda s, d: K.pick_centers_step(load(s, d, "part_dict"), "term", 10).select(F.col("ordinal").cast("long").alias("ordinal"), "center"),
    "centers_sample": lambda s, d: K.pick_centers_sample(load(s, d, "part_dict"), "term", 10, 3),
    "kmeans_iterative": lambda s, d: K.block_kmeans_iter(load(s, d, "part_dict"), "term", 5, 4)[0].select("term", "block_key"),
    "kmeans_vectors": vector_kmeans,
    "canopy": lambda s, d: K.block_canopy(load(s, d, "part_dict"), "term", 8, 5)[0].select("term", "block_key"),
    "components": lambda s, d: components(customers(s, d)),
    "density": lambda s, d: density_clusters(customers(s, d), 2),
    "correlation": lambda s, d: correlation_clusters(customers(s, d), ids(s, d)),
    "hierarchical_single": lambda s, d: hierarchical_single(with_distance(s, d), ids(s, d), 0.2),
    "hierarchical_complete": lambda s, d: hierarchical_complete(with_distance(s, d), ids(s, d), 0.15),
    "hierarchical_levels": lambda s, d: hierarchical_levels(with_distance(s, d), ids(s, d), [0.05, 0.1, 0.2]),
}
_levels = (
    "with recursive p as (select a.rec_id as id_a, b.rec_id as id_b, 1 - (1 - levenshtein({0}, {1})::double / greatest(length({0}), length({1}))) as dist from cust_dups a join cust_dups b on a.address = b.address and a.rec_id < b.rec_id "
    "and 100 * levenshtein({0}, {1}) < 20 * greatest(length({0}), length({1}))), l as (select * from (values (0, 0.05::double), (1, 0.1::double), (2, 0.2::double)) t(level, stop)), "
    "q as (select level, id_a, id_b from p join l on dist <= stop), e as (select level, id_a as u, id_b as v from q union all select level, id_b, id_a from q), "
    "r(level, u, v) as (select level, u, v from e union select r.level, r.u, e.v from r join e on r.level = e.level and r.v = e.u), c as (select level, u, least(u, min(v)) as cluster_id from r group by level, u) "
    "select l.level::int as level, d.rec_id, coalesce(c.cluster_id, d.rec_id) as cluster_id from cust_dups d cross join l left join c on c.level = l.level and c.u = d.rec_id"
).format("(a.name || '|' || a.phone)", "(b.name || '|' || b.phone)")
_sample = "select term as center from part_dict where term is not null order by md5('{0}|' || term), term limit {1}"
_canopy = (
    f"with recursive o as (select center, row_number() over (order by md5('0|' || center), center) as i from ({_sample.format(0, 200)})), "
    "s(i, chosen) as (select 0::bigint, []::varchar[] union all select o.i, case when len(list_filter(chosen, lambda c: levenshtein(c, o.center) <= 5)) = 0 then list_append(chosen, o.center) else chosen end from s join o on o.i = s.i + 1), "
    "c as (select unnest(chosen) as center from s where i = (select max(i) from s)), d as (select term, center, levenshtein(term, center) as far, min(levenshtein(term, center)) over (partition by term) as least from part_dict, c) "
    "select term, center as block_key from d where far <= greatest(least, 8)"
)
_names = "(select distinct dirty_name as term from part_dirty)"
_density = (
    "with recursive p as (" + _cust + "), e as (select id_a as u, id_b as v from p union all select id_b, id_a from p), co as (select u from e group by u having count(*) >= 2), "
    "ce as (select e.u, e.v from e join co a on e.u = a.u join co b on e.v = b.u), r(u, v) as (select u, v from ce union select r.u, ce.v from r join ce on r.v = ce.u), "
    "cl as (select co.u, coalesce(least(co.u, min(r.v)), co.u) as c from co left join r on co.u = r.u group by co.u), "
    "bo as (select e.u, min(cl.c) as c from e join cl on e.v = cl.u where e.u not in (select u from co) group by e.u) select u as rec_id, c as cluster_id from cl union all select u, c from bo"
)
ORACLES = {
    "block_exact_stats": oracle("select count(*) as n_blocks, max(n) as max_block, round(avg(n), 6) as avg_block, sum(n * (n - 1) // 2)::bigint as comparisons from (select count(*) as n from cust_dirty group by address)"),
    "block_qgram_keys": oracle(f"select term as dirty_name, unnest({grams_sql('term', 3)}) as block_key from {_names}"),
    "block_words": "select p_partkey, unnest(list_distinct(list_filter(regexp_split_to_array(lower(p_type), '\\s+'), lambda x: x <> ''))) as block_key from part",
    "block_kmeans_assign": oracle(f"select term as dirty_name, center as block_key from {_assigned(_names, 10, 0)}"),
    "block_length": oracle(f"select term as dirty_name, unnest([(length(term) // 3 - 1)::int, (length(term) // 3)::int]) as block_key from {_names}"),
    "block_prefix": oracle(f"select term as dirty_name, substring(term, 1, 3) as block_key from {_names}"),
    "centers_step": oracle("select rn as ordinal, term as center from (select term, row_number() over (order by term) as rn, count(*) over () as n from part_dict) where rn in (select greatest(1, (j * n) // 10) from range(1, 11) t(j))"),
    "centers_sample": oracle(_sample.format(3, 10)),
    "canopy": oracle(_canopy),
    "hierarchical_levels": oracle(_levels),
    "components": oracle(_closure + "select * from c"),
    "density": oracle(_density),
    "hierarchical_single": oracle(_closure + "select d.rec_id, coalesce(c.cluster_id, d.rec_id) as cluster_id from cust_dups d left join c on d.rec_id = c.rec_id"),
}
