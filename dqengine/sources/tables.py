"""Base tables and derived views, one text for Spark and DuckDB."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from ..session import importable

BASE = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

_NOISE = """select p_partkey, p_name as clean_name, case when p_partkey % 10 = 0 then concat(substring(p_name,1,1),
 repeat('x', cast(ceil(length(p_name)*{p}/100.0) as int)), substring(p_name, 2 + cast(ceil(length(p_name)*{p}/100.0) as int))) else p_name end as dirty_name from part"""

#: Views that plant noise by key arithmetic.  ``div`` is integer division; ``{words}`` stands for the text that differs.
VIEWS: dict[str, str] = {
    "cust_dirty": """select c_custkey, c_name, c_nationkey, c_mktsegment, c_acctbal,
 concat('N', cast((c_nationkey + case when c_custkey % 10 = 3 then 1 else 0 end) % 25 as string), '-', c_mktsegment, '-B', cast(c_custkey % 3 as string)) as address,
 concat(cast(10 + (c_nationkey + case when c_custkey % 20 = 7 then 1 else 0 end) % 25 as string), '-', lpad(cast((c_custkey * 7919) % 10000000 as string), 7, '0')) as phone from customer""",
    "cust_dups": """select c_custkey * 100 as rec_id, c_custkey as truth_id, address, c_name as name, phone, c_nationkey from cust_dirty
 union all select c_custkey * 100 + 1 as rec_id, c_custkey as truth_id, address, concat(substring(c_name,1,length(c_name)-2),'x',substring(c_name,length(c_name),1)) as name, concat(phone,'9') as phone, c_nationkey from cust_dirty where c_custkey % 10 = 0
 union all select c_custkey * 100 + 2 as rec_id, c_custkey as truth_id, address, concat(c_name,'z') as name, phone, c_nationkey from cust_dirty where c_custkey % 40 = 0""",
    "zipf_copies": """select c_custkey, case when (c_custkey div 10) % 100 < 34 then 1 when (c_custkey div 10) % 100 < 51 then 2 when (c_custkey div 10) % 100 < 63 then 3
 when (c_custkey div 10) % 100 < 71 then 4 when (c_custkey div 10) % 100 < 78 then 5 when (c_custkey div 10) % 100 < 84 then 6 when (c_custkey div 10) % 100 < 89 then 7
 when (c_custkey div 10) % 100 < 93 then 8 when (c_custkey div 10) % 100 < 97 then 9 else 10 end as copies from customer where c_custkey % 10 = 0""",
    "zipf_n": " union all ".join(f"select {i} as i" for i in range(1, 11)),
    "cust_dups_zipf": """select c_custkey * 100 as rec_id, c_custkey as truth_id, address, c_name as name, phone from cust_dirty
 union all select d.c_custkey * 100 + n.i as rec_id, d.c_custkey as truth_id, d.address, concat(substring(d.c_name,1,length(d.c_name)-2), chr(cast(96 + n.i as int)), substring(d.c_name,length(d.c_name),1)) as name,
 concat(d.phone, cast(n.i % 10 as string)) as phone from cust_dirty d join zipf_copies z on d.c_custkey = z.c_custkey join zipf_n n on n.i <= z.copies""",
    "part_dirty": """select p_partkey, p_name as clean_name, case when p_partkey % 10 = 0 then concat(substring(p_name,1,1), substring(p_name,3), 'x')
 when p_partkey % 10 = 5 then concat(substring(p_name,1,length(p_name)-1), 'q') else p_name end as dirty_name from part""",
    "part_dict": "select distinct p_name as term from part",
    "part_dirty_20": _NOISE.format(p=20),
    "part_dirty_30": _NOISE.format(p=30),
    "part_dirty_40": _NOISE.format(p=40),
    "word_dict": "select word from (select distinct {words} as word from documents where lang='en') t where length(word)>=8",
    "word_ranked": "select word, row_number() over (order by word) as rn from word_dict",
    "word_dirty": "select word as clean_word, rn, case when rn % 10 = 0 then concat(substring(word,1,1), substring(word,3), 'x') else word end as dirty_word from word_ranked",
    "lineitem_skew": "select case when (l_partkey * 31 + l_linenumber) % 10 = 0 then l_orderkey % 320 else l_orderkey end as l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice, l_discount from lineitem",
    "lineitem_disc": "select l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice, case when (l_partkey * 31 + l_linenumber) % 10 = 0 then cast((l_orderkey % 11) as double) / 100 else l_discount end as l_discount from lineitem",
    "lineitem_gap": "select *, case when (l_orderkey * 7 + l_linenumber) % 20 = 0 then null else l_quantity end as qty_gap from lineitem",
    "doc_titles": "select doc_id, lang, source, substring(text,1,30) as title30, n_chars from documents",
    "nation_dirty": "select n_nationkey, n_name as clean_name, n_regionkey, case when n_nationkey % 5 = 0 then concat(n_name,'X') else n_name end as dirty_name from nation",
}
_WORDS = {
    "spark": "explode(split(lower(text),'[^a-z]+'))",
    "duckdb": "unnest(regexp_split_to_array(lower(text),'[^a-z]+'))",
}


def dialect(sql: str, engine: str) -> str:
    sql = sql.replace("{words}", _WORDS[engine])
    return sql.replace(" div ", " // ") if engine == "duckdb" else sql


def _needed(sql: str) -> list[str]:
    """Views that a text names, those they need first."""
    out: list[str] = []

    def add(text: str):
        for name in dict.fromkeys(re.findall(r"\w+", text)):
            if name in VIEWS and name not in out:
                add(VIEWS[name])
                if name not in out:
                    out.append(name)

    add(sql)
    return out


def oracle(sql: str) -> str:
    """A DuckDB query with the views it names."""
    views = _needed(sql)
    if not views:
        return dialect(sql, "duckdb")
    heads = ", ".join(f"{v} as ({dialect(VIEWS[v], 'duckdb')})" for v in views)
    body = dialect(sql, "duckdb").strip()
    if body.lower().startswith("with recursive "):
        return f"with recursive {heads}, {body[len('with recursive ') :]}"
    if body.lower().startswith("with "):
        return f"with {heads}, {body[5:]}"
    return f"with {heads} {body}"


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """A Spark SQL query over the base tables of a folder and the views."""
    views = _needed(sql)
    named = set(re.findall(r"\w+", sql + " ".join(VIEWS[v] for v in views)))
    heads = [f"{t} as (select * from parquet.`{sf_dir}/{t}.parquet`)" for t in BASE if t in named]
    heads += [f"{v} as ({dialect(VIEWS[v], 'spark')})" for v in views]
    body = dialect(sql, "spark").strip()
    if body.lower().startswith("with "):
        return importable(spark).sql(f"with {', '.join(heads)}, {body[5:]}")
    return importable(spark).sql(f"with {', '.join(heads)} {body}")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A base table or a view."""
    if name in VIEWS:
        return run_sql(spark, sf_dir, f"select * from {name}")
    return importable(spark).read.parquet(f"{sf_dir}/{name}.parquet")
