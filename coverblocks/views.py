"""Entity views of the given tables, each written once as SQL that Spark and DuckDB both run."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .session import table

_TEXT = "lower(trim(text))"
#: {name} stands for a table; DuckDB reads it by name.
VIEWS = {
    "part_e": "SELECT p_partkey AS eid, p_name AS n, p_brand AS b, p_type AS t, p_size AS z, CAST(floor(p_retailprice / 10) AS BIGINT) AS r FROM {part}",
    "ord_e": "SELECT o_orderkey AS eid, o_custkey AS c, o_orderstatus AS s, o_orderpriority AS p, CAST(o_orderdate AS DATE) AS d, CAST(floor(o_totalprice / 1000) AS BIGINT) AS tp FROM {orders}",
    "line_e": "SELECT l_orderkey AS o, l_partkey AS p, l_suppkey AS s, l_linenumber AS ln, l_quantity AS q, l_discount AS d, l_tax AS t, l_returnflag AS rf, l_linestatus AS ls, year(l_shipdate) * 12 + month(l_shipdate) AS sm, CAST(floor(l_extendedprice / 1000) AS BIGINT) AS xb FROM {lineitem}",
    "doc_e": f"SELECT d.doc_id AS eid, substr({_TEXT}, 1, 12) AS n1, substr({_TEXT}, 1, 40) AS n2, right({_TEXT}, 12) AS p1, right({_TEXT}, 40) AS p2, source AS d2, CAST(substr(source, 4) AS INT) % 5 AS d1, lang AS g1, n_chars AS r2, CAST(floor(n_chars / 100) AS BIGINT) AS r1, CAST(floor(least(length(text) - length(replace(text, chr(10), '')), 50) / 5) AS BIGINT) AS a1, l.quality AS quality, l.toxic AS toxic FROM {{documents}} d LEFT JOIN {{labels}} l ON d.doc_id = l.doc_id",
    "page_e": "SELECT page_id AS eid, regexp_extract(url, '://([^/]+)/', 1) AS host, regexp_extract(regexp_replace(url, '^[a-z]+://[^/]+', ''), '([0-9]+)', 1) AS num, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS hl, CAST(length(html) AS BIGINT) AS len FROM {pages}",
    "cust_e": "SELECT c_custkey AS eid, c_name AS name, c_nationkey AS nationkey, c_mktsegment AS mktsegment, c_acctbal AS acctbal FROM {customer}",
    "vec_e": "SELECT vec_id AS eid, embedding, label FROM {embeddings}",
    "ev_e": "SELECT event_id AS eid, ts, user_id, event_type, value, props FROM {events}",
}
_BIZ = """
SELECT 'A' AS feed, l_orderkey AS ok, l_linenumber AS ln, l_partkey AS pk, l_suppkey AS sk,
       concat(p_name, ' ', p_brand) AS n2, p_name AS n1, o_custkey AS c2, CAST(floor(o_custkey / 10) AS BIGINT) AS c1,
       l_partkey AS st2, CAST(floor(l_partkey / 10) AS BIGINT) AS st1, l_quantity AS no2, CAST(floor(l_quantity / 5) AS BIGINT) AS no1,
       l_suppkey AS ci2, CAST(floor(l_suppkey / 10) AS BIGINT) AS ci1, s_nationkey AS sa,
       CAST(o_orderdate AS DATE) AS z2, year(o_orderdate) * 12 + month(o_orderdate) AS z1, o_orderstatus AS ss,
       CAST(floor(l_extendedprice / 1000) AS BIGINT) AS di2, CAST(floor(l_extendedprice / 5000) AS BIGINT) AS di1
FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {supplier} ON l_suppkey = s_suppkey JOIN {part} ON l_partkey = p_partkey"""
VIEWS["biz_e"] = (
    f"WITH feed_a AS ({_BIZ}) SELECT * FROM feed_a UNION ALL "
    "SELECT 'B', ok, ln, pk, sk, CASE WHEN ok % 3 = 0 THEN NULL ELSE n2 END, n1, CASE WHEN ok % 5 = 0 THEN NULL ELSE c2 END, c1, "
    "CASE WHEN ok % 7 = 0 THEN NULL ELSE st2 END, st1, no2, no1, CASE WHEN ok % 11 = 0 THEN NULL ELSE ci2 END, ci1, sa, "
    "CASE WHEN ok % 13 = 0 THEN NULL ELSE z2 END, z1, ss, di2, di1 FROM feed_a WHERE ok % 4 = 0"
)
_TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def entity_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The view as a DataFrame; only tables that it names are opened, only columns that are used are read."""
    sql = VIEWS[name]
    return spark.sql(sql, **{t: table(spark, sf_dir, t) for t in _TABLES if "{" + t + "}" in sql})


def view_sql(name: str) -> str:
    """The same view as SQL over tables with their plain names."""
    sql = VIEWS[name]
    for t in _TABLES:
        sql = sql.replace("{" + t + "}", t)
    return sql
