"""The commerce graph: every label is one SQL text over the given tables, read by Spark and by DuckDB alike.

Vertex ids are ``code * 2**52 + key`` with one code for each label, edge ids
likewise in their own space. Texts name tables as ``{customer}``.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession

from patternspark.model import LabelStore

SPAN = 2**52
VERTEX_CODES = {x: k + 1 for k, x in enumerate("Customer Nation Region Supplier Part Order PartName Segment Opener Followup Turn Document Language Source Page Host Vector Cluster Passage".split())}
EDGE_CODES = {x: k + 1 for k, x in enumerate("writtenBy answers refers livesIn likes buysFrom lists vips placed contains suppliedBy inRegion basedIn mentions next inLanguage fromSource onHost inCluster".split())}


def vid(label: str, key: str) -> str:
    return f"CAST({VERTEX_CODES[label] * SPAN} + {key} AS BIGINT)"


def eid(label: str, key: str) -> str:
    return f"CAST({EDGE_CODES[label] * SPAN} + {key} AS BIGINT)"


RANKED = "SELECT event_id, ts, user_id, event_type, value, props, CAST(ts AS DATE) AS day, row_number() OVER (PARTITION BY event_type, CAST(ts AS DATE) ORDER BY ts, event_id) AS r FROM {events}"
NAMES = "SELECT p_name, min(p_partkey) AS k FROM {part} GROUP BY p_name"
SEGMENTS = "SELECT s, row_number() OVER (ORDER BY s) AS k FROM (SELECT DISTINCT c_mktsegment AS s FROM {customer}) q"
LANGS = "SELECT s, row_number() OVER (ORDER BY s) AS k FROM (SELECT DISTINCT lang AS s FROM {documents}) q"
SOURCES = "SELECT s, row_number() OVER (ORDER BY s) AS k FROM (SELECT DISTINCT source AS s FROM {documents}) q"
HOST = "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"
HOSTS = f"SELECT s, row_number() OVER (ORDER BY s) AS k FROM (SELECT DISTINCT {HOST} AS s FROM {{pages}}) q"
MESSAGE = f"CASE WHEN r = 1 THEN {vid('Opener', 'event_id')} ELSE {vid('Followup', 'event_id')} END"
EVENT_PROPS = "ts, value, event_type AS kind, user_id AS userid, CAST(r AS BIGINT) AS rank, props"

VERTICES: dict[str, str] = {
    "Customer": f"SELECT {vid('Customer', 'c_custkey')} AS id, c_custkey AS custkey, c_name AS name, c_nationkey AS nationkey, c_acctbal AS acctbal, c_mktsegment AS segment FROM {{customer}}",
    "Nation": f"SELECT {vid('Nation', 'n_nationkey')} AS id, n_name AS name, n_regionkey AS regionkey FROM {{nation}}",
    "Region": f"SELECT {vid('Region', 'r_regionkey')} AS id, r_name AS name FROM {{region}}",
    "Supplier": f"SELECT {vid('Supplier', 's_suppkey')} AS id, s_name AS name, s_nationkey AS nationkey, s_acctbal AS acctbal FROM {{supplier}}",
    "Part": f"SELECT {vid('Part', 'p_partkey')} AS id, p_name AS name, p_brand AS brand, p_type AS type, p_size AS size, p_retailprice AS price FROM {{part}}",
    "Order": f"SELECT {vid('Order', 'o_orderkey')} AS id, o_orderstatus AS status, o_totalprice AS totalprice, o_orderdate AS orderdate, o_orderpriority AS priority FROM {{orders}}",
    "PartName": f"SELECT {vid('PartName', 'k')} AS id, p_name AS name FROM ({NAMES}) n",
    "Segment": f"SELECT {vid('Segment', 'k')} AS id, s AS name FROM ({SEGMENTS}) n",
    "Opener": f"SELECT {vid('Opener', 'event_id')} AS id, {EVENT_PROPS} FROM ({RANKED}) e WHERE r = 1",
    "Followup": f"SELECT {vid('Followup', 'event_id')} AS id, {EVENT_PROPS} FROM ({RANKED}) e WHERE r > 1",
    "Turn": f"SELECT {vid('Turn', 'conv_id * 1000 + turn')} AS id, conv_id AS conv, turn, role, length(text) AS chars FROM {{conversations}}",
    "Document": f"SELECT {vid('Document', 'd.doc_id')} AS id, d.lang, d.source, d.n_chars AS chars, CAST(l.quality AS INT) AS quality, CAST(l.toxic AS INT) AS toxic FROM {{documents}} d LEFT JOIN {{labels}} l ON d.doc_id = l.doc_id",
    "Language": f"SELECT {vid('Language', 'k')} AS id, s AS name FROM ({LANGS}) n",
    "Source": f"SELECT {vid('Source', 'k')} AS id, s AS name FROM ({SOURCES}) n",
    "Page": f"SELECT {vid('Page', 'page_id')} AS id, url FROM {{pages}}",
    "Host": f"SELECT {vid('Host', 'k')} AS id, s AS name FROM ({HOSTS}) n",
    "Vector": f"SELECT {vid('Vector', 'vec_id')} AS id, label AS cluster FROM {{embeddings}}",
    "Cluster": f"SELECT {vid('Cluster', 'label')} AS id, CAST(label AS BIGINT) AS number FROM (SELECT DISTINCT label FROM {{embeddings}}) c",
    "Passage": f"SELECT {vid('Passage', 'item_id')} AS id, text FROM {{benchmark}}",
}

REFERS = "SELECT event_id, user_id, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS nxt FROM {events} WHERE event_type = 'signup'"
ENDS: dict[str, tuple[str, str]] = {
    "writtenBy": ("Opener Followup", "Customer"), "answers": ("Followup", "Opener Followup"), "refers": ("Customer", "Customer"), "livesIn": ("Customer", "Nation"),
    "likes": ("Customer", "PartName"), "buysFrom": ("Customer", "Supplier"), "lists": ("Segment", "Customer"), "vips": ("Segment", "Customer"), "placed": ("Customer", "Order"),
    "contains": ("Order", "Part"), "suppliedBy": ("Part", "Supplier"), "inRegion": ("Nation", "Region"), "basedIn": ("Supplier", "Nation"), "mentions": ("Customer", "Customer"),
    "next": ("Turn", "Turn"), "inLanguage": ("Document", "Language"), "fromSource": ("Document", "Source"), "onHost": ("Page", "Host"), "inCluster": ("Vector", "Cluster"),
}
EDGES: dict[str, str] = {
    "writtenBy": f"SELECT {eid('writtenBy', 'event_id')} AS id, {MESSAGE} AS sid, {vid('Customer', 'user_id')} AS tid, ts FROM ({RANKED}) e",
    "answers": f"SELECT {eid('answers', 'e.event_id')} AS id, {vid('Followup', 'e.event_id')} AS sid, CASE WHEN p.r = 1 THEN {vid('Opener', 'p.event_id')} ELSE {vid('Followup', 'p.event_id')} END AS tid FROM ({RANKED}) e JOIN ({RANKED}) p ON e.event_type = p.event_type AND e.day = p.day AND CAST(floor(e.r / 2) AS BIGINT) = p.r WHERE e.r > 1",
    "refers": f"SELECT {eid('refers', 'q.event_id')} AS id, {vid('Customer', 'q.user_id')} AS sid, {vid('Customer', 'q.nxt')} AS tid, e.ts FROM ({REFERS}) q JOIN {{events}} e ON q.event_id = e.event_id WHERE q.nxt IS NOT NULL",
    "livesIn": f"SELECT {eid('livesIn', 'c_custkey')} AS id, {vid('Customer', 'c_custkey')} AS sid, {vid('Nation', 'c_nationkey')} AS tid FROM {{customer}}",
    "likes": f"SELECT {eid('likes', 'c * 1000000 + k')} AS id, {vid('Customer', 'c')} AS sid, {vid('PartName', 'k')} AS tid FROM (SELECT DISTINCT o_custkey AS c, n.k AS k FROM {{orders}} JOIN {{lineitem}} ON o_orderkey = l_orderkey JOIN {{part}} p ON l_partkey = p_partkey JOIN ({NAMES}) n ON p.p_name = n.p_name WHERE l_quantity >= 45) q",
    "buysFrom": f"SELECT {eid('buysFrom', 'c * 1000000 + s')} AS id, {vid('Customer', 'c')} AS sid, {vid('Supplier', 's')} AS tid, firstYear FROM (SELECT o_custkey AS c, l_suppkey AS s, CAST(min(year(o_orderdate)) AS INT) AS firstYear FROM {{orders}} JOIN {{lineitem}} ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' AND l_quantity >= 45 GROUP BY o_custkey, l_suppkey) q",
    "lists": f"SELECT {eid('lists', 'c_custkey')} AS id, {vid('Segment', 'k')} AS sid, {vid('Customer', 'c_custkey')} AS tid FROM {{customer}} JOIN ({SEGMENTS}) n ON c_mktsegment = n.s",
    "vips": f"SELECT {eid('vips', 'c_custkey')} AS id, {vid('Segment', 'k')} AS sid, {vid('Customer', 'c_custkey')} AS tid FROM {{customer}} JOIN ({SEGMENTS}) n ON c_mktsegment = n.s WHERE c_acctbal > 9000",
    "placed": f"SELECT {eid('placed', 'o_orderkey')} AS id, {vid('Customer', 'o_custkey')} AS sid, {vid('Order', 'o_orderkey')} AS tid FROM {{orders}}",
    "contains": f"SELECT {eid('contains', 'l_orderkey * 1000 + n')} AS id, {vid('Order', 'l_orderkey')} AS sid, {vid('Part', 'l_partkey')} AS tid, l_quantity AS quantity, l_suppkey AS suppkey FROM (SELECT l_orderkey, l_partkey, l_quantity, l_suppkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS n FROM {{lineitem}}) q",
    "suppliedBy": f"SELECT {eid('suppliedBy', 'p * 1000000 + s')} AS id, {vid('Part', 'p')} AS sid, {vid('Supplier', 's')} AS tid FROM (SELECT DISTINCT l_partkey AS p, l_suppkey AS s FROM {{lineitem}}) q",
    "inRegion": f"SELECT {eid('inRegion', 'n_nationkey')} AS id, {vid('Nation', 'n_nationkey')} AS sid, {vid('Region', 'n_regionkey')} AS tid FROM {{nation}}",
    "basedIn": f"SELECT {eid('basedIn', 's_suppkey')} AS id, {vid('Supplier', 's_suppkey')} AS sid, {vid('Nation', 's_nationkey')} AS tid FROM {{supplier}}",
    "mentions": f"SELECT {eid('mentions', 'event_id')} AS id, {vid('Customer', 'user_id')} AS sid, {vid('Customer', 'k')} AS tid FROM (SELECT event_id, user_id, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT) AS k FROM {{events}}) q",
    "next": f"SELECT {eid('next', 'a.conv_id * 1000 + a.turn')} AS id, {vid('Turn', 'a.conv_id * 1000 + a.turn')} AS sid, {vid('Turn', 'b.conv_id * 1000 + b.turn')} AS tid FROM {{conversations}} a JOIN {{conversations}} b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    "inLanguage": f"SELECT {eid('inLanguage', 'doc_id')} AS id, {vid('Document', 'doc_id')} AS sid, {vid('Language', 'k')} AS tid FROM {{documents}} JOIN ({LANGS}) n ON lang = n.s",
    "fromSource": f"SELECT {eid('fromSource', 'doc_id')} AS id, {vid('Document', 'doc_id')} AS sid, {vid('Source', 'k')} AS tid FROM {{documents}} JOIN ({SOURCES}) n ON source = n.s",
    "onHost": f"SELECT {eid('onHost', 'page_id')} AS id, {vid('Page', 'page_id')} AS sid, {vid('Host', 'k')} AS tid FROM {{pages}} JOIN ({HOSTS}) n ON {HOST} = n.s",
    "inCluster": f"SELECT {eid('inCluster', 'vec_id')} AS id, {vid('Vector', 'vec_id')} AS sid, {vid('Cluster', 'label')} AS tid FROM {{embeddings}}",
}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SELECTIVITY = {"high": ("name", "Customer#000000007"), "medium": ("nationkey", 3), "low": ("segment", "BUILDING")}


def commerce(spark: SparkSession, sf_dir: str) -> LabelStore:
    """Lazy tables of every label; nothing is read before a pattern asks for it."""

    def derived(sql: str) -> DataFrame:
        used = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if f"{{{t}}}" in sql}
        return spark.sql(sql, **used)

    opened = lambda texts: {k: partial(derived, sql) for k, sql in texts.items()}
    ends = {k: (a.split(), b.split()) for k, (a, b) in ENDS.items()}
    vertices: dict[str, Callable[[], DataFrame]] = opened(VERTICES)
    return LabelStore(spark, vertices, opened(EDGES), ends)


def sql_tables(*names: str) -> str:
    """WITH clause for other engines: ``v_Label`` and ``e_label`` tables, for the labels named."""
    plain = {t: t for t in TABLES}
    parts = [f"{'v' if n in VERTICES else 'e'}_{n} AS ({(VERTICES | EDGES)[n].format(**plain)})" for n in names]
    return "WITH RECURSIVE " + ", ".join(parts)
