"""Graph families built from the tables: nodes, edges and attributes as DataFrames.

Ids are a type number times 2**48 plus the key; for nodes that are values (a brand, a host), plus 48 bits
of a hash of the value. One definition serves Spark and the SQL that checks it.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TYPES = {
    "region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "brand": 7, "part_type": 8, "segment": 9, "priority": 10, "document": 11, "source": 12, "lang": 13, "page": 14,
    "host": 15, "conversation": 16, "turn": 17, "item": 18, "quality": 19, "toxicity": 20, "vector": 21, "class": 22, "event": 23, "event_type": 24,
}
#: Nodes that stand for a value; paths don't lead through them by default.
VALUE_TYPES = ("brand", "part_type", "segment", "priority", "lang", "quality", "toxicity", "class", "event_type")
SHIFT = 1 << 48


def key_id(kind: str, key: str) -> str:
    return f"(CAST({TYPES[kind] * SHIFT} AS BIGINT) + CAST({key} AS BIGINT))"


def value_id(kind: str, value: str, duck: bool) -> str:
    digest = f"substr(md5(CAST({value} AS {'VARCHAR' if duck else 'STRING'})), 1, 12)"
    n = f"CAST(('0x' || {digest}) AS BIGINT)" if duck else f"CAST(conv({digest}, 16, 10) AS BIGINT)"
    return f"(CAST({TYPES[kind] * SHIFT} AS BIGINT) + {n})"


HOST = "regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"
PAGE_LANG = "regexp_extract(html, '<html lang=\"([a-z]+)\"', 1)"
TITLE = "regexp_extract(html, '<title>([^<]*)</title>', 1)"


def day(column: str, duck: bool) -> str:
    return f"strftime({column}, '%Y-%m-%d')" if duck else f"date_format({column}, 'yyyy-MM-dd')"


def node_sql(family: str, duck: bool = False) -> list[str]:
    """Queries of (node_id, ntype, label) whose union is the family's nodes."""
    string = "VARCHAR" if duck else "STRING"

    def plain(kind: str, table: str, key: str, label: str) -> str:
        return f"SELECT {key_id(kind, key)} AS node_id, '{kind}' AS ntype, CAST({label} AS {string}) AS label FROM {table}"

    def value(kind: str, table: str, column: str) -> str:
        return f"SELECT DISTINCT {value_id(kind, column, duck)} AS node_id, '{kind}' AS ntype, CAST({column} AS {string}) AS label FROM {table}"

    star = [
        plain("region", "region", "r_regionkey", "r_name"), plain("nation", "nation", "n_nationkey", "n_name"), plain("customer", "customer", "c_custkey", "c_name"), plain("supplier", "supplier", "s_suppkey", "s_name"),
        plain("part", "part", "p_partkey", "p_name"), plain("order", "orders", "o_orderkey", f"concat('order ', {day('o_orderdate', duck)})"), value("brand", "part", "p_brand"), value("part_type", "part", "p_type"),
        value("segment", "customer", "c_mktsegment"), value("priority", "orders", "o_orderpriority"),
    ]
    text = [
        plain("document", "documents", "doc_id", "text"), value("source", "documents", "source"), value("lang", "documents", "lang"), plain("page", "pages", "page_id", TITLE), value("host", "pages", HOST),
        f"SELECT DISTINCT {key_id('conversation', 'conv_id')} AS node_id, 'conversation' AS ntype, concat('conversation ', CAST(conv_id AS {string})) AS label FROM conversations",
        plain("turn", "conversations", "conv_id * 65536 + turn", "text"), plain("item", "benchmark", "item_id", "text"),
        value("quality", "labels", "concat('quality ', quality)"), value("toxicity", "labels", "concat('toxic ', toxic)"), plain("vector", "embeddings", "vec_id", f"concat('vector ', CAST(vec_id AS {string}))"), value("class", "embeddings", "concat('class ', label)"),
    ]
    events = [plain("event", "events", "event_id", "event_type"), value("event_type", "events", "event_type")]
    return {"star": star, "text": text, "all": star + text + events}[family]


def edge_sql(family: str, duck: bool = False) -> list[str]:
    """Queries of (src, dst, rel) whose union is the family's edges."""

    def edge(a: str, b: str, rel: str, table: str, distinct: bool = False) -> str:
        return f"SELECT {'DISTINCT ' * distinct}{a} AS src, {b} AS dst, '{rel}' AS rel FROM {table}"

    star = [
        edge(key_id("nation", "n_nationkey"), key_id("region", "n_regionkey"), "in_region", "nation"), edge(key_id("customer", "c_custkey"), key_id("nation", "c_nationkey"), "lives_in", "customer"),
        edge(key_id("supplier", "s_suppkey"), key_id("nation", "s_nationkey"), "lives_in", "supplier"), edge(key_id("order", "o_orderkey"), key_id("customer", "o_custkey"), "placed_by", "orders"),
        edge(key_id("order", "l_orderkey"), key_id("part", "l_partkey"), "contains", "lineitem", True), edge(key_id("order", "l_orderkey"), key_id("supplier", "l_suppkey"), "shipped_by", "lineitem", True),
        edge(key_id("part", "l_partkey"), key_id("supplier", "l_suppkey"), "supplied_by", "lineitem", True), edge(key_id("part", "p_partkey"), value_id("brand", "p_brand", duck), "has_brand", "part"),
        edge(key_id("part", "p_partkey"), value_id("part_type", "p_type", duck), "has_type", "part"), edge(key_id("customer", "c_custkey"), value_id("segment", "c_mktsegment", duck), "in_segment", "customer"),
        edge(key_id("order", "o_orderkey"), value_id("priority", "o_orderpriority", duck), "has_priority", "orders"),
    ]
    text = [
        edge(key_id("document", "doc_id"), value_id("source", "source", duck), "from_source", "documents"), edge(key_id("document", "doc_id"), value_id("lang", "lang", duck), "in_language", "documents"),
        edge(key_id("page", "page_id"), value_id("host", HOST, duck), "on_host", "pages"), edge(key_id("page", "page_id"), value_id("lang", PAGE_LANG, duck), "in_language", "pages"),
        edge(key_id("turn", "conv_id * 65536 + turn"), key_id("conversation", "conv_id"), "turn_of", "conversations"),
        edge(key_id("turn", "a.conv_id * 65536 + a.turn"), key_id("turn", "b.conv_id * 65536 + b.turn"), "next_turn", "conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1"),
        edge(key_id("document", "doc_id"), value_id("quality", "concat('quality ', quality)", duck), "has_quality", "labels"), edge(key_id("document", "doc_id"), value_id("toxicity", "concat('toxic ', toxic)", duck), "has_toxicity", "labels"),
        edge(key_id("vector", "vec_id"), value_id("class", "concat('class ', label)", duck), "in_class", "embeddings"),
    ]
    # A document quotes an item when it holds the item's first long line.
    line = "split_part(text, chr(10), 1)"
    text.append(
        edge(
            key_id("document", "d.doc_id"), key_id("item", "i.item_id"), "quotes",
            f"(SELECT doc_id, {'unnest(string_split(text, chr(10)))' if duck else 'explode(split(text, chr(10)))'} AS line FROM documents) d JOIN (SELECT item_id, {line} AS line FROM benchmark WHERE length({line}) >= 24) i ON d.line = i.line", True,
        )
    )
    events = [edge(key_id("event", "event_id"), key_id("customer", "user_id"), "by_user", "events"), edge(key_id("event", "event_id"), value_id("event_type", "event_type", duck), "of_type", "events")]
    return {"star": star, "text": text, "all": star + text + events}[family]


def attr_sql(family: str, duck: bool = False) -> list[str]:
    """Queries of (node_id, attr, sval, nval, unit, tval) besides the name; dates are ISO days in tval."""
    string = "VARCHAR" if duck else "STRING"

    def number(kind: str, table: str, key: str, column: str, attr: str, unit: str = "") -> str:
        return f"SELECT {key_id(kind, key)} AS node_id, '{attr}' AS attr, CAST({column} AS {string}) AS sval, CAST({column} AS DOUBLE) AS nval, '{unit}' AS unit, CAST(NULL AS {string}) AS tval FROM {table}"

    def date(kind: str, table: str, key: str, column: str, attr: str) -> str:
        d = day(column, duck)
        return f"SELECT {key_id(kind, key)} AS node_id, '{attr}' AS attr, {d} AS sval, CAST(NULL AS DOUBLE) AS nval, '' AS unit, {d} AS tval FROM {table}"

    star = [
        number("part", "part", "p_partkey", "p_size", "size", "cm"), number("part", "part", "p_partkey", "p_retailprice", "price"), number("customer", "customer", "c_custkey", "c_acctbal", "balance"),
        number("supplier", "supplier", "s_suppkey", "s_acctbal", "balance"), number("order", "orders", "o_orderkey", "o_totalprice", "total"), date("order", "orders", "o_orderkey", "o_orderdate", "date"),
    ]
    text = [number("document", "documents", "doc_id", "n_chars", "chars")]
    events = [number("event", "events", "event_id", "value", "value"), date("event", "events", "event_id", "ts", "day")]
    return {"star": star, "text": text, "all": star + text + events}[family]


TABLES = {"star": "region nation customer supplier part orders lineitem".split(), "text": "documents pages conversations benchmark labels embeddings".split()}
TABLES["all"] = TABLES["star"] + TABLES["text"] + ["events"]


@dataclass(frozen=True)
class Graph:
    """A property graph: nodes(node_id, ntype, label), edges(src, dst, rel), attrs(node_id, attr, sval, nval, unit, tval)."""

    family: str
    nodes: DataFrame
    edges: DataFrame
    attrs: DataFrame
    loose: DataFrame | None = None

    def links(self) -> DataFrame:
        """(u, v, rel): edges in both directions, some perhaps more than once; for operators that merge what is equal anyway."""
        if self.loose is None:
            return self.both_ways()
        e = self.loose.select(F.col("src").alias("u"), F.col("dst").alias("v"), "rel")
        return e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v"), "rel"))

    def both_ways(self) -> DataFrame:
        """(u, v, rel): each edge in both directions."""
        e = self.edges.select(F.col("src").alias("u"), F.col("dst").alias("v"), "rel")
        return e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v"), "rel"))


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def load_graph(spark: SparkSession, sf_dir: str, family: str = "star") -> Graph:
    """The family's graph; lazily, so that a query prunes the tables and columns that it does not need."""
    if family not in TABLES:
        raise ValueError(f"unknown graph family {family}")
    views = {t: f"gm_{abs(hash(sf_dir)):x}_{t}" for t in TABLES[family]}
    for t, v in views.items():
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(v)

    def run(queries: list[str]) -> DataFrame:
        return union([spark.sql(rename(q, views)) for q in queries])

    return Graph(family, run(node_sql(family)), run(edge_sql(family)), run(attr_sql(family)), run([q.replace("SELECT DISTINCT", "SELECT") for q in edge_sql(family)]))


def rename(sql: str, views: dict[str, str]) -> str:
    """The query with table names after FROM and JOIN replaced."""
    import re

    return re.sub(r"\b(FROM|JOIN) (\w+)", lambda m: f"{m[1]} {views.get(m[2], m[2])}", sql)


def union_sql(queries: list[str]) -> str:
    return " UNION ALL ".join(queries)


def graph_ctes(family: str) -> str:
    """Common table expressions nodes, edges, attrs and both_ways, for DuckDB."""
    return (
        f"nodes AS ({union_sql(node_sql(family, True))}), edges AS ({union_sql(edge_sql(family, True))}), attrs AS ({union_sql(attr_sql(family, True))}), "
        "both_ways AS (SELECT src AS u, dst AS v, rel FROM edges UNION ALL SELECT dst, src, rel FROM edges)"
    )
