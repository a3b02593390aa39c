"""Queries for the operators around the methods: sources, sinks, joins, aggregates, windows, sets and functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from graphmatch.functions import labels as L
from graphmatch.operators.state import scratch
from graphmatch.sources.ingest import HOST, TITLE, graph_ctes, load_graph

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


# Sources and sinks


@query("scan_part", "SELECT p_partkey, p_name FROM part WHERE p_size = 11")
def scan_part(spark, sf):
    return t(spark, sf, "part").where("p_size = 11").select("p_partkey", "p_name")


@query("scan_all_counts", " UNION ALL ".join(f"SELECT '{x}' AS name, CAST(count(*) AS BIGINT) AS n FROM {x}" for x in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()))
def scan_all_counts(spark, sf):
    out = None
    for x in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c = t(spark, sf, x).agg(F.lit(x).alias("name"), F.count("*").alias("n"))
        out = c if out is None else out.unionByName(c)
    return out


@query("src_json_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def src_json_roundtrip(spark, sf):
    path = scratch(spark, "json")
    t(spark, sf, "nation").write.json(path)
    return spark.read.schema("n_nationkey int, n_name string, n_regionkey int").json(path)


@query("src_csv_edges", "SELECT CAST(n_nationkey AS BIGINT) AS src, CAST(n_regionkey AS BIGINT) AS dst, 'in_region' AS rel FROM nation")
def src_csv_edges(spark, sf):
    path = scratch(spark, "csv")
    t(spark, sf, "nation").selectExpr("n_nationkey AS src", "n_regionkey AS dst", "'in_region' AS rel").write.option("sep", "\t").csv(path)
    return spark.read.schema("src bigint, dst bigint, rel string").option("sep", "\t").csv(path)


TRIPLE = r'^<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)")\s*\.\s*$'


def parse_triples(lines: DataFrame) -> DataFrame:
    """(subject, predicate, object, literal) from lines of triples; lines that are none are left out."""
    cols = [F.regexp_extract("value", TRIPLE, i) for i in (1, 2, 3, 4)]
    return lines.where(F.col("value").rlike(TRIPLE)).select(*(c.alias(n) for c, n in zip(cols, ("subject", "predicate", "object", "literal"), strict=True)))


@query("src_triples", "SELECT concat('nation/', n_nationkey) AS subject, 'in_region' AS predicate, concat('region/', n_regionkey) AS object, '' AS literal FROM nation UNION ALL SELECT concat('nation/', n_nationkey), 'name', '', n_name FROM nation")
def src_triples(spark, sf):
    n = t(spark, sf, "nation")
    lines = n.select(F.concat(F.lit("<nation/"), "n_nationkey", F.lit("> <in_region> <region/"), "n_regionkey", F.lit("> .")).alias("value")).unionByName(n.select(F.concat(F.lit("<nation/"), "n_nationkey", F.lit('> <name> "'), "n_name", F.lit('" .')).alias("value")))
    path = scratch(spark, "triples")
    lines.write.text(path)
    return parse_triples(spark.read.text(path))


class TripleSource(DataSource):
    """A source of triples in text files: format("triples").option("path", ...)."""

    @classmethod
    def name(cls) -> str:
        return "triples"

    def schema(self) -> str:
        return "subject string, predicate string, object string"

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return TripleReader(self.options["path"])


class TripleReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        import glob

        return [InputPartition(p) for p in sorted(glob.glob(f"{self.path}/part-*"))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import re

        for line in open(partition.value, encoding="utf-8"):
            m = re.match(r'^<([^>]*)>\s+<([^>]*)>\s+[<"](.*)[>"]\s*\.\s*$', line)
            if m:
                yield m.groups()


@query("src_triple_datasource", "SELECT concat('nation/', n_nationkey) AS subject, 'in_region' AS predicate, concat('region/', n_regionkey) AS object FROM nation")
def src_triple_datasource(spark, sf):
    path = scratch(spark, "triples").removeprefix("file://")
    t(spark, sf, "nation").select(F.concat(F.lit("<nation/"), "n_nationkey", F.lit("> <in_region> <region/"), "n_regionkey", F.lit("> .")).alias("value")).write.text(path)
    spark.dataSource.register(TripleSource)
    return spark.read.format("triples").option("path", path).load()


@query("sink_index_roundtrip", "SELECT p_brand, CAST(count(*) AS BIGINT) AS n FROM part WHERE p_brand IN ('Brand#1', 'Brand#2') GROUP BY p_brand")
def sink_index_roundtrip(spark, sf):
    path = scratch(spark, "brands")
    t(spark, sf, "part").select("p_partkey", "p_brand").repartition("p_brand").sortWithinPartitions("p_partkey").write.partitionBy("p_brand").parquet(path)
    return spark.read.parquet(path).where(F.col("p_brand").isin("Brand#1", "Brand#2")).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("melt_part_attrs", " UNION ALL ".join(f"SELECT p_partkey, '{c}' AS attr, CAST({c} AS VARCHAR) AS value FROM part" for c in ("p_name", "p_brand", "p_type", "p_size")))
def melt_part_attrs(spark, sf):
    p = t(spark, sf, "part").select("p_partkey", "p_name", "p_brand", "p_type", F.col("p_size").cast("string").alias("p_size"))
    return p.unpivot("p_partkey", ["p_name", "p_brand", "p_type", "p_size"], "attr", "value")


# Filters and joins


@query("flt_range_size", "SELECT p_partkey FROM part WHERE p_size BETWEEN 27 AND 33")
def flt_range_size(spark, sf):
    return t(spark, sf, "part").where(F.col("p_size").between(27, 33)).select("p_partkey")


@query("flt_in_brand", "SELECT p_partkey FROM part WHERE p_brand IN ('Brand#3', 'Brand#7')")
def flt_in_brand(spark, sf):
    return t(spark, sf, "part").where(F.col("p_brand").isin("Brand#3", "Brand#7")).select("p_partkey")


@query("flt_contains_word", "SELECT doc_id FROM documents WHERE list_contains(string_split(regexp_replace(lower(text), '[^a-z]+', ' ', 'g'), ' '), 'licensed')")
def flt_contains_word(spark, sf):
    return t(spark, sf, "documents").where(F.array_contains(F.split(F.regexp_replace(F.lower("text"), "[^a-z]+", " "), " "), "licensed")).select("doc_id")


@query("join_edges_part_order", "SELECT l_orderkey, l_partkey, CAST(count(*) AS BIGINT) AS n, sum(l_quantity) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_size = 5 GROUP BY l_orderkey, l_partkey")
def join_edges_part_order(spark, sf):
    p = t(spark, sf, "part").where("p_size = 5").select("p_partkey")
    return t(spark, sf, "lineitem").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey", "l_partkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


@query("join_hints_equal", "SELECT CAST(count(*) AS BIGINT) AS n_hash, CAST(count(*) AS BIGINT) AS n_merge FROM orders JOIN customer ON o_custkey = c_custkey")
def join_hints_equal(spark, sf):
    o, c = t(spark, sf, "orders").select("o_custkey"), t(spark, sf, "customer").select("c_custkey")
    on = F.col("o_custkey") == F.col("c_custkey")
    a = o.hint("shuffle_hash").join(c, on).agg(F.count("*").alias("n_hash"))
    return a.crossJoin(o.join(c.hint("merge"), on).agg(F.count("*").alias("n_merge")))


@query("join_bucketed", "SELECT CAST(count(*) AS BIGINT) AS n FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING'")
def join_bucketed(spark, sf):
    """Both sides clustered by the key as they are written, so that the join needs no further exchange of either."""
    o = t(spark, sf, "orders").select("o_custkey").repartition(8, "o_custkey")
    c = t(spark, sf, "customer").where("c_mktsegment = 'BUILDING'").select("c_custkey").repartition(8, "c_custkey")
    return o.join(c.hint("merge"), F.col("o_custkey") == F.col("c_custkey")).agg(F.count("*").alias("n"))


@query("join_range_size", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON b.p_retailprice BETWEEN a.p_retailprice - 0.15 AND a.p_retailprice + 0.15 AND a.p_partkey < b.p_partkey")
def join_range_size(spark, sf):
    """A range join over bins of the width of the range: a value meets those of its bin and of the two beside it."""
    p = t(spark, sf, "part").select("p_partkey", "p_retailprice")
    a = p.select(F.col("p_partkey").alias("a"), F.col("p_retailprice").alias("x"), F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda i: F.floor(F.col("p_retailprice") / 0.15) + i)).alias("bin"))
    b = p.select(F.col("p_partkey").alias("b"), F.col("p_retailprice").alias("y"), F.floor(F.col("p_retailprice") / 0.15).alias("bin"))
    return a.join(b, "bin").where("a < b AND y BETWEEN x - 0.15 AND x + 0.15").select("a", "b")


@query("join_interval_ship", "SELECT CAST(count(*) AS BIGINT) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAY")
def join_interval_ship(spark, sf):
    j = t(spark, sf, "orders").select("o_orderkey", "o_orderdate").join(t(spark, sf, "lineitem").select("l_orderkey", "l_shipdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.where("l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAYS").agg(F.count("*").alias("n"))


@query("join_asof_events", "SELECT a.event_id, coalesce(b.event_id, -1) AS before_id FROM events a LEFT JOIN LATERAL (SELECT event_id FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'view' AND (b.ts < a.ts OR b.ts = a.ts AND b.event_id < a.event_id) ORDER BY b.ts DESC, b.event_id DESC LIMIT 1) b ON true WHERE a.event_type = 'purchase'")
def join_asof_events(spark, sf):
    """For each purchase the user's latest view before it: one window over the union, no join."""
    e = t(spark, sf, "events").where("event_type IN ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    v = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("before_id", F.coalesce(v, F.lit(-1))).where("event_type = 'purchase'").select("event_id", "before_id")


@query("semi_drill", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def semi_drill(spark, sf):
    o = t(spark, sf, "orders").where("o_orderpriority = '1-URGENT'").select("o_custkey")
    return t(spark, sf, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("anti_split", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti_split(spark, sf):
    return t(spark, sf, "customer").join(t(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("full_outer_diff", "SELECT coalesce(a.k, b.k) AS k, a.k IS NULL AS only_b FROM (SELECT DISTINCT o_custkey AS k FROM orders) a FULL JOIN (SELECT DISTINCT user_id AS k FROM events) b ON a.k = b.k WHERE a.k IS NULL OR b.k IS NULL")
def full_outer_diff(spark, sf):
    a = t(spark, sf, "orders").select(F.col("o_custkey").alias("ka")).distinct()
    b = t(spark, sf, "events").select(F.col("user_id").alias("kb")).distinct()
    return a.join(b, F.col("ka") == F.col("kb"), "full").where("ka IS NULL OR kb IS NULL").select(F.coalesce("ka", "kb").alias("k"), F.col("ka").isNull().alias("only_b"))


@query("tri_order_part_supp", "WITH l AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem), op AS (SELECT DISTINCT o, p FROM l), os AS (SELECT DISTINCT o, s FROM l), ps AS (SELECT DISTINCT p, s FROM l) SELECT CAST(count(*) AS BIGINT) AS n FROM op JOIN os USING (o) JOIN ps USING (p, s)")
def tri_order_part_supp(spark, sf):
    l = t(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p"), F.col("l_suppkey").alias("s"))  # noqa: E741
    return l.select("o", "p").distinct().join(l.select("o", "s").distinct(), "o").join(l.select("p", "s").distinct(), ["p", "s"]).agg(F.count("*").alias("n"))


@query("lateral_topn", "SELECT n_nationkey, c_custkey FROM (SELECT c_nationkey AS n_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 2")
def lateral_topn(spark, sf):
    t(spark, sf, "nation").createOrReplaceTempView("gm_n")
    t(spark, sf, "customer").createOrReplaceTempView("gm_c")
    return spark.sql("SELECT n_nationkey, c_custkey FROM gm_n, LATERAL (SELECT c_custkey FROM gm_c WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")


# Aggregates and windows


@query("agg_degree", f"WITH {graph_ctes('star')} SELECT u AS node_id, CAST(count(*) AS BIGINT) AS degree FROM both_ways GROUP BY u")
def agg_degree(spark, sf):
    return load_graph(spark, sf).both_ways().groupBy(F.col("u").alias("node_id")).agg(F.count("*").alias("degree"))


@query("agg_label_df", "SELECT w AS token, CAST(count(*) AS BIGINT) AS df FROM (SELECT DISTINCT p_partkey, unnest(string_split(p_name, ' ')) AS w FROM part) GROUP BY w")
def agg_label_df(spark, sf):
    return t(spark, sf, "part").select("p_partkey", F.explode(F.array_distinct(F.split("p_name", " "))).alias("token")).groupBy("token").agg(F.count("*").alias("df"))


@query("agg_card_f", "SELECT round(sum(n * n) / CAST(sum(n) AS DOUBLE), 6) AS card FROM (SELECT left(p_name, 3) AS k, count(*) AS n FROM part GROUP BY 1)")
def agg_card_f(spark, sf):
    n = t(spark, sf, "part").groupBy(F.left("p_name", F.lit(3))).agg(F.count("*").alias("n"))
    return n.agg(F.round(F.sum(F.col("n") * F.col("n")) / F.sum("n"), 6).alias("card"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, sf):
    return t(spark, sf, "events").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", [0.5, 0.9]).alias("quantiles"))


@query("agg_many", "SELECT c_mktsegment, arg_max(c_custkey, c_acctbal) AS richest, arg_min(c_custkey, c_acctbal) AS poorest, CAST(count(DISTINCT c_nationkey) AS BIGINT) AS nations, CAST(count(*) FILTER (WHERE c_acctbal < 0) AS BIGINT) AS negative FROM customer GROUP BY c_mktsegment")
def agg_many(spark, sf):
    return t(spark, sf, "customer").groupBy("c_mktsegment").agg(F.max_by("c_custkey", "c_acctbal").alias("richest"), F.min_by("c_custkey", "c_acctbal").alias("poorest"), F.count_distinct("c_nationkey").alias("nations"), F.count_if(F.col("c_acctbal") < 0).alias("negative"))


@query("agg_listagg", "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM region JOIN nation ON n_regionkey = r_regionkey GROUP BY r_name")
def agg_listagg(spark, sf):
    j = t(spark, sf, "region").join(t(spark, sf, "nation"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


@query("cube_type_brand", "SELECT p_type, p_brand, CAST(count(*) AS BIGINT) AS n FROM part GROUP BY CUBE (p_type, p_brand)")
def cube_type_brand(spark, sf):
    return t(spark, sf, "part").cube("p_type", "p_brand").agg(F.count("*").alias("n"))


@query("rollup_region_nation", "SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_region_nation(spark, sf):
    j = t(spark, sf, "customer").join(F.broadcast(t(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("grouping_sets_status", "SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def grouping_sets_status(spark, sf):
    t(spark, sf, "orders").createOrReplaceTempView("gm_o")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM gm_o GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")


@query("pivot_flags", "SELECT l_linestatus, CAST(count(*) FILTER (WHERE l_returnflag = 'A') AS BIGINT) AS a, CAST(count(*) FILTER (WHERE l_returnflag = 'N') AS BIGINT) AS n, CAST(count(*) FILTER (WHERE l_returnflag = 'R') AS BIGINT) AS r FROM lineitem GROUP BY l_linestatus")
def pivot_flags(spark, sf):
    p = t(spark, sf, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_linestatus"))
    return p.select("l_linestatus", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("A", "N", "R")])


@query("win_rank_parts", "SELECT p_partkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def win_rank_parts(spark, sf):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return t(spark, sf, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"))


@query("win_topk_per_type", "SELECT p_type, p_partkey FROM (SELECT p_type, p_partkey, row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3")
def win_topk_per_type(spark, sf):
    w = Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey")
    return t(spark, sf, "part").withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_type", "p_partkey")


@query("win_running_sum", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders")
def win_running_sum(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, sf, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


@query("win_lag_events", "SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS before_id, coalesce(lead(event_id) OVER w, -1) AS after_id, CAST(ntile(4) OVER w AS INTEGER) AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_events(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf, "events").select("event_id", F.lag("event_id", 1, -1).over(w).alias("before_id"), F.lead("event_id", 1, -1).over(w).alias("after_id"), F.ntile(4).over(w).alias("quarter"))


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk_global(spark, sf):
    return t(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("topk_group", "SELECT c_nationkey, c_custkey, r FROM (SELECT c_nationkey, c_custkey, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS INTEGER) AS r FROM customer) WHERE r <= 5")
def topk_group(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return t(spark, sf, "customer").select("c_nationkey", "c_custkey", F.row_number().over(w).alias("r")).where("r <= 5")


# Sets


@query("set_union_cands", "SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '1-URGENT' UNION SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")
def set_union_cands(spark, sf):
    return t(spark, sf, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("k")).union(t(spark, sf, "customer").where("c_mktsegment = 'BUILDING'").select("c_custkey")).distinct()


@query("set_intersect_tokens", "SELECT DISTINCT x AS token FROM (SELECT unnest(string_split(lower(p_name), ' ')) AS x FROM part) INTERSECT SELECT lower(p_name) FROM part UNION SELECT 'none' AS token")
def set_intersect_tokens(spark, sf):
    p = t(spark, sf, "part")
    return p.select(F.explode(F.split(F.lower("p_name"), " ")).alias("token")).intersect(p.select(F.lower("p_name"))).union(spark.createDataFrame([("none",)], "token string")).distinct()


@query("set_except_labels", "SELECT n_regionkey AS k FROM nation WHERE n_regionkey < 3 EXCEPT ALL SELECT r_regionkey FROM region")
def set_except_labels(spark, sf):
    return t(spark, sf, "nation").where("n_regionkey < 3").select(F.col("n_regionkey").alias("k")).exceptAll(t(spark, sf, "region").select("r_regionkey"))


# Functions


@query("arr_jaccard_docs", "WITH w AS (SELECT doc_id, list_distinct(string_split(lower(text), ' ')) AS s FROM documents), x AS (SELECT doc_id, len(s) AS n, unnest(s) AS w FROM w), c AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS c FROM x a JOIN x b ON a.w = b.w AND a.doc_id < b.doc_id GROUP BY ALL) SELECT a, b, round(c / CAST(na + nb - c AS DOUBLE), 6) AS jaccard FROM c WHERE c / CAST(na + nb - c AS DOUBLE) >= 0.5")
def arr_jaccard_docs(spark, sf):
    """Word-set similarity over all documents."""
    return similar_docs(t(spark, sf, "documents"))


def similar_docs(docs: DataFrame) -> DataFrame:
    """Pairs of documents whose word sets have a Jaccard similarity of 0.5 or more: (a, b, jaccard), exact.

    With words in one order, rarest first, two such sets share one of the first floor(n / 2) + 1 words of each. The pairs
    that an equi-join on those words finds go on if the words after the last shared one could still make up what
    is missing, and are then compared on their sets. Words of one document count for places but are not joined.
    """
    sets = docs.select("doc_id", F.array_distinct(F.split(F.lower("text"), " ")).alias("s")).withColumn("n", F.size("s"))
    words = sets.select("doc_id", "n", F.explode("s").alias("w"))
    common = words.groupBy("w").agg(F.count("*").alias("df")).where("df > 1")
    ordered = words.join(common, "w").groupBy("doc_id", "n").agg(F.sort_array(F.collect_list(F.struct("df", "w"))).alias("ws"))
    # Places count from the back, so that the words of one document, which come first, need not be there.
    first = ordered.select("doc_id", "n", F.posexplode(F.slice("ws", F.lit(1), F.greatest(F.lit(0), F.size("ws") - F.col("n") + F.floor(F.col("n") / 2).cast("int") + 1))).alias("i", "x"), F.size("ws").alias("m"))
    first = first.select("doc_id", "n", F.col("x.w").alias("w"), (F.col("m") - 1 - F.col("i")).alias("after"))
    x, y = (first.select(F.col("doc_id").alias(d), F.col("n").alias(f"n{d}"), F.col("after").alias(f"after_{d}"), "w") for d in "ab")
    near = x.join(y, "w").where("a < b and 2 * na >= nb and 2 * nb >= na")
    some = near.groupBy("a", "b", "na", "nb").agg(F.count("*").alias("c"), F.min("after_a").alias("after_a"), F.min("after_b").alias("after_b")).where("3 * (c + least(after_a, after_b)) >= na + nb").select("a", "b")
    u, v = (ordered.select(F.col("doc_id").alias(d), F.col("n").alias(f"n{d}"), F.col("ws.w").alias(f"s{d}")) for d in "ab")
    c = some.join(u, "a").join(v, "b").select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).alias("c"))
    jaccard = F.col("c") / (F.col("na") + F.col("nb") - F.col("c"))
    return c.where(jaccard >= 0.5).select("a", "b", F.round(jaccard, 6).alias("jaccard"))


@query("json_props_k", "SELECT event_id, CAST(props->>'k' AS INTEGER) AS k FROM events WHERE CAST(props->>'k' AS INTEGER) < 10")
def json_props_k(spark, sf):
    return t(spark, sf, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k")).where("k < 10")


@query("json_variant_k", "SELECT CAST(props->>'k' AS INTEGER) AS k, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")
def json_variant_k(spark, sf):
    return t(spark, sf, "events").groupBy(F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")).agg(F.count("*").alias("n"))


def unescape(c):
    for a, b in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        c = F.replace(c, F.lit(a), F.lit(b))
    return c


@query("html_title", f"SELECT page_id, replace(replace(replace(replace({TITLE}, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&amp;', '&') AS title FROM pages")
def html_title(spark, sf):
    return t(spark, sf, "pages").select("page_id", unescape(F.expr(TITLE)).alias("title"))


@query("html_links", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages")
def html_links(spark, sf):
    return t(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("link"))


_TEXT = r"regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', '', 'g'), '<[^>]*>', '', 'g')"


@query("html_text_length", f"SELECT page_id, CAST(length({_TEXT}) AS INTEGER) AS n_chars FROM pages")
def html_text_length(spark, sf):
    return t(spark, sf, "pages").select("page_id", F.length(F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", ""), "<[^>]*>", "")).alias("n_chars"))


@query("url_host", f"SELECT page_id, {HOST} AS host FROM pages")
def url_host(spark, sf):
    return t(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))


@query("sample_hash_nodes")
def sample_hash_nodes(spark, sf):
    """A sample that is the same on every run: nodes whose hash falls into the first of ten parts."""
    return load_graph(spark, sf).nodes.where(F.pmod(F.xxhash64("node_id", F.lit(1)), F.lit(10)) == 0).select("node_id")


@query("date_functions", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, CAST(date_diff('day', o_orderdate, TIMESTAMP '2000-01-01') AS INTEGER) AS d FROM orders")
def date_functions(spark, sf):
    return t(spark, sf, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.datediff(F.lit("2000-01-01").cast("date"), "o_orderdate").alias("d"))


# Python functions, where built-in ones do not reach


@F.pandas_udf(T.StringType())
def soundex_udf(x: pd.Series) -> pd.Series:
    codes = {c: d for d, cs in enumerate(("bfpv", "cgjkqsxz", "dt", "l", "mn", "r"), 1) for c in cs}

    def one(w: str | None) -> str | None:
        if not w:
            return w
        w = w.lower()
        out, last = w[0].upper(), codes.get(w[0], 0)
        for c in w[1:]:
            d = codes.get(c, 0)
            if d and d != last:
                out += str(d)
            if c not in "hw":
                last = d
        return (out + "000")[:4]

    return x.map(one)


@query("udf_plugin_soundex")
def udf_plugin_soundex(spark, sf):
    """A plug-in as an Arrow function beside the built-in one: parts whose first word sounds like 'rad'."""
    p = t(spark, sf, "part").select("p_partkey", F.split("p_name", " ")[0].alias("w"))
    return p.where((soundex_udf("w") == "R300") & (F.soundex("w") == "R300")).select("p_partkey", "w")


@F.udtf(returnType=T.StructType([T.StructField("tf", T.StringType()), T.StructField("key", T.StringType())]))
class ExpandLabel:
    """The transformations of one label, as rows."""

    def eval(self, label: str):
        from graphmatch.operators.learning import string_forms

        for k, v in sorted(string_forms(label or "").items()):
            yield k, v


@query("udtf_expand_label", "SELECT 'red plate' AS label, * FROM (VALUES ('abbreviation', 'r plate'), ('acronym', 'rp'), ('drop_last', 'red'), ('first_token', 'red'), ('last_token', 'plate'), ('prefix', 'red')) v(tf, key)")
def udtf_expand_label(spark, sf):
    spark.udtf.register("expand_label", ExpandLabel)
    return spark.sql("SELECT label, tf, key FROM (SELECT 'red plate' AS label), LATERAL expand_label(label)")


@query("sql_function_acronym", "SELECT r_regionkey, array_to_string(list_transform(string_split(lower(r_name), ' '), lambda x: left(x, 1)), '') AS acronym FROM region")
def sql_function_acronym(spark, sf):
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION tf_acronym(label STRING) RETURNS STRING RETURN {L.acronym(L.SPARK, L.SPARK.norm('label'))}")
    t(spark, sf, "region").createOrReplaceTempView("gm_r")
    return spark.sql("SELECT r_regionkey, tf_acronym(r_name) AS acronym FROM gm_r")
