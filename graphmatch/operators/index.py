"""String, semantic and numeric indexes, and their lookups."""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.functions import labels, semantic
from graphmatch.sources.ingest import Graph


@dataclass(frozen=True)
class Indexes:
    """postings(key, tf, node_id), numbers(node_id, attr, nval, unit) and dates(node_id, attr, tval); nodes for types."""

    postings: DataFrame
    numbers: DataFrame
    dates: DataFrame
    nodes: DataFrame


def string_postings(nodes: DataFrame, *, max_df: float | None = None, library: list[str] | None = None) -> DataFrame:
    """(key, tf, node_id). The transformations run once a distinct label, and the postings are joined back."""
    distinct = nodes.select("label").where("label is not null").distinct()
    return labels.keys_of(distinct, library, max_df=max_df).join(nodes.select("label", "node_id"), "label").select("key", "tf", "node_id")


def direct_postings(nodes: DataFrame, library: list[str] | None = None) -> DataFrame:
    """The same without the step over distinct labels: no shuffle, for graphs whose labels hardly repeat."""
    return labels.keys_of(nodes.select("node_id", "label").where("label is not null"), library).select("key", "tf", "node_id")


def label_dictionary(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """labels(label_id, label) and members(label_id, node_id): each label once, under the hash of its text.

    Ids are 64-bit hashes: among n labels two share one with a chance of n * n / 2**65; their nodes would then have the keys of both.
    """
    own = nodes.where("label is not null").select("node_id", "label", F.xxhash64("label").alias("label_id"))
    return own.select("label_id", "label").distinct(), own.select("label_id", "node_id")


def dictionary_postings(nodes: DataFrame, library: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """postings(key, tf, label_id) and members: keys are stored once a label, however many nodes have it."""
    terms, members = label_dictionary(nodes)
    return labels.keys_of(terms, library).select("key", "tf", "label_id").distinct(), members


def write_dictionary_index(graph: Graph, path: str) -> Indexes:
    """An index whose postings name labels of a dictionary; smaller than plain postings where labels repeat."""
    post, members = dictionary_postings(graph.nodes)
    post.repartition("key").sortWithinPartitions("key", "tf").write.mode("overwrite").option("parquet.bloom.filter.enabled#key", "true").parquet(f"{path}/postings")
    members.repartition("label_id").sortWithinPartitions("label_id").write.mode("overwrite").option("parquet.bloom.filter.enabled#label_id", "true").parquet(f"{path}/members")
    return open_dictionary_index(graph, path)


def open_dictionary_index(graph: Graph, path: str) -> Indexes:
    """The index as plain postings: a filter on keys reaches the scan, and the few labels that are left are joined with their nodes."""
    spark = graph.nodes.sparkSession
    post = spark.read.parquet(f"{path}/postings").join(spark.read.parquet(f"{path}/members"), "label_id").select("key", "tf", "node_id")
    return Indexes(post, graph.attrs.where("nval is not null").select("node_id", "attr", "nval", "unit"), graph.attrs.where("tval is not null").select("node_id", "attr", "tval"), graph.nodes.select("node_id", "ntype"))


def build_indexes(graph: Graph, path: str | None = None, *, max_df: float | None = None) -> Indexes:
    """Indexes of the graph; with a path, written there: postings by hash of the key and sorted within, so that a lookup
    reads few row groups; numbers and dates by ranges, so that the least and largest values of files stand for a tree.
    """
    spark = graph.nodes.sparkSession
    numbers = graph.attrs.where("nval is not null").select("node_id", "attr", "nval", "unit")
    dates = graph.attrs.where("tval is not null").select("node_id", "attr", "tval")
    if path is None:
        post = direct_postings(graph.nodes) if max_df is None else string_postings(graph.nodes, max_df=max_df)
        return Indexes(post, numbers, dates, graph.nodes.select("node_id", "ntype"))
    post = string_postings(graph.nodes, max_df=max_df)
    post.repartition("key").sortWithinPartitions("key", "tf").write.mode("overwrite").option("parquet.bloom.filter.enabled#key", "true").parquet(f"{path}/postings")
    numbers.repartitionByRange("attr", "nval").sortWithinPartitions("attr", "nval").write.mode("overwrite").parquet(f"{path}/numbers")
    dates.repartitionByRange("tval").sortWithinPartitions("tval").write.mode("overwrite").parquet(f"{path}/dates")
    graph.nodes.select("node_id", "ntype").write.mode("overwrite").parquet(f"{path}/nodes")
    return open_indexes(spark, path)


def open_indexes(spark: SparkSession, path: str) -> Indexes:
    return Indexes(*(spark.read.parquet(f"{path}/{x}") for x in ("postings", "numbers", "dates", "nodes")))


def append_index(spark: SparkSession, path: str, new_nodes: DataFrame, new_attrs: DataFrame) -> None:
    from graphmatch.operators.state import keep

    """Adds the postings of nodes that the index has not yet; work grows with what is new, but for the anti-join on ids."""
    fresh = new_nodes.join(spark.read.parquet(f"{path}/nodes").select("node_id"), "node_id", "left_anti").dropDuplicates(["node_id"])
    fresh = keep(fresh)
    attrs = new_attrs.join(fresh.select("node_id"), "node_id", "left_semi")
    direct_postings(fresh).repartition("key").sortWithinPartitions("key", "tf").write.mode("append").parquet(f"{path}/postings")
    attrs.where("nval is not null").select("node_id", "attr", "nval", "unit").write.mode("append").parquet(f"{path}/numbers")
    attrs.where("tval is not null").select("node_id", "attr", "tval").write.mode("append").parquet(f"{path}/dates")
    fresh.select("node_id", "ntype").write.mode("append").parquet(f"{path}/nodes")


def index_report(spark: SparkSession, path: str, seconds: float | None = None) -> DataFrame:
    """(index, rows, bytes, seconds) of a written index."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    rows = []
    for name in ("postings", "numbers", "dates", "nodes"):
        p = hadoop(f"{path}/{name}")
        size = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()
        rows.append((name, spark.read.parquet(f"{path}/{name}").count(), int(size), seconds))
    return spark.createDataFrame(rows, "index string, rows bigint, bytes bigint, seconds double")


def timed_build(graph: Graph, path: str) -> DataFrame:
    began = time.time()
    build_indexes(graph, path)
    return index_report(graph.nodes.sparkSession, path, time.time() - began)


def semantic_closure(spark: SparkSession, max_depth: int = 2) -> DataFrame:
    """(term, ancestor, depth): the hierarchy's closure by a recursive query."""
    edges = semantic.values_sql(semantic.HIERARCHY, "child, parent")
    return spark.sql(f"""
        WITH RECURSIVE up(term, ancestor, depth) AS (
            SELECT child, parent, 1 FROM {edges}
            UNION ALL SELECT up.term, e.parent, up.depth + 1 FROM up JOIN {edges.replace(' AS t(', ' AS e(')} ON up.ancestor = e.child WHERE up.depth < {max_depth})
        SELECT term, ancestor, depth FROM up""")


def partition_counts(postings: DataFrame) -> DataFrame:
    """(tf, keys, postings): the index's parts by transformation."""
    return postings.groupBy("tf").agg(F.countDistinct("key").alias("n_keys"), F.count("*").alias("n_postings"))
