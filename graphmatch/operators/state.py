"""Materialised state: checkpoints in the folder that the cluster names, and graphs written once and searched often."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.operators.index import Indexes, build_indexes, open_indexes
from graphmatch.sources.ingest import Graph


def own_folder(spark: SparkSession, name: str) -> str:
    """A folder of this machine, for local sessions without a shared one, as in tests; on a cluster its executors would not see it."""
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
    return tempfile.mkdtemp(prefix=f"{name}-")


def keep(df: DataFrame) -> DataFrame:
    """The rows in the shared folder, with the lineage cut; a folder of our own is set only where the session has none."""
    spark = df.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or own_folder(spark, "graph"))
    return df.checkpoint()


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder in the shared one; a local one only where none is set, as in tests."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}" if base else f"{own_folder(spark, name)}/{name}"


class Adjacency(Graph):
    """A graph whose edges are stored in both directions already."""

    def links(self) -> DataFrame:
        return self.both_ways()

    def both_ways(self) -> DataFrame:
        return self.edges.select(F.col("src").alias("u"), F.col("dst").alias("v"), "rel")


def write_graph(graph: Graph, path: str) -> tuple[Graph, Indexes]:
    """The graph and its indexes as files: edges in both directions, by hash of their first node and sorted within, so that
    bloom filters tell which files have the edges of a few candidates; attributes by name and value. Edges are made once for both directions.
    """
    spark = graph.nodes.sparkSession
    graph.nodes.repartition("node_id").sortWithinPartitions("node_id").write.mode("overwrite").parquet(f"{path}/graph_nodes")
    ways = F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    both = graph.edges.select(ways.alias("e"), "rel").select("e.src", "e.dst", "rel")
    both.repartition("src").sortWithinPartitions("src").write.mode("overwrite").option("parquet.bloom.filter.enabled#src", "true").parquet(f"{path}/graph_edges")
    graph.attrs.write.mode("overwrite").parquet(f"{path}/graph_attrs")
    written = open_graph(spark, path, graph.family)
    build_indexes(written, f"{path}/index")
    return written, open_indexes(spark, f"{path}/index")


def open_graph(spark: SparkSession, path: str, family: str = "star") -> Graph:
    return Adjacency(family, *(spark.read.parquet(f"{path}/graph_{x}") for x in ("nodes", "edges", "attrs")))
