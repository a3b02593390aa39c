"""What a user of the library calls."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphmatch.operators import baselines, learning, measures
from graphmatch.operators.index import Indexes, build_indexes
from graphmatch.operators.search import explain, search
from graphmatch.operators.state import open_graph, write_graph
from graphmatch.query import Batch, keyword_query, make, parse_query
from graphmatch.sources.ingest import Graph, load_graph
from graphmatch.streaming import streams

__all__ = ["Batch", "baselines", "build_indexes", "card", "evaluate", "explain", "keyword_query", "learning", "load_graph", "make", "open_graph", "parse_query", "search", "stream_graph", "train", "update", "write_graph"]


def train(graph: Graph, n_templates: int = 50, ratio: float = 0.3, sizes: tuple[int, ...] = (1, 2, 3), seed: int = 1, indexes: Indexes | None = None) -> tuple[dict[str, float], learning.Training]:
    """A model from manufactured queries, and the instances it was learned from."""
    made = [t for s in sizes for t in learning.inject(learning.sample_templates(graph, max(1, n_templates // len(sizes)), s, seed=seed + s), ratio, seed)]
    instances = learning.build_training(graph, made, indexes)
    return learning.train(instances)[0], instances


def update(model: dict[str, float], instances: learning.Training) -> dict[str, float]:
    """The model, trained on with further instances from where it is."""
    return learning.train(instances, model)[0]


def evaluate(matches: DataFrame, truth: DataFrame, k: int = 5) -> DataFrame:
    """(metric, value): precision, hits and mean average precision at k."""
    return measures.precision_at_k(matches, truth, k).unionByName(measures.precision_at_k(matches, truth, k, "hit")).unionByName(measures.map_at_k(matches, truth, k)).unionByName(measures.map_at_k(matches, truth, k, "standard"))


def card(graph: Graph, sample_n: int | None = None, seed: int = 1) -> DataFrame:
    """How many nodes each transformation's keys match on average; over a seeded sample of nodes, if asked."""
    from pyspark.sql import functions as F

    post = build_indexes(graph).postings
    if sample_n is None:
        return baselines.card(post)
    drawn = graph.nodes.select("node_id", F.xxhash64("node_id", F.lit(seed)).alias("h")).orderBy("h", "node_id").limit(sample_n).select("node_id")
    return baselines.card(post, drawn)


def stream_graph(spark: SparkSession, events_path: str) -> tuple[DataFrame, DataFrame]:
    """Streams of the nodes and edges that new events add."""
    e = streams.deduplicated(streams.events(spark, events_path))
    return streams.event_nodes(e), streams.event_edges(e)

