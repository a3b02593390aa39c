"""Baselines: other weights, keyword search without structure, and a single similarity."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphmatch.functions.labels import FEATURES, W0
from graphmatch.operators import candidates as C
from graphmatch.operators import search as S
from graphmatch.operators.index import Indexes, build_indexes
from graphmatch.query import Batch
from graphmatch.sources.ingest import Graph


def equal_weights() -> dict[str, float]:
    return dict.fromkeys(W0, 1.0)


def card(postings: DataFrame, sample: DataFrame | None = None) -> DataFrame:
    """(tf, card): how many nodes a random key of each transformation matches: the mean, over the nodes' own keys, of the
    postings of the key. sample: the nodes (node_id) to draw the keys from; all by default.
    """
    size = postings.groupBy("tf", "key").agg(F.count("*").alias("n"))
    own = postings if sample is None else postings.join(sample, "node_id", "left_semi")
    drawn = own.groupBy("tf", "key").agg(F.count("*").alias("m"))
    return drawn.join(size, ["tf", "key"]).groupBy("tf").agg((F.sum(F.col("n") * F.col("m")) / F.sum("m")).alias("card"))


def selectivity_weights(postings: DataFrame, sample: DataFrame | None = None) -> dict[str, float]:
    """1 / card for the string transformations; the mean of these for what has no postings."""
    names = {b: f for f, b in FEATURES.items()}
    w = {names[r["tf"]]: 1.0 / max(r["card"], 1e-9) for r in card(postings, sample).collect()}  # a row a transformation
    mean = sum(w.values()) / max(1, len(w))
    return {f: w.get(f, mean) for f in W0}


def mean_combination(s: S.Space) -> DataFrame:
    """The best matches when a node is worth the mean weight of the transformations that it satisfies instead of their sum."""
    cands = s.cands.withColumn("f", F.round(F.col("f") / F.greatest(F.bit_count("sig"), F.lit(1)), 9))
    return S.tree_search(S.Space(s.batch, cands, s.pairs))


def single_similarity(batch: Batch, graph: Graph, tau: int = 2) -> DataFrame:
    """Search by edit distance alone, with 1 for each node within tau edits: the one predefined measure."""
    from graphmatch.functions.labels import norm
    from graphmatch.query import plain

    spark = graph.nodes.sparkSession
    rows = [(i, n.qv, plain(n.label)) for i, q in batch.queries.items() for n in q.nodes]
    q = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, qn string"))
    g = graph.nodes.select("node_id", norm("label").alias("gn"))
    hit = g.join(q, (F.abs(F.length("gn") - F.length("qn")) <= tau) & (F.levenshtein("gn", "qn", tau) >= 0))
    cands = hit.select("query_id", "qv", "node_id", F.lit(1 << FEATURES["edit"]).cast("bigint").alias("sig"), F.lit(1.0).alias("f")).distinct()
    cands = S.keep(cands)
    pairs = S.edge_pairs(cands, batch, graph, {"hop1": 1.0})
    return S.tree_search(S.Space(batch, cands, S.keep(pairs)))


def ir_keyword(batch: Batch, graph: Graph, indexes: Indexes | None = None, k: int | None = None, slope: float = 0.2) -> DataFrame:
    """Keyword ranking that accepts transformed labels and ignores the query's edges: (query_id, rank, score, nodes).

    Each query node is a keyword; its candidates are worth log(1 + n / df) over a length norm, df the candidates of the keyword.
    A node's virtual document is itself and its neighbours: the answer at a centre takes the best candidate of each keyword
    there; incomplete answers are scaled by the share of keywords they have. nodes has -1 for a keyword without one.
    """
    spark = graph.nodes.sparkSession
    idx = indexes or build_indexes(graph)
    c = S.keep(C.lookup(batch, idx).select("query_id", "qv", "node_id").distinct())
    n = graph.nodes.count()
    length = graph.nodes.select("node_id", F.size(F.split("label", " ")).alias("dl"))
    mean = length.agg(F.avg("dl")).first()[0] or 1.0
    df = c.groupBy("query_id", "qv").agg(F.count("*").alias("df"))
    scored = c.join(F.broadcast(df), ["query_id", "qv"]).join(length, "node_id").withColumn("w", F.log1p(F.lit(float(n)) / F.col("df")) / (1 - slope + slope * F.col("dl") / F.lit(float(mean))))
    both = graph.both_ways().select("u", "v").distinct()
    near = scored.join(both, scored["node_id"] == both["u"]).select("query_id", "qv", "node_id", "w", F.col("v").alias("centre")).unionByName(scored.select("query_id", "qv", "node_id", "w", F.col("node_id").alias("centre")))
    best = near.groupBy("query_id", "centre", "qv").agg(F.min_by("node_id", F.struct(-F.col("w"), F.col("node_id"))).alias("node_id"), F.max("w").alias("w"))
    sizes = F.broadcast(spark.createDataFrame([(i, len(q.nodes)) for i, q in batch.queries.items()], "query_id int, n_kw int"))
    agg = best.groupBy("query_id", "centre").agg(F.sum("w").alias("s"), F.count("*").alias("n"), F.map_from_entries(F.collect_list(F.struct("qv", "node_id"))).alias("m")).join(sizes, "query_id")
    order = {i: [x.qv for x in q.nodes] for i, q in batch.queries.items()}
    places = F.broadcast(spark.createDataFrame([(i, o) for i, o in order.items()], "query_id int, qvs array<int>"))
    rows = agg.join(places, "query_id").select("query_id", F.round(F.col("s") * F.col("n") / F.col("n_kw"), 6).alias("score"), F.transform("qvs", lambda v: F.coalesce(F.col("m")[v], F.lit(-1).cast("bigint"))).alias("nodes"))
    rows = rows.groupBy("query_id", "nodes").agg(F.max("score").alias("score"))
    return S.ranked(rows, k) if k else S.top(rows, batch)
