"""Matches of query edges: paths of up to d hops between candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphmatch.functions.labels import SPARK, W0, name_matches, norm
from graphmatch.query import Batch
from graphmatch.sources.ingest import SHIFT, TYPES, VALUE_TYPES, Graph


def through() -> str:
    """A condition on v: nodes that stand for values are no intermediates."""
    codes = ", ".join(str(TYPES[t]) for t in VALUE_TYPES)
    return f"floor(v / {SHIFT}) NOT IN ({codes})"


def edge_pairs(cands: DataFrame, batch: Batch, graph: Graph, weights: dict[str, float] | None = None, d: int = 1, through_values: bool = False) -> DataFrame:
    """(query_id, qe, qa, qb, a, b, hops, mid, f_e): for each query edge the candidate pairs with a path of at most d hops, with the
    fewest hops and the smallest intermediates; hops beyond the direct edge start from candidates on both sides and meet.

    Directions of data edges do not matter. A named relation adds its weight to direct edges with that name (named 2), and that of a
    transformed name to those that a transformation of their name leads to it (named 1).
    """
    if d < 1 or d > 3:
        raise ValueError("paths have 1 to 3 hops")
    w = weights or W0
    spark = cands.sparkSession
    q = F.broadcast(batch.edges(spark))
    both = graph.links()
    c = cands.select("query_id", "qv", "node_id")
    a = c.join(q, [c["query_id"] == q["query_id"], c["qv"] == q["qa"]]).select(c["query_id"], "qe", "qa", "qb", q["rel"].alias("want"), "implicit", F.col("node_id").alias("a"))
    b = c.join(q, [c["query_id"] == q["query_id"], c["qv"] == q["qb"]]).select(c["query_id"], "qe", F.col("node_id").alias("b"))
    step = a.join(both.withColumnRenamed("rel", "r"), F.col("a") == F.col("u")).select("query_id", "qe", "qa", "qb", "want", "implicit", "a", "v", "r")
    named = F.lit(0)
    if any(e.rel for x in batch.queries.values() for e in x.edges):
        step = step.withColumn("rn", F.when(F.col("want").isNotNull(), norm("r")))
        named = F.when(F.col("rn") == F.col("want"), 2).when(F.expr(name_matches(SPARK, "rn", "want")), 1).otherwise(0)
    direct = step.withColumnRenamed("v", "b").join(b, ["query_id", "qe", "b"]).select("query_id", "qe", "qa", "qb", "implicit", "a", "b", F.lit(1).alias("hops"), F.lit(None).cast("array<bigint>").alias("mid"), named.alias("named"))
    found = direct
    if d >= 2:
        inner = step if through_values else step.where(through())
        left = inner.select("query_id", "qe", "qa", "qb", "implicit", "a", F.col("v").alias("m")).where("m <> a").distinct()
        right = b.join(both, F.col("b") == F.col("u")).where("true" if through_values else through()).select("query_id", "qe", "b", F.col("v").alias("m")).where("m <> b").distinct()
        two = left.join(right, ["query_id", "qe", "m"]).where("a <> b").groupBy("query_id", "qe", "qa", "qb", "implicit", "a", "b").agg(F.array(F.min("m")).alias("mid"))
        found = found.unionByName(two.withColumns({"hops": F.lit(2), "named": F.lit(0)}))
        if d == 3:
            more = left.join(both.select(F.col("u").alias("m"), "v"), "m").where("true" if through_values else through()).where("v <> a").select("query_id", "qe", "qa", "qb", "implicit", "a", "m", F.col("v").alias("m2"))
            three = more.join(right.withColumnRenamed("m", "m2"), ["query_id", "qe", "m2"]).where("a <> b").groupBy("query_id", "qe", "qa", "qb", "implicit", "a", "b").agg(F.min(F.array("m", "m2")).alias("mid"))
            found = found.unionByName(three.withColumns({"hops": F.lit(3), "named": F.lit(0)}))
    if d == 1:
        best = found.groupBy("query_id", "qe", "qa", "qb", "implicit", "a", "b").agg(F.min("hops").alias("hops"), F.max("named").alias("named"), F.first("mid").alias("mid"))
    else:
        best = found.groupBy("query_id", "qe", "qa", "qb", "implicit", "a", "b").agg(F.min(F.struct("hops", (-F.col("named")).alias("n"), "mid")).alias("s")).select("query_id", "qe", "qa", "qb", "implicit", "a", "b", "s.hops", (-F.col("s.n")).alias("named"), "s.mid")
    return best.select("query_id", "qe", "qa", "qb", "a", "b", "hops", "mid", edge_weight(w).alias("f_e"), "named", "implicit")


def edge_weight(w: dict[str, float]):
    """The weight of a pair by its hops and named relation."""
    name = F.when(F.col("named") == 2, float(w.get("rel_identity", 0.0))).when(F.col("named") == 1, float(w.get("rel_transformed", 0.0))).otherwise(0.0)
    return F.round(F.when(F.col("implicit"), hop_weight("implicit", w)).otherwise(hop_weight("hop", w) + name), 9)


def hop_weight(kind: str, w: dict[str, float]):
    return F.when(F.col("hops") == 1, float(w.get(f"{kind}1", 0.0))).when(F.col("hops") == 2, float(w.get(f"{kind}2", 0.0))).otherwise(float(w.get(f"{kind}3", 0.0)))


def reduce_candidates(cands: DataFrame, pairs: DataFrame, batch: Batch) -> DataFrame:
    """Candidates with a partner on each edge of their query node: semi-joins, once in each direction."""
    spark = cands.sparkSession
    need = [(i, n.qv, len(near)) for i, q in batch.queries.items() for n in q.nodes for near in [q.neighbours()[n.qv]]]
    want = F.broadcast(spark.createDataFrame(need, "query_id int, qv int, n_edges int"))
    ends = pairs.select("query_id", F.col("qa").alias("qv"), F.col("a").alias("node_id"), "qe").unionByName(pairs.select("query_id", F.col("qb").alias("qv"), F.col("b").alias("node_id"), "qe")).distinct().groupBy("query_id", "qv", "node_id").agg(F.count("*").alias("n"))
    alone = cands.join(want.where("n_edges = 0"), ["query_id", "qv"], "left_semi")
    ok = ends.join(want, ["query_id", "qv"]).where("n = n_edges")
    return cands.join(ok, ["query_id", "qv", "node_id"], "left_semi").unionByName(alone)
