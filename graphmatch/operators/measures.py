"""Quality and cost measures of ranked matches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _truth_flags(matches: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, rel, n_true) of the first k places of all queries that have a true answer. truth: (query_id, nodes)."""
    t = truth.select("query_id", "nodes").distinct()
    n = t.groupBy("query_id").agg(F.count("*").alias("n_true"))
    hit = matches.where(F.col("rank") <= k).join(t.withColumn("rel", F.lit(1)), ["query_id", "nodes"], "left")
    return n.join(hit.select("query_id", "rank", F.coalesce("rel", F.lit(0)).alias("rel")), "query_id", "left")


def precision_at_k(matches: DataFrame, truth: DataFrame, k: int = 5, mode: str = "fraction") -> DataFrame:
    """(metric, value). fraction: true answers among the first k, by k; hit: whether there is one."""
    f = _truth_flags(matches, truth, k).groupBy("query_id").agg(F.sum(F.coalesce("rel", F.lit(0))).alias("s"), F.max(F.coalesce("rel", F.lit(0))).alias("h"))
    value = {"fraction": F.avg(F.col("s") / k), "hit": F.avg(F.col("h").cast("double"))}[mode]
    return f.agg(F.lit(f"p_at_{k}_{mode}").alias("metric"), F.round(value, 6).alias("value"))


def map_at_k(matches: DataFrame, truth: DataFrame, k: int = 5, form: str = "paper") -> DataFrame:
    """(metric, value). paper: by query, the sum of 1 / rank over the true places, by k and by the number of true answers;
    standard: the mean of the precision at true places, by the smaller of k and the number of true answers.
    """
    f = _truth_flags(matches, truth, k)
    if form == "paper":
        per = f.groupBy("query_id").agg((F.sum(F.coalesce(F.col("rel") / F.col("rank"), F.lit(0.0))) / F.first("n_true") / k).alias("v"))
    elif form == "standard":
        w = Window.partitionBy("query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
        per = f.withColumn("p", F.sum("rel").over(w) / F.col("rank")).groupBy("query_id").agg((F.sum(F.coalesce(F.col("p") * F.col("rel"), F.lit(0.0))) / F.least(F.first("n_true"), F.lit(k))).alias("v"))
    else:
        raise ValueError(f"unknown form {form}")
    return per.agg(F.lit(f"map_at_{k}_{form}").alias("metric"), F.round(F.avg("v"), 6).alias("value"))


def gain(grade: Column, rank: Column) -> Column:
    return (F.pow(F.lit(2.0), grade) - 1) / F.log2(rank + 1)


def ndcg_at_k(matches: DataFrame, grades: DataFrame, k: int = 5) -> DataFrame:
    """(metric, value). grades: (query_id, nodes, grade); answers without a grade count 0; the ideal order is of all graded answers."""
    w = Window.partitionBy("query_id").orderBy(F.desc("grade"), "nodes")
    ideal = grades.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).groupBy("query_id").agg(F.sum(gain(F.col("grade"), F.col("rank"))).alias("ideal"))
    own = matches.where(F.col("rank") <= k).join(grades, ["query_id", "nodes"]).groupBy("query_id").agg(F.sum(gain(F.col("grade"), F.col("rank"))).alias("dcg"))
    per = ideal.where("ideal > 0").join(own, "query_id", "left").withColumn("v", F.coalesce("dcg", F.lit(0.0)) / F.col("ideal"))
    return per.agg(F.lit(f"ndcg_at_{k}").alias("metric"), F.round(F.avg("v"), 6).alias("value"))


def soft_ndcg(matches: DataFrame, grades: DataFrame, k: int = 5, sigma: float = 0.5) -> DataFrame:
    """(metric, value): NDCG with ranks expected under Gaussian noise of the scores."""
    import math

    import pandas as pd

    def run(g: pd.DataFrame) -> pd.DataFrame:
        s, r = g["score"].to_numpy(), g["grade"].to_numpy()
        rank = [1 + sum(0.5 * (1 + math.erf((s[j] - s[i]) / (2 * sigma))) for j in range(len(s)) if j != i) for i in range(len(s))]
        dcg = sum((2.0**a - 1) / math.log2(1 + b) for a, b in zip(r, rank, strict=True) if b <= k + 0.5)
        ideal = sum((2.0**a - 1) / math.log2(i + 2) for i, a in enumerate(sorted(r, reverse=True)[:k]))
        return pd.DataFrame({"query_id": [g["query_id"].iloc[0]], "v": [dcg / ideal if ideal else 0.0]})

    j = matches.where(F.col("rank") <= 2 * k).join(grades, ["query_id", "nodes"], "left").select("query_id", "score", F.coalesce("grade", F.lit(0)).alias("grade"))
    return j.groupBy("query_id").applyInPandas(run, "query_id int, v double").agg(F.lit("soft_ndcg").alias("metric"), F.round(F.avg("v"), 6).alias("value"))


def coverage(q_nodes: DataFrame, q_edges: DataFrame, n_nodes: int, n_edges: int) -> DataFrame:
    """(coverage): distinct nodes (node_id) and edges (src, dst) of the training queries' origins, by all nodes and edges of the graph."""
    a, b = q_nodes.select("node_id").distinct().agg(F.count("*").alias("x")), q_edges.select(F.least("src", "dst").alias("s"), F.greatest("src", "dst").alias("d")).distinct().agg(F.count("*").alias("y"))
    return a.crossJoin(b).select(F.round((F.col("x") + F.col("y")) / (n_nodes + n_edges), 9).alias("coverage"))


def quality_loss(ours: float, best: float) -> float:
    return 0.0 if not best else (best - ours) / best


def runtime_ratio(times: DataFrame) -> DataFrame:
    """(graph, ratio) from (graph, seconds): against the first graph by name."""
    first = times.orderBy("graph").limit(1).select(F.col("seconds").alias("base"))
    return times.crossJoin(F.broadcast(first)).select("graph", (F.col("seconds") / F.col("base")).alias("ratio"))


def timed(search, runs: int = 5) -> DataFrame:
    """(run, seconds) of a search that returns a DataFrame; each run is carried out in full."""
    import time

    rows, spark = [], None
    for r in range(runs):
        began = time.time()
        df = search()
        df.write.format("noop").mode("overwrite").save()
        rows.append((r + 1, time.time() - began))
        spark = df.sparkSession
    return spark.createDataFrame(rows, "run int, seconds double")


def speedup(times: DataFrame, base: str) -> DataFrame:
    """(method, speedup) from (method, seconds), against the base method."""
    b = times.where(F.col("method") == base).groupBy().agg(F.avg("seconds").alias("base"))
    return times.groupBy("method").agg(F.avg("seconds").alias("s")).crossJoin(F.broadcast(b)).select("method", (F.col("base") / F.col("s")).alias("speedup"))
