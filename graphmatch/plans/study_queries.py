"""Queries for learning, baselines, measures, templates and experiments, with SQL where it can say them."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.functions import labels as L
from graphmatch.functions.semantic import values_sql
from graphmatch.operators import baselines, learning, measures
from graphmatch.operators import index as I
from graphmatch.operators import search as S
from graphmatch.plans import oracle as O
from graphmatch.plans import workloads as W
from graphmatch.plans.search_queries import SMALL, flat
from graphmatch.query import Batch, make
from graphmatch.sources.ingest import graph_ctes, load_graph

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


# Templates

for _name in W.templates():
    _run, _sql = W.template_query(_name)
    query(f"template_{_name}", _sql)(_run)


# Learning


@query("tmpl_sample")
def tmpl_sample(spark: SparkSession, sf: str) -> DataFrame:
    t = learning.sample_templates(load_graph(spark, sf), 10, 3)
    return spark.createDataFrame([(i, n.qv, n.label, x) for i, q in enumerate(t) for n, x in zip(q.query.nodes, q.nodes, strict=True)], "query_id int, qv int, label string, node_id bigint")


FIXED = [learning.Template(make(["red plate", "order 1998-10-03", "MIDDLE EAST"], [(0, 1), (1, 2)]), (1, 2, 3)), learning.Template(make(["old small gear", "4-NOT SPECIFIED"], [(0, 1)]), (4, 5))]


@query("inject_ratio", "SELECT 0.4 AS injected_ratio")
def inject_ratio(spark: SparkSession, sf: str) -> DataFrame:
    made = learning.inject(FIXED, 0.3, 1)
    return spark.createDataFrame([(round(learning.injected_ratio(FIXED, made), 6),)], "injected_ratio double")


IDENT = make(["red plate", "1-URGENT", ("order", "order")], [(0, 2), (2, 1)], k=20)


@query("identical_matches", f"{O.ctes(make(['red plate', '1-URGENT'], [(0, 1)]), d=2)} SELECT a AS n0, b AS n1 FROM e0 JOIN c0 x ON x.node_id = a JOIN c1 y ON y.node_id = b WHERE x.sig & 1 = 1 AND y.sig & 1 = 1 AND hops = 2")
def identical_matches(spark: SparkSession, sf: str) -> DataFrame:
    """Matches with labels as they are, here over a path of two hops."""
    q = make(["red plate", "1-URGENT"], [(0, 1)])
    s = S.space(Batch({0: q}), load_graph(spark, sf), d=2)
    return learning.identical_matches(s, hops=2).select(F.col("nodes")[0].alias("n0"), F.col("nodes")[1].alias("n1"))


def _trained(spark: SparkSession, sf: str) -> tuple:
    g = load_graph(spark, sf)
    made = learning.inject(learning.sample_templates(g, 8, 2), 0.3)
    return g, made, learning.build_training(g, made)


@query("instances")
def instances(spark: SparkSession, sf: str) -> DataFrame:
    _, _, t = _trained(spark, sf)
    return spark.createDataFrame([(int(q), float(y)) for q, y in zip(t.query, t.wanted, strict=True) if y], "query_id int, wanted double")


@query("lbfgs_weights")
def lbfgs_weights(spark: SparkSession, sf: str) -> DataFrame:
    w, _ = learning.train(_trained(spark, sf)[2])
    return spark.createDataFrame(sorted((k, round(v, 6)) for k, v in w.items()), "feature string, w double")


@query("incremental_weights")
def incremental_weights(spark: SparkSession, sf: str) -> DataFrame:
    g, _, t = _trained(spark, sf)
    w, _ = learning.train(t)
    more = learning.build_training(g, learning.inject(learning.sample_templates(g, 4, 2, seed=9), 0.3))
    new, trace = learning.train(learning.joined_training([t, more]), w)
    return spark.createDataFrame(sorted((k, round(v, 6), len(trace)) for k, v in new.items()), "feature string, w double, iterations int")


_POOL = f"{O.ctes(SMALL)}, m AS ({O.joined(SMALL, f'{O.total(SMALL)} AS score, c0.sig AS s0, c1.sig AS s1, c2.sig AS s2')})"
_SAME = "(s0 & 1) + (s1 & 1) + (s2 & 1)"


def _best(spark: SparkSession, sf: str) -> learning.Training:
    """All matches of the query by kind; wanted is one of the best."""
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf))
    best = S.tree_search(s).where("rank = 1").first()
    return learning.training_of(s, {0: {tuple(best["nodes"])} if best else set()}, 0.0)


@query("loglik_at_w", f"{_POOL}, b AS (SELECT max(score) AS top, ln(sum(exp(score - (SELECT max(score) FROM m)))) + max(score) AS log_z FROM m) SELECT round(top - log_z, 6) AS loglik FROM b")
def loglik_at_w(spark: SparkSession, sf: str) -> DataFrame:
    """The log-likelihood of a best match at the frozen weights, against all matches of the query."""
    t = _best(spark, sf)
    value, _ = t.objective(np.array([L.W0[f] for f in t.names]), 0.0)
    return spark.createDataFrame([(round(-value, 6),)], "loglik double")


@query("gradient_at_w", f"{_POOL}, p AS (SELECT exp(score - (SELECT max(score) FROM m)) AS e, {_SAME} AS x_identity, {' + '.join(f'((s{i} >> 5) & 1)' for i in range(3))} AS x_words FROM m) SELECT 'identity' AS feature, round(sum(e * x_identity) / sum(e), 6) AS expected FROM p UNION ALL SELECT 'bag_of_words', round(sum(e * x_words) / sum(e), 6) FROM p")
def gradient_at_w(spark: SparkSession, sf: str) -> DataFrame:
    """Expected feature counts at the frozen weights: the gradient with the observed counts put back."""
    t = _best(spark, sf)
    _, g = t.objective(np.array([L.W0[f] for f in t.names]), 0.0)
    expected = g + (t.x * t.wanted[:, None]).sum(0)
    return spark.createDataFrame([(f, round(float(expected[t.names.index(f)]), 6)) for f in ("identity", "bag_of_words")], "feature string, expected double")


@query("edge_weights_learned")
def edge_weights_learned(spark: SparkSession, sf: str) -> DataFrame:
    """Weights of hops and relation names, learned from queries in which paths became edges."""
    g = load_graph(spark, sf)
    idx = I.build_indexes(g)
    made = [t for t in learning.inject(learning.sample_templates(g, 12, 3, "path", 5), 0.3, 5, contract=0.6) if len(t.nodes) <= 3]
    t = learning.build_training(g, made, idx, d=2)
    w, trace = learning.train(t)
    seen = set(t.varying())
    return spark.createDataFrame([(f, round(w[f], 6), f in seen, len(trace)) for f in ("hop1", "hop2", "rel_identity", "rel_transformed")], "feature string, w double, learned boolean, iterations int")


@query("coverage", f"WITH {graph_ctes('star')}, q AS (SELECT DISTINCT src, dst FROM edges WHERE rel = 'has_brand'), n AS (SELECT src AS x FROM q UNION SELECT dst FROM q) SELECT round(((SELECT count(*) FROM n) + (SELECT count(*) FROM q)) / CAST((SELECT count(*) FROM nodes) + (SELECT count(*) FROM edges) AS DOUBLE), 9) AS coverage")
def coverage(spark: SparkSession, sf: str) -> DataFrame:
    """Coverage of a training set of all part-brand pairs."""
    g = load_graph(spark, sf)
    e = g.edges.where("rel = 'has_brand'").select("src", "dst")
    n = e.select(F.col("src").alias("node_id")).unionByName(e.select(F.col("dst").alias("node_id")))
    return measures.coverage(n, e, g.nodes.count(), g.edges.count())


@query("fold_sizes", "SELECT CAST(f AS BIGINT) AS fold, CAST(count(*) AS BIGINT) AS n FROM (SELECT range % 5 AS f FROM range(23)) GROUP BY f")
def fold_sizes(spark: SparkSession, sf: str) -> DataFrame:
    return spark.createDataFrame([(f,) for f in learning.folds(23)], "fold bigint").groupBy("fold").agg(F.count("*").alias("n"))


# Baselines

CHAIN = make(["r. plate", ("1998-10", "order")], [(0, 1)], k=20)


def _weighted(name: str, weights: dict[str, float]) -> None:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return flat(S.topk(S.space(Batch({0: CHAIN}), load_graph(spark, sf), weights=weights)), CHAIN)

    query(name, O.match_sql(CHAIN, w=weights))(run)


_weighted("base_equal_weight", baselines.equal_weights())


@query("base_card_f", f"WITH {graph_ctes('star')}, {O.key_ctes()}, s AS (SELECT tf, key, count(*) AS n FROM keys GROUP BY tf, key) SELECT CAST(tf AS INTEGER) AS tf, round(sum(n * n) / CAST(sum(n) AS DOUBLE), 6) AS card FROM s GROUP BY tf")
def base_card_f(spark: SparkSession, sf: str) -> DataFrame:
    return baselines.card(I.direct_postings(load_graph(spark, sf).nodes)).select("tf", F.round("card", 6).alias("card"))


@query("base_selectivity_topk")
def base_selectivity_topk(spark: SparkSession, sf: str) -> DataFrame:
    g = load_graph(spark, sf)
    idx = I.build_indexes(g)
    return flat(S.topk(S.space(Batch({0: CHAIN}), g, idx, baselines.selectivity_weights(idx.postings))), CHAIN)


KEYWORDS = make(["r. plate", "BUILDING"], k=10)
_IR = f"""{O.ctes(KEYWORDS)}, tot AS (SELECT count(*) AS n, avg(len(string_split(label, ' '))) AS mean FROM nodes),
d AS (SELECT (SELECT count(*) FROM c0) AS d0, (SELECT count(*) FROM c1) AS d1),
sc AS (SELECT 0 AS qv, c0.node_id, ln(1 + n / CAST(d0 AS DOUBLE)) / (0.8 + 0.2 * len(string_split(label, ' ')) / mean) AS w FROM c0 JOIN nodes ON c0.node_id = nodes.node_id CROSS JOIN tot CROSS JOIN d
       UNION ALL SELECT 1, c1.node_id, ln(1 + n / CAST(d1 AS DOUBLE)) / (0.8 + 0.2 * len(string_split(label, ' ')) / mean) FROM c1 JOIN nodes ON c1.node_id = nodes.node_id CROSS JOIN tot CROSS JOIN d),
near AS (SELECT qv, sc.node_id, w, v AS centre FROM sc JOIN (SELECT DISTINCT u, v FROM both_ways) ON u = sc.node_id UNION ALL SELECT qv, node_id, w, node_id FROM sc),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY centre, qv ORDER BY w DESC, node_id) AS r FROM near) WHERE r = 1),
agg AS (SELECT centre, round(sum(w) * count(*) / 2, 6) AS score, coalesce(max(CASE WHEN qv = 0 THEN node_id END), -1) AS n0, coalesce(max(CASE WHEN qv = 1 THEN node_id END), -1) AS n1 FROM best GROUP BY centre),
u AS (SELECT n0, n1, max(score) AS score FROM agg GROUP BY n0, n1)
SELECT CAST(row_number() OVER (ORDER BY score DESC, n0, n1) AS INTEGER) AS rank, score, n0, n1 FROM u ORDER BY score DESC, n0, n1 LIMIT 10"""


@query("base_ir_keyword", _IR)
def base_ir_keyword(spark: SparkSession, sf: str) -> DataFrame:
    return flat(baselines.ir_keyword(Batch({0: KEYWORDS}), load_graph(spark, sf)), KEYWORDS)


EDIT = make(["red plte"], k=20)


@query("base_single_edit", f"WITH {graph_ctes('star')} SELECT CAST(row_number() OVER (ORDER BY node_id) AS INTEGER) AS rank, CAST(1.0 AS DOUBLE) AS score, node_id AS n0 FROM nodes WHERE levenshtein({L.DUCKDB.norm('label')}, 'red plte') <= 2 ORDER BY node_id LIMIT 20")
def base_single_edit(spark: SparkSession, sf: str) -> DataFrame:
    return flat(baselines.single_similarity(Batch({0: EDIT}), load_graph(spark, sf)), EDIT)


_MEAN = "round(round(c0.f / bit_count(c0.sig), 9) + round(c1.f / bit_count(c1.sig), 9) + e0.f_e, 9)"


@query("base_mean_combination", O.match_sql(CHAIN, score=_MEAN))
def base_mean_combination(spark: SparkSession, sf: str) -> DataFrame:
    return flat(baselines.mean_combination(S.space(Batch({0: CHAIN}), load_graph(spark, sf))), CHAIN)


# Measures on fixed lists

RANKED = [(1, 1, [10]), (1, 2, [11]), (1, 3, [12]), (1, 4, [13]), (1, 5, [14]), (2, 1, [20]), (2, 2, [21]), (3, 1, [30])]
TRUE = [(1, [10]), (1, [12]), (2, [21]), (3, [99])]
GRADES = [(1, [10], 3), (1, [11], 1), (1, [13], 3), (1, [14], 1), (2, [21], 3)]


def _lists(spark: SparkSession) -> tuple[DataFrame, DataFrame, DataFrame]:
    return spark.createDataFrame([(*r[:2], 1.0 / r[1], r[2]) for r in RANKED], S.MATCH), spark.createDataFrame(TRUE, "query_id int, nodes array<bigint>"), spark.createDataFrame(GRADES, "query_id int, nodes array<bigint>, grade int")


_FIX = f"WITH r AS (SELECT * FROM {values_sql([(q, k, n[0]) for q, k, n in RANKED], 'q, rank, n')}), t AS (SELECT * FROM {values_sql([(q, n[0]) for q, n in TRUE], 'q, n')}), g AS (SELECT * FROM {values_sql([(q, n[0], x) for q, n, x in GRADES], 'q, n, grade')}), nt AS (SELECT q, count(*) AS n_true FROM t GROUP BY q), f AS (SELECT nt.q, r.rank, n_true, CASE WHEN t.n IS NULL THEN 0 ELSE 1 END AS rel FROM nt LEFT JOIN r ON r.q = nt.q LEFT JOIN t ON t.q = r.q AND t.n = r.n)"


@query("metric_p_at_k", f"{_FIX} SELECT 'p_at_5_fraction' AS metric, round(avg(s / 5.0), 6) AS value FROM (SELECT q, CAST(sum(rel) AS DOUBLE) AS s FROM f GROUP BY q)")
def metric_p_at_k(spark: SparkSession, sf: str) -> DataFrame:
    m, t, _ = _lists(spark)
    return measures.precision_at_k(m, t, 5)


@query("metric_hit_at_k", f"{_FIX} SELECT 'p_at_5_hit' AS metric, round(avg(CAST(s AS DOUBLE)), 6) AS value FROM (SELECT q, max(rel) AS s FROM f GROUP BY q)")
def metric_hit_at_k(spark: SparkSession, sf: str) -> DataFrame:
    m, t, _ = _lists(spark)
    return measures.precision_at_k(m, t, 5, "hit")


@query("metric_map_paper", f"{_FIX} SELECT 'map_at_5_paper' AS metric, round(avg(v), 6) AS value FROM (SELECT q, sum(rel / CAST(rank AS DOUBLE)) / min(n_true) / 5 AS v FROM f GROUP BY q)")
def metric_map_paper(spark: SparkSession, sf: str) -> DataFrame:
    m, t, _ = _lists(spark)
    return measures.map_at_k(m, t, 5)


@query("metric_map_standard", f"{_FIX} SELECT 'map_at_5_standard' AS metric, round(avg(v), 6) AS value FROM (SELECT q, sum(p * rel) / least(min(n_true), 5) AS v FROM (SELECT *, sum(rel) OVER (PARTITION BY q ORDER BY rank) / CAST(rank AS DOUBLE) AS p FROM f) GROUP BY q)")
def metric_map_standard(spark: SparkSession, sf: str) -> DataFrame:
    m, t, _ = _lists(spark)
    return measures.map_at_k(m, t, 5, "standard")


@query("metric_ndcg", f"{_FIX}, i AS (SELECT q, sum((pow(2, grade) - 1) / log2(k + 1)) AS ideal FROM (SELECT q, grade, row_number() OVER (PARTITION BY q ORDER BY grade DESC, n) AS k FROM g) WHERE k <= 5 GROUP BY q), o AS (SELECT r.q, sum((pow(2, grade) - 1) / log2(rank + 1)) AS dcg FROM r JOIN g ON r.q = g.q AND r.n = g.n WHERE rank <= 5 GROUP BY r.q) SELECT 'ndcg_at_5' AS metric, round(avg(coalesce(dcg, 0) / ideal), 6) AS value FROM i LEFT JOIN o ON i.q = o.q")
def metric_ndcg(spark: SparkSession, sf: str) -> DataFrame:
    m, _, g = _lists(spark)
    return measures.ndcg_at_k(m, g, 5)


@query("metric_soft_ndcg")
def metric_soft_ndcg(spark: SparkSession, sf: str) -> DataFrame:
    m, _, g = _lists(spark)
    return measures.soft_ndcg(m, g, 5)


@query("metric_runtime_ratio", "SELECT * FROM (VALUES ('G1', CAST(1.0 AS DOUBLE)), ('G2', CAST(2.5 AS DOUBLE))) t(graph, ratio)")
def metric_runtime_ratio(spark: SparkSession, sf: str) -> DataFrame:
    return measures.runtime_ratio(spark.createDataFrame([("G1", 2.0), ("G2", 5.0)], "graph string, seconds double"))


@query("metric_work_counters")
def metric_work_counters(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL, 1: CHAIN}), load_graph(spark, sf))
    return S.search_grouped(s).groupBy("query_id").agg(F.first("candidates").alias("candidates"), F.first("pairs").alias("pairs"), F.first("visited").alias("visited"), F.first("regions_opened").alias("regions_opened"), F.first("seconds").alias("seconds"))


@query("topk_batch_grouped", f"SELECT 0 AS query_id, * FROM ({O.match_sql(CHAIN)}) UNION ALL SELECT 1, * FROM ({O.match_sql(make(['hardware', ('1997', 'order')], [(0, 1)], k=20))})")
def topk_batch_grouped(spark: SparkSession, sf: str) -> DataFrame:
    """A batch of two queries in one job."""
    s = S.space(Batch({0: CHAIN, 1: make(["hardware", ("1997", "order")], [(0, 1)], k=20)}), load_graph(spark, sf))
    m = S.search_grouped(s).where("rank is not null")
    return m.select("query_id", "rank", "score", F.col("nodes")[0].alias("n0"), F.col("nodes")[1].alias("n1"))


# Experiments

for _e in ("exp0_case_study", "exp1_graded", "exp2_by_size", "exp2_by_ratio", "exp3_time_by_size", "exp3_time_by_ratio", "exp3_time_by_k", "exp4_coverage", "exp5_quality_growth", "exp5_time_growth", "exp6_transfer", "exp7_index_cost", "exp8_ablations"):
    query(_e)(getattr(W, _e))
