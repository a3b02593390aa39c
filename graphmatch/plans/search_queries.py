"""Queries for transformations, indexes, scores and search, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.functions import labels as L
from graphmatch.functions import semantic
from graphmatch.operators import candidates as C
from graphmatch.operators import index as I
from graphmatch.operators import search as S
from graphmatch.operators.cosine import cosine_pairs
from graphmatch.operators.model import NoisyOr
from graphmatch.operators.state import scratch
from graphmatch.plans import oracle as O
from graphmatch.query import Batch, QueryGraph, connect, keyword_query, make, parse_query, related
from graphmatch.sources.ingest import graph_ctes, load_graph

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def flat(matches: DataFrame, q: QueryGraph) -> DataFrame:
    return matches.select("rank", "score", *[F.col("nodes")[i].alias(f"n{i}") for i in range(len(q.nodes))])


# Transformations

for _tf in ("identity", *L.KEYED, "bag_of_words"):
    _name = {"drop_last": "drop"}.get(_tf, _tf)

    def _keys(spark: SparkSession, sf: str, tf: str = _tf) -> DataFrame:
        return I.direct_postings(load_graph(spark, sf).nodes, [tf]).select("node_id", "key")

    query(f"tf_{_name}", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT node_id, key FROM keys WHERE tf = {L.FEATURES[_tf]}")(_keys)


def hits(texts: list[str], feature: str, as_of: int = 2000) -> tuple[Callable, str]:
    """Query and SQL for the nodes that a feature finds for some labels: (qv, node_id)."""
    q = make(texts, as_of=as_of)

    def run(spark: SparkSession, sf: str) -> DataFrame:
        raw = C.lookup(Batch({0: q}), I.build_indexes(load_graph(spark, sf)))
        return raw.where(F.col("feature") == L.FEATURES[feature]).select("qv", "node_id").distinct()

    parts = " UNION ".join(f"SELECT {n.qv} AS qv, node_id FROM ({O.hits_sql(n, as_of)}) h WHERE feature = {L.FEATURES[feature]}" for n in q.nodes)
    return run, f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT CAST(qv AS INTEGER) AS qv, node_id FROM ({parts})"


for _name, _texts, _feature in (
    ("tf_synonym", ["little gear", "crimson plate", "car", "critical"], "synonym"), ("tf_ontology", ["hardware", "product", "gadget", "world"], "ontology"), ("tf_date_gap", ["2 yrs ago", "3 yrs"], "date_gap"),
    ("tf_date_abbrev", ["1998-10", "1997"], "date_abbrev"), ("tf_range", ["~30", "<=2", ">=49", "10-12"], "range"), ("tf_unit", ["12 in", "0.3 m"], "unit"),
):
    _run, _sql = hits(_texts, _feature)
    query(_name, _sql)(_run)

PATH_QUERY = make([("order", "order"), ("NATION_3", "nation")], [(0, 1)])


def pair_query(q: QueryGraph, d: int) -> tuple[Callable, str]:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = S.space(Batch({0: q}), load_graph(spark, sf), d=d, reduce=False, hold=False)
        return s.pairs.select("a", "b", "hops", "f_e")

    return run, f"{O.ctes(q, d=d)} SELECT a, b, hops, f_e FROM e0"


for _name, _q, _d in (("tf_distance_d2", PATH_QUERY, 2), ("path_within_2", PATH_QUERY, 2), ("path_within_3", make([("ring", "part"), ("MIDDLE EAST", "region")], [(0, 1)]), 3), ("score_edge", make([("plate", "part"), ("1998-10", "order")], [(0, 1, "contains")]), 1)):
    _run, _sql = pair_query(_q, _d)
    query(_name, _sql)(_run)

REL_KEYS = "WITH {g}, nodes0 AS (SELECT DISTINCT {c} AS label FROM {t}), lab AS (SELECT label AS node_id, {n} AS n FROM nodes0), keys AS (SELECT node_id, tf, key FROM ({p}) WHERE key <> '' AND (tf = 0 OR key <> n)) SELECT node_id AS label, tf, key FROM keys"


def _name_keys(column: str, table: str) -> str:
    parts = ["SELECT node_id, n, 0 AS tf, n AS key FROM lab"] + [f"SELECT node_id, n, {L.FEATURES[k]}, {f(L.DUCKDB, 'n')} FROM lab" for k, f in L.KEYED.items()]
    parts.append(f"SELECT node_id, n, {L.FEATURES['bag_of_words']}, unnest(list_distinct({L.DUCKDB.tokens('n')})) FROM lab")
    return REL_KEYS.format(g=graph_ctes("star"), c=column, t=table, n=L.DUCKDB.norm("label"), p=" UNION ALL ".join(parts))


@query("tf_edge_label", _name_keys("rel", "edges"))
def tf_edge_label(spark: SparkSession, sf: str) -> DataFrame:
    return L.keys_of(load_graph(spark, sf).edges.select(F.col("rel").alias("label")).distinct()).select("label", "tf", "key")


@query("tf_type_label", _name_keys("ntype", "nodes"))
def tf_type_label(spark: SparkSession, sf: str) -> DataFrame:
    return L.keys_of(load_graph(spark, sf).nodes.select(F.col("ntype").alias("label")).distinct()).select("label", "tf", "key")


@query("plug_edit_similarity", f"WITH {graph_ctes('star')} SELECT node_id FROM nodes WHERE levenshtein({L.DUCKDB.norm('label')}, 'red plte') <= 2 AND {L.DUCKDB.norm('label')} <> 'red plte'")
def plug_edit_similarity(spark: SparkSession, sf: str) -> DataFrame:
    return load_graph(spark, sf).nodes.where(L.edit_similarity(F.lit("red plte"), L.norm("label"))).select("node_id")


_WORDS = "list_distinct(string_split(lower(p_name), ' '))"


@query("plug_jaccard", f"SELECT p_partkey, round(len(list_intersect({_WORDS}, ['old', 'plate', 'red'])) / len(list_distinct({_WORDS} || ['old', 'plate', 'red'])), 6) AS jaccard FROM part WHERE len(list_intersect({_WORDS}, ['old', 'plate', 'red'])) / len(list_distinct({_WORDS} || ['old', 'plate', 'red'])) >= 0.5")
def plug_jaccard(spark: SparkSession, sf: str) -> DataFrame:
    j = L.jaccard(F.lit("old plate red"), F.lower("p_name"))
    return spark.read.parquet(f"{sf}/part.parquet").select("p_partkey", F.round(j, 6).alias("jaccard")).where(j >= 0.5)


_COS = "list_dot_product({a}, {b}) / sqrt(list_dot_product({a}, {a}) * list_dot_product({b}, {b}))"


@query("plug_cosine", "WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings) SELECT a.vec_id AS query_id, b.vec_id AS node_id, round(" + _COS.format(a="a.v", b="b.v") + ", 6) AS cosine FROM v a JOIN v b ON a.vec_id < b.vec_id WHERE " + _COS.format(a="a.v", b="b.v") + " >= 0.55")
def plug_cosine(spark: SparkSession, sf: str) -> DataFrame:
    """All pairs with a real-valued feature over a threshold, by pairs of blocks."""
    found = cosine_pairs(spark.read.parquet(f"{sf}/embeddings.parquet"), 0.55)
    return found.withColumn("cosine", F.round("cosine", 6))


# Indexes


@query("idx_string_postings", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT key, tf, node_id FROM keys")
def idx_string_postings(spark: SparkSession, sf: str) -> DataFrame:
    return I.string_postings(load_graph(spark, sf).nodes)


LOOKUP = make(["r. plate", "BUILDING", "me", "~30", "1998-10", "hardware", "12 in"])
_LOOK = " UNION ALL ".join(f"SELECT DISTINCT {n.qv} AS qv, node_id, feature FROM ({O.hits_sql(n, 2000)}) h" for n in LOOKUP.nodes)


@query("idx_string_lookup", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT CAST(qv AS INTEGER) AS qv, node_id, CAST(feature AS INTEGER) AS feature FROM ({_LOOK})")
def idx_string_lookup(spark: SparkSession, sf: str) -> DataFrame:
    return C.lookup(Batch({0: LOOKUP}), I.build_indexes(load_graph(spark, sf))).select("qv", "node_id", "feature").distinct()


@query("idx_scan_equals_lookup", "SELECT CAST(0 AS BIGINT) AS n_different")
def idx_scan_equals_lookup(spark: SparkSession, sf: str) -> DataFrame:
    """Rows that an index lookup and a scan of all labels do not have in common: none."""
    g = load_graph(spark, sf)
    a = C.lookup(Batch({0: LOOKUP}), I.build_indexes(g)).select("qv", "node_id", "feature").distinct()
    b = C.scan(Batch({0: LOOKUP}), g).select("qv", "node_id", "feature").distinct()
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("n_different"))


@query("idx_numeric_lookup", f"WITH {graph_ctes('star')} SELECT DISTINCT node_id, {L.FEATURES['range']} AS feature FROM attrs WHERE nval BETWEEN 27 AND 33")
def idx_numeric_lookup(spark: SparkSession, sf: str) -> DataFrame:
    """A range of numbers by the written index: the batch's ranges reach its sorted files."""
    idx = I.build_indexes(load_graph(spark, sf), scratch(spark, "numbers"))
    return C.lookup(Batch({0: make(["27-33"])}), idx).where(F.col("feature") == L.FEATURES["range"]).select("node_id", "feature").distinct()


_CLOSURE = f"WITH RECURSIVE e AS (SELECT * FROM {semantic.values_sql(semantic.HIERARCHY, 'child, parent')}), up AS (SELECT child AS term, parent AS ancestor, 1 AS depth FROM e UNION ALL SELECT up.term, e.parent, up.depth + 1 FROM up JOIN e ON up.ancestor = e.child WHERE up.depth < {{d}}) SELECT term, ancestor, CAST(depth AS INTEGER) AS depth FROM up"


@query("idx_semantic_lookup", _CLOSURE.format(d=2))
def idx_semantic_lookup(spark: SparkSession, sf: str) -> DataFrame:
    return I.semantic_closure(spark, 2)


@query("rec_type_closure", _CLOSURE.format(d=4))
def rec_type_closure(spark: SparkSession, sf: str) -> DataFrame:
    return I.semantic_closure(spark, 4)


@query("idx_partition_counts", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT CAST(tf AS INTEGER) AS tf, CAST(count(DISTINCT key) AS BIGINT) AS n_keys, CAST(count(*) AS BIGINT) AS n_postings FROM keys GROUP BY tf")
def idx_partition_counts(spark: SparkSession, sf: str) -> DataFrame:
    return I.partition_counts(I.string_postings(load_graph(spark, sf).nodes))


@query("idx_size")
def idx_size(spark: SparkSession, sf: str) -> DataFrame:
    return I.timed_build(load_graph(spark, sf), scratch(spark, "index"))


# Scores

CHAIN3 = make([("r. plate", "part"), ("1998", "order"), ("customer", "customer")], [(0, 1, "contains"), (1, 2)], k=50)


@query("score_node", f"{O.ctes(CHAIN3)} SELECT 0 AS qv, node_id, sig, f FROM c0 UNION ALL SELECT 1, node_id, sig, f FROM c1")
def score_node(spark: SparkSession, sf: str) -> DataFrame:
    g, b = load_graph(spark, sf), Batch({0: CHAIN3})
    return C.typed(C.signatures(C.lookup(b, I.build_indexes(g))), b, g.nodes).where("qv < 2").select("qv", "node_id", "sig", "f")


_ALL3 = O.joined(CHAIN3, f"{O.total(CHAIN3)} AS score, c0.node_id AS n0, c1.node_id AS n1, c2.node_id AS n2")


@query("score_match_chain3", f"{O.ctes(CHAIN3)} {_ALL3}")
def score_match_chain3(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: CHAIN3}), load_graph(spark, sf), hold=False)
    return S.enumerate_query(s, 0).select("score", *[F.col("nodes")[i].alias(f"n{i}") for i in range(3)])


@query("prob_tree_normalised", f"{O.ctes(CHAIN3)}, m AS ({_ALL3}), z AS (SELECT ln(sum(exp(score))) AS log_z FROM m) SELECT CAST(row_number() OVER (ORDER BY score DESC, n0, n1, n2) AS INTEGER) AS rank, round(exp(score - log_z), 9) AS probability, n0, n1, n2 FROM m CROSS JOIN z ORDER BY score DESC, n0, n1, n2 LIMIT 50")
def prob_tree_normalised(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: CHAIN3}), load_graph(spark, sf))
    return S.probabilities(S.tree_search(s), s).select("rank", F.round("probability", 9).alias("probability"), *[F.col("nodes")[i].alias(f"n{i}") for i in range(3)])


# Search

SEARCHES: dict[str, tuple[QueryGraph, dict]] = {
    "topk_single": (make(["r. plate"], k=20), {}),
    "topk_chain2": (make(["r. plate", ("1998-10", "order")], [(0, 1)], k=20), {}),
    "topk_chain3": (make(["r. plate", ("order", "order"), ("customer", "customer")], [(0, 1), (1, 2)], k=20), {}),
    "topk_star4": (make([("order", "order"), "red plate", ("customer", "customer"), "1-URGENT"], [(0, 1), (0, 2), (0, 3)], k=20), {}),
    "topk_tree6": (make([("order", "order"), ("customer", "customer"), ("nation", "nation"), "ME", "r. plate", "BUILDING"], [(0, 1), (1, 2), (2, 3), (0, 4), (1, 5)], k=20), {}),
    "topk_triangle": (make([("plate", "part"), ("1998-10", "order"), ("supplier", "supplier")], [(0, 1), (1, 2), (0, 2)], k=20), {}),
    "topk_cycle4": (make([("supplier", "supplier"), ("nation", "nation"), ("customer", "customer"), ("1998-10", "order")], [(0, 1), (1, 2), (2, 3), (3, 0)], k=20), {}),
    "topk_keyword2": (keyword_query(["EUROPE", "NATION_3"], k=20), {"d": 2}),
    "topk_partial": (connect(make([("red gear", "part"), ("1998-10", "order"), ("customer", "customer"), ("NATION_7", "nation")], [(0, 1), (2, 3)], k=20)), {"d": 2}),
    "topk_path_edge": (make([("1998-10", "order"), ("NATION_3", "nation")], [(0, 1)], k=20), {"d": 2}),
    "topk_injective": (make([("plate", "part"), ("1998-10", "order"), ("gear", "part")], [(0, 1), (1, 2)], k=20), {"injective": True}),
    "score_typed": (make([("BUILDING", "segment"), ("customer", "customer")], [(0, 1)], k=20), {}),
    "score_implicit": (connect(make([("EUROPE", "region"), ("NATION_3", "nation")], k=20)), {"d": 2}),
}


def search_query(q: QueryGraph, d: int = 1, injective: bool = False) -> Callable:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = S.space(Batch({0: q}), load_graph(spark, sf), d=d)
        return flat(S.exhaustive(s, True) if injective else S.topk(s), q)

    return run


for _name, (_q, _o) in SEARCHES.items():
    query(_name, O.match_sql(_q, **_o))(search_query(_q, **_o))

TREE = SEARCHES["topk_tree6"][0]
METHODS = {"kbest_dp": S.tree_search, "kbest_backtracking": S.direct_propagation, "base_exhaustive": S.exhaustive, "base_direct_propagation": S.direct_propagation}
for _name, _f in METHODS.items():
    _q = TREE if _name in ("kbest_dp", "base_exhaustive") else make([("1998-10", "order"), "red plate", ("customer", "customer")], [(0, 1), (0, 2)], k=10)

    def _method(spark: SparkSession, sf: str, q: QueryGraph = _q, f: Callable = _f) -> DataFrame:
        return flat(f(S.space(Batch({0: q}), load_graph(spark, sf))), q)

    query(_name, O.match_sql(_q))(_method)


@query("base_naive", O.match_sql(SEARCHES["topk_chain2"][0]))
def base_naive(spark: SparkSession, sf: str) -> DataFrame:
    q = SEARCHES["topk_chain2"][0]
    return flat(S.search(load_graph(spark, sf), Batch({0: q}), method="naive"), q)


_LOW = {**L.W0, "identity": 0.1, "last_token": 3.0, "bag_of_words": 2.0}
_PIN = make([("red plate", "part")], k=60)


@query("identical_first", f"{O.ctes(_PIN, w=_LOW)} SELECT CAST(row_number() OVER (ORDER BY sig & 1 DESC, f DESC, node_id) AS INTEGER) AS rank, f AS score, node_id AS n0 FROM c0 ORDER BY sig & 1 DESC, f DESC, node_id LIMIT 60")
def identical_first(spark: SparkSession, sf: str) -> DataFrame:
    """Identical matches first, under weights that would put others before them."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _PIN}), weights=_LOW, method="tree", pin_identical=True), _PIN)


# Plug-ins, real-valued features, names of relations and types, and several words, in whole searches

if "word_overlap" not in L.FEATURES:
    L.register_real("word_overlap", L.jaccard, 1.5, 0.3)

_N = L.DUCKDB.norm("label")
_EDIT_Q = make(["red plte", ("1998-10", "order")], [(0, 1)], k=20)
_JAC_Q = make([("old plate red", "part"), ("1998-10", "order")], [(0, 1)], k=20)


def _words_of(x: str) -> str:
    return f"list_distinct(string_split({x}, ' '))"


def _overlap(text: str) -> str:
    return f"(CAST(len(list_intersect({_words_of(_N)}, {_words_of(repr(text))})) AS DOUBLE) / len(list_distinct(list_concat({_words_of(_N)}, {_words_of(repr(text))}))))"


@query("topk_plugin_edit", O.match_sql(_EDIT_Q, more={n.qv: f"SELECT node_id, {L.FEATURES['edit']} FROM nodes WHERE levenshtein({_N}, '{n.label}') <= 2 AND {_N} <> '{n.label}' AND {_N} <> ''" for n in make(['red plte', '1998 10'], []).nodes}))
def topk_plugin_edit(spark: SparkSession, sf: str) -> DataFrame:
    """A misspelt label found through edit distance, in a search."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _EDIT_Q}), plugins=["edit"]), _EDIT_Q)


@query("topk_plugin_jaccard", O.match_sql(_JAC_Q, more={n.qv: f"SELECT node_id, {L.FEATURES['jaccard']} FROM nodes WHERE {_overlap(n.label)} >= 0.5 AND {_N} <> '{n.label}' AND {_N} <> ''" for n in make(['old plate red', '1998 10'], []).nodes}))
def topk_plugin_jaccard(spark: SparkSession, sf: str) -> DataFrame:
    """Labels found by the overlap of their words, as a predicate, in a search."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _JAC_Q}), plugins=["jaccard"]), _JAC_Q)


_REAL = f"""{O.ctes(make(['old plate red', '1998-10'], []))}, r AS (SELECT node_id, max({_overlap('old plate red')}) AS v FROM nodes WHERE {_overlap('old plate red')} >= 0.3 AND {_N} <> '' GROUP BY node_id),
both0 AS (SELECT coalesce(c0.node_id, r.node_id) AS node_id, round(coalesce(f, 0) + 1.5 * coalesce(v, 0), 9) AS f FROM c0 FULL JOIN r ON c0.node_id = r.node_id)
SELECT CAST(row_number() OVER (ORDER BY f DESC, node_id) AS INTEGER) AS rank, f AS score, node_id AS n0 FROM both0 ORDER BY f DESC, node_id LIMIT 20"""
_REAL_Q = make(["old plate red"], k=20)


@query("topk_real_valued", _REAL)
def topk_real_valued(spark: SparkSession, sf: str) -> DataFrame:
    """A feature whose value in [0, 1] scales its weight, in a search."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _REAL_Q}), plugins=["word_overlap"]), _REAL_Q)


_REL_Q = make(["r. plate", ("1998-10", "order"), ("supplier", "supplier")], [(0, 1, "con"), (1, 2, "shipped")], k=20)


@query("topk_edge_label", O.match_sql(_REL_Q))
def topk_edge_label(spark: SparkSession, sf: str) -> DataFrame:
    """Names of relations found through transformations: a prefix and a first word."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _REL_Q})), _REL_Q)


_TYPE_Q = make([("PROMO", "pt"), ("red plate", "part")], [(0, 1)], k=20)


@query("topk_type_label", O.match_sql(_TYPE_Q))
def topk_type_label(spark: SparkSession, sf: str) -> DataFrame:
    """A type found through a transformation of its name: an acronym."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _TYPE_Q})), _TYPE_Q)


_BAG = make(["plate red", "gizmo old"])


def _bag(mode: str) -> None:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        raw = C.lookup(Batch({0: _BAG}), I.build_indexes(load_graph(spark, sf)), words=mode)
        return raw.where(F.col("feature") == L.FEATURES["bag_of_words"]).select("qv", "node_id").distinct()

    test = " UNION ALL ".join(f"SELECT {n.qv} AS qv, node_id FROM words WHERE list_has_{mode}(w, {n.label.split(' ')!r})" for n in _BAG.nodes)
    query(f"tf_bag_{mode}", f"WITH {graph_ctes('star')}, words AS (SELECT node_id, {_words_of(_N)} AS w FROM nodes) SELECT CAST(qv AS INTEGER) AS qv, node_id FROM ({test})")(run)


_bag("any")
_bag("all")
_SIB = make(["bolt", "europe"])


@query("tf_ontology_siblings", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT CAST(qv AS INTEGER) AS qv, node_id FROM (" + " UNION ".join(f"SELECT {n.qv} AS qv, node_id FROM keys WHERE tf IN (0, {L.FEATURES['last_token']}) AND key IN ({', '.join(repr(x) for x in related(n.label.lower(), siblings=True))})" for n in _SIB.nodes) + ")")
def tf_ontology_siblings(spark: SparkSession, sf: str) -> DataFrame:
    """Terms beside, above and below in the hierarchy."""
    raw = C.lookup(Batch({0: _SIB}), I.build_indexes(load_graph(spark, sf)), siblings=True)
    return raw.where(F.col("feature") == L.FEATURES["ontology"]).select("qv", "node_id").distinct()


SMALL = make([("red plate", "part"), ("1998-10", "order"), ("customer", "customer")], [(0, 1), (1, 2)], k=20)


@query("bp_beliefs_tree", f"{O.ctes(SMALL)}, m AS ({O.joined(SMALL, f'{O.total(SMALL)} AS score, c0.node_id AS n0, c1.node_id AS n1, c2.node_id AS n2')}) " + " UNION ALL ".join(f"SELECT {i} AS qv, n{i} AS node_id, round(max(score), 6) AS b FROM m GROUP BY n{i}" for i in range(3)))
def bp_beliefs_tree(spark: SparkSession, sf: str) -> DataFrame:
    """On trees the belief of a node is the score of the best match through it."""
    b, _ = S.propagate(S.space(Batch({0: SMALL}), load_graph(spark, sf)))
    return b.select("qv", "node_id", F.round("b", 6).alias("b"))


_DIRECTED = " UNION ALL ".join(f"SELECT {x} AS src, {y} AS dst, e{e}.{m} AS node_id, c{x}.f + e{e}.f_e AS v FROM e{e} JOIN c{x} ON c{x}.node_id = e{e}.{n}" for e, (a, b) in enumerate(((0, 1), (1, 2))) for x, y, n, m in ((a, b, "a", "b"), (b, a, "b", "a")))


@query("bp_messages_iter1", f"{O.ctes(SMALL)} SELECT CAST(src AS INTEGER) AS src, CAST(dst AS INTEGER) AS dst, node_id, round(max(v), 6) AS v FROM ({_DIRECTED}) GROUP BY src, dst, node_id")
def bp_messages_iter1(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf), reduce=False)
    return S.messages_once(s).select("src", "dst", "node_id", F.round("v", 6).alias("v"))


@query("topk_literal_product", f"{O.ctes(SMALL)}, m AS ({O.joined(SMALL, 'round(ln(c0.f) + ln(c1.f) + ln(c2.f) + ln(e0.f_e) + ln(e1.f_e), 9) AS score, c0.node_id AS n0, c1.node_id AS n1, c2.node_id AS n2')}) " + " UNION ALL ".join(f"SELECT {i} AS qv, n{i} AS node_id, round(max(score), 6) AS b FROM m GROUP BY n{i}" for i in range(3)))
def topk_literal_product(spark: SparkSession, sf: str) -> DataFrame:
    """Beliefs when weights are multiplied instead of added."""
    b, _ = S.propagate(S.space(Batch({0: SMALL}), load_graph(spark, sf)), semiring="literal_product")
    return b.select("qv", "node_id", F.round("b", 6).alias("b"))


_SKETCH_N = " UNION ALL ".join(f"SELECT {n.qv} AS qv, sig AS grp, max(f) AS ub, CAST(count(*) AS BIGINT) AS n_members FROM c{n.qv} GROUP BY sig" for n in SMALL.nodes)


@query("sketch_hyper_nodes", f"{O.ctes(SMALL)} {_SKETCH_N}")
def sketch_hyper_nodes(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf), reduce=False, hold=False)
    return S.hyper_nodes(s).select("qv", "grp", "ub", "n_members")


@query("sketch_hyper_nodes_by_transformation", f"{O.ctes(SMALL)} SELECT CAST(qv AS INTEGER) AS qv, CAST(g AS BIGINT) AS grp, max(f) AS ub, CAST(count(*) AS BIGINT) AS n_members FROM ({' UNION ALL '.join(f'SELECT {n.qv} AS qv, sig, f FROM c{n.qv}' for n in SMALL.nodes)}) JOIN range(63) r(g) ON (sig >> CAST(g AS INTEGER)) & 1 = 1 GROUP BY 1, 2")
def sketch_by_transformation(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf), reduce=False, hold=False)
    return S.hyper_nodes(s, "transformation").select("qv", "grp", "ub", "n_members")


@query("sketch_hyper_edges", f"{O.ctes(SMALL)} SELECT 0 AS qe, a.sig AS ga, b.sig AS gb, max(f_e) AS ub FROM e0 JOIN c0 a ON a.node_id = e0.a JOIN c1 b ON b.node_id = e0.b GROUP BY a.sig, b.sig UNION ALL SELECT 1, a.sig, b.sig, max(f_e) FROM e1 JOIN c1 a ON a.node_id = e1.a JOIN c2 b ON b.node_id = e1.b GROUP BY a.sig, b.sig")
def sketch_hyper_edges(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf), reduce=False, hold=False)
    return S.hyper_edges(s).select("qe", "ga", "gb", "ub")


@query("sketch_bound_check", "SELECT CAST(0 AS BIGINT) AS n_violations")
def sketch_bound_check(spark: SparkSession, sf: str) -> DataFrame:
    """Matches whose score exceeds the bound of their region: none."""
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf))
    m = S.enumerate_query(s, 0)
    hn, he = S.hyper_nodes(s), S.hyper_edges(s)
    for i in range(3):
        m = m.join(hn.where(F.col("qv") == i).select(F.col("grp").alias(f"g{i}"), F.col("ub").alias(f"u{i}")), F.col("sigs")[i] == F.col(f"g{i}"))
    for e, (a, b) in enumerate(((0, 1), (1, 2))):
        m = m.join(he.where(F.col("qe") == e).select(F.col("ga").alias(f"a{e}"), F.col("gb").alias(f"b{e}"), F.col("ub").alias(f"w{e}")), (F.col("sigs")[a] == F.col(f"a{e}")) & (F.col("sigs")[b] == F.col(f"b{e}")))
    return m.where("score > u0 + u1 + u2 + w0 + w1 + 1e-6").agg(F.count("*").alias("n_violations"))


@query("api_query_json", O.match_sql(parse_query('{"nodes": [{"id": 0, "label": "red plate", "type": "part"}, {"id": 1, "label": "1998"}], "edges": [{"from": 0, "to": 1, "rel": "contains"}], "k": 5}')))
def api_query_json(spark: SparkSession, sf: str) -> DataFrame:
    q = parse_query('{"nodes": [{"id": 0, "label": "red plate", "type": "part"}, {"id": 1, "label": "1998"}], "edges": [{"from": 0, "to": 1, "rel": "contains"}], "k": 5}')
    return flat(S.search(load_graph(spark, sf), Batch({0: q})), q)


@query("explain_match")
def explain_match(spark: SparkSession, sf: str) -> DataFrame:
    s = S.space(Batch({0: SMALL}), load_graph(spark, sf))
    return S.explain(S.tree_search(s), s)


#: The entry query: an abbreviated part on an order of a customer in a segment and a nation.
ENTRY = make(["r. plate", ("order", "order"), ("customer", "customer"), "BUILDING", ("nation", "nation")], [(0, 1), (1, 2), (2, 3), (2, 4)], k=10)


@query("entry_tree", O.match_sql(ENTRY))
def entry_tree(spark: SparkSession, sf: str) -> DataFrame:
    return flat(S.tree_search(S.space(Batch({0: ENTRY}), load_graph(spark, sf))), ENTRY)



# Models, dictionaries, groups by transformation

_OR = NoisyOr.of_weights()
_OR_Q = make(["r. plate", ("1998-10", "order")], [(0, 1)], k=20)


def _doubt(v: int) -> str:
    return " * ".join(f"(CASE WHEN (c{v}.sig >> {b}) & 1 = 1 THEN {1 - _OR.reasons[f]!r}::DOUBLE ELSE 1::DOUBLE END)" for f, b in L.FEATURES.items() if f in L.W0 and b < 30)


@query("model_noisy_or", O.match_sql(_OR_Q, score=f"round(round(ln(1 - CAST({_doubt(0)} AS DOUBLE)), 9) + round(ln(1 - CAST({_doubt(1)} AS DOUBLE)), 9) + round(ln({_OR.reasons['hop1']!r}::DOUBLE), 9), 9)"))
def model_noisy_or(spark: SparkSession, sf: str) -> DataFrame:
    """The same search under another probabilistic model."""
    return flat(S.search(load_graph(spark, sf), Batch({0: _OR_Q}), model=_OR), _OR_Q)


@query("idx_label_dictionary", f"WITH {graph_ctes('star')} SELECT label, CAST(count(*) AS BIGINT) AS n_nodes FROM nodes WHERE label IS NOT NULL GROUP BY label")
def idx_label_dictionary(spark: SparkSession, sf: str) -> DataFrame:
    """Each label once, with how many nodes have it."""
    terms, members = I.label_dictionary(load_graph(spark, sf).nodes)
    return terms.join(members.groupBy("label_id").agg(F.count("*").alias("n_nodes")), "label_id").select("label", "n_nodes")


@query("idx_dictionary_lookup", f"WITH {graph_ctes('star')}, {O.key_ctes()} SELECT CAST(qv AS INTEGER) AS qv, node_id, CAST(feature AS INTEGER) AS feature FROM ({_LOOK})")
def idx_dictionary_lookup(spark: SparkSession, sf: str) -> DataFrame:
    """The lookup of idx_string_lookup, by a written index with a dictionary of labels."""
    g = load_graph(spark, sf)
    return C.lookup(Batch({0: LOOKUP}), I.write_dictionary_index(g, scratch(spark, "dictionary"))).select("qv", "node_id", "feature").distinct()


for _m in ("sketch_by_transformation", "sketch_propagate"):

    def _by(spark: SparkSession, sf: str, m: str = _m) -> DataFrame:
        return flat(S.search_grouped(S.space(Batch({0: SMALL}), load_graph(spark, sf)), m).where("rank is not null"), SMALL)

    query(f"topk_{_m}", O.match_sql(SMALL))(_by)


@query("explain_edges")
def explain_edges(spark: SparkSession, sf: str) -> DataFrame:
    """Hops of each edge of the best matches, with a hint for the query's refinement."""
    q = SEARCHES["score_implicit"][0]
    s = S.space(Batch({0: q}), load_graph(spark, sf), d=2)
    return S.explain_edges(S.tree_search(s), s).select("rank", "qe", "hops", "hint")
