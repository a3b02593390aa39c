import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphmatch.functions import labels as L
from graphmatch.operators import baselines, learning, measures
from graphmatch.operators import candidates as C
from graphmatch.operators import index as I
from graphmatch.operators import search as S
from graphmatch.plans import workloads as W
from graphmatch.query import Batch, QEdge, QNode, QueryGraph, check, connect, date_ranges, keyword_query, make, number_ranges, parse_query, string_keys
from graphmatch.sources.ingest import Graph, load_graph

SF = "/root/testdata/sf0.001"


def graph_of(spark, labels, edges, attrs=()):
    return Graph(
        "own",
        spark.createDataFrame([(i, "t", x) for i, x in enumerate(labels)], "node_id bigint, ntype string, label string"),
        spark.createDataFrame(edges, "src bigint, dst bigint, rel string"),
        spark.createDataFrame(list(attrs), "node_id bigint, attr string, sval string, nval double, unit string, tval string"),
    )


# Transformations


@pytest.mark.parametrize(
    ("tf", "label", "key"),
    [
        ("identity", "Barack Obama", "barack obama"), ("first_token", "Barack Obama", "barack"), ("last_token", "Barack Obama", "obama"), ("abbreviation", "Barack Obama", "b obama"), ("drop_last", "Tom Cruise Jr", "tom cruise"),
        ("prefix", "Doctor", "doc"), ("acronym", "Bank of America", "ba"), ("bag_of_words", "yellow hot taxi", "hot"), ("acronym", "MIDDLE EAST", "me"), ("first_token", "plate", None), ("acronym", "", None), ("identity", "é#Ü x", "é ü x"),
    ],
)
def test_keys(spark, tf, label, key):
    got = {r["key"] for r in L.keys_of(spark.createDataFrame([(label,)], "label string"), [tf]).collect()}
    assert key in got if key else not got


def test_query_labels():
    assert ("30", *number_ranges("~30")[0][2:]) == ("30", "", L.FEATURES["range"])
    assert number_ranges("~30")[0][:2] == (27.0, 33.0)
    assert date_ranges("30 yrs", 2010) == [("1980-01-01", "1980-12-31", L.FEATURES["date_gap"])]
    assert date_ranges("1998-10", 2000)[0][:2] == ("1998-10-01", "1998-10-31")
    assert any(u == "c" and f == L.FEATURES["unit"] and abs(lo) < 1e-6 for lo, _, u, f in number_ranges("32 f"))
    assert ("car", 0, L.FEATURES["synonym"]) in string_keys("AUTOMOBILE")
    assert ("bolt", L.FEATURES["last_token"], L.FEATURES["ontology"]) in string_keys("hardware")


@pytest.mark.parametrize("bad", ['{"nodes": []}', '{"nodes": [{"id": 0, "label": "a"}], "edges": [{"from": 0, "to": 1}]}', '{"nodes": [{"id": 0, "label": "a"}], "edges": [{"from": 0, "to": 0}]}', '{"nodes": [{"id": 0, "label": "a"}], "k": 0}', '{"nodes": [{"id": 0, "label": "a", "type": "nothing"}]}', '{"nodes": [{"id": 0, "label": "a"}, {"id": 0, "label": "b"}]}', '{"nodes": [{"id": 0, "label": " "}]}'])
def test_bad_queries(bad):
    with pytest.raises(ValueError):
        parse_query(bad)


def test_shapes():
    q = make(["a", "b", "c", "d"], [(0, 1), (2, 3)])
    assert q.components() == [[0, 1], [2, 3]] and not q.is_tree()
    assert connect(q).is_tree() and connect(q).edges[-1].implicit
    assert len(connect(q, "all_pairs").edges) == 6
    assert keyword_query(["x", "y", "z"]).is_tree() and make(["a", "b", "c"], [(0, 1), (1, 2)]).diameter() == 2


def test_lookup_is_scan(spark):
    g = load_graph(spark, SF)
    for text in ("r. plate", "me", "~30", "1998-10", "hardware", "little gear", "12 in", "2 yrs ago", "building"):
        b = Batch({0: make([text])})
        a = {tuple(r) for r in C.lookup(b, I.build_indexes(g)).select("node_id", "feature").distinct().collect()}
        assert a == {tuple(r) for r in C.scan(b, g).select("node_id", "feature").distinct().collect()}


def test_plugin(spark):
    if "sound" not in L.FEATURES:
        L.register_transformation("sound", lambda q, g: F.soundex(q) == F.soundex(g), 0.4)
    with pytest.raises(ValueError):
        L.register_transformation("sound", lambda q, g: q == g, 1.0)
    got = C.scan(Batch({0: make(["robert"])}), graph_of(spark, ["Rupert", "Alice"], []), ["sound"]).collect()
    assert [(r["node_id"], r["feature"]) for r in got] == [(0, L.FEATURES["sound"])]


def test_index_written_and_grown(spark, tmp_path):
    g = graph_of(spark, ["red plate", "old gear"], [(0, 1, "r")], [(0, "size", "3", 3.0, "cm", None)])
    I.build_indexes(g, str(tmp_path / "i"))
    more = graph_of(spark, ["red plate", "old gear", "red rod"], [], [(2, "size", "4", 4.0, "cm", None)])
    for _ in range(2):
        I.append_index(spark, str(tmp_path / "i"), more.nodes, more.attrs)
    idx = I.open_indexes(spark, str(tmp_path / "i"))
    assert sorted(r["node_id"] for r in idx.postings.where("key = 'red' AND tf = 1").collect()) == [0, 2]
    assert idx.numbers.count() == 2
    plan = C.lookup(Batch({0: make(["red"])}), idx)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(key" in plan or "EqualTo(key" in plan
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    assert {r["index"] for r in I.index_report(spark, str(tmp_path / "i")).collect()} == {"postings", "numbers", "dates", "nodes"}


# Search, against brute force over random spaces


def random_local(rng, q, n=6, p=0.5):
    cands = {x.qv: {10 * x.qv + i: round(rng.choice((0.5, 1.0, 2.0, 3.0)), 1) for i in range(rng.randint(1, n))} for x in q.nodes}
    sigs = {v: {i: int(w * 10) for i, w in c.items()} for v, c in cands.items()}
    pairs = {e: {} for e in range(len(q.edges))}
    for e, x in enumerate(q.edges):
        for a in cands[x.a]:
            for b in cands[x.b]:
                if rng.random() < p:
                    pairs[e].setdefault(a, {})[b] = rng.choice((0.6, 1.5))
    return S.Local(q, cands, pairs, sigs)


def brute(x):
    out = []
    for nodes in itertools.product(*[sorted(x.cands[n.qv]) for n in x.q.nodes]):
        at = dict(zip((n.qv for n in x.q.nodes), nodes))
        if all(at[e.b] in x.pairs[i].get(at[e.a], {}) for i, e in enumerate(x.q.edges)):
            out.append((x.score(nodes), nodes))
    return sorted(out, key=lambda r: (-r[0], r[1]))


TREE4 = make(["a", "b", "c", "d"], [(0, 1), (1, 2), (1, 3)], k=5)
LOOP4 = make(["a", "b", "c", "d"], [(0, 1), (1, 2), (2, 3), (3, 0)], k=5)


def test_sketch_and_enumeration_are_brute_force():
    rng = random.Random(1)
    for q in (TREE4, LOOP4, make(["a"], k=3)):
        for _ in range(60):
            x = random_local(rng, q)
            want = brute(x)
            assert x.all_matches(1000) == want
            assert x.sketched(5) == want[:5]


def test_overlapping_groups_and_refreshed_regions():
    rng = random.Random(8)
    for _ in range(40):
        x = random_local(rng, TREE4)
        x.sigs = {v: {i: rng.randint(1, 7) for i in c} for v, c in x.cands.items()}
        want = brute(x)[:5]
        assert x.sketched(5, "transformation") == want
        got = x.sketched(5, "transformation", "propagate", True)
        assert [s for s, _ in got] == [s for s, _ in want]
        assert [s for s, _ in x.sketched(5, "signature", "propagate")] == [s for s, _ in want]


def test_message_passing_is_exact_on_trees():
    rng = random.Random(2)
    for _ in range(60):
        x = random_local(rng, TREE4)
        want = brute(x)
        got = x.kbest(5)
        assert [s for s, _ in got] == [s for s, _ in want[:5]]


def test_message_passing_on_loops_loses_little():
    rng = random.Random(3)
    best = ours = 0.0
    for _ in range(80):
        x = random_local(rng, LOOP4, p=0.6)
        want = brute(x)
        if want:
            best += want[0][0]
            ours += max([s for s, _ in x.kbest(1)], default=0.0)
    assert ours >= 0.97 * best


def test_conditioning_is_exact_on_loops():
    rng = random.Random(5)
    for q in (LOOP4, make(["a", "b", "c"], [(0, 1), (1, 2), (0, 2)], k=5)):
        for _ in range(25):
            x = random_local(rng, q, n=4)
            assert [s for s, _ in x.conditioned(5)] == [s for s, _ in brute(x)[:5]]


def test_bounds_of_regions():
    """Groups by the full set of transformations bound their matches; groups labelled by one weight do not."""
    rng = random.Random(4)
    broken = 0
    for _ in range(60):
        x = random_local(rng, TREE4)
        for s, nodes in brute(x):
            bound = sum(max(w for i, w in x.cands[n.qv].items() if x.sigs[n.qv][i] == x.sigs[n.qv][m]) for n, m in zip(x.q.nodes, nodes)) + sum(max(x.pairs[e][a][b] for a in x.pairs[e] for b in x.pairs[e][a] if x.sigs[ed.a][a] == x.sigs[ed.a][nodes[ed.a]] and x.sigs[ed.b][b] == x.sigs[ed.b][nodes[ed.b]]) for e, ed in enumerate(x.q.edges))
            assert s <= bound + 1e-9
            broken += s > sum(min(x.cands[n.qv].values()) for n in x.q.nodes) + 1.5 * len(x.q.edges)
    assert broken


def test_methods_agree_on_the_star_graph(spark):
    g = load_graph(spark, SF)
    tree = make(["r. plate", ("order", "order"), ("customer", "customer"), ("BUILDING", "segment")], [(0, 1), (1, 2), (2, 3)], k=7)
    two = make(["hardware", ("1998", "order")], [(0, 1, "contains")], k=4)
    s = S.space(Batch({3: tree, 5: two}), g)
    rows = {m: [tuple(r) for r in f(s).select("query_id", "rank", "score", "nodes").orderBy("query_id", "rank").collect()] for m, f in {"enum": S.exhaustive, "tree": S.tree_search, "sketch": S.topk, "grouped": lambda x: S.search_grouped(x).where("rank is not null")}.items()}
    assert rows["enum"] and rows["enum"] == rows["tree"] == rows["sketch"] == rows["grouped"]
    assert [r[2] for r in rows["enum"]] == [r[2] for r in S.direct_propagation(s).orderBy("query_id", "rank").collect()]
    c = []
    S.topk(s, edges="query", counters=c).collect()
    assert c[0].rounds >= 1
    b, n = S.propagate(s)
    assert n <= tree.diameter() + 2
    top = {r["query_id"]: r["b"] for r in b.groupBy("query_id").agg(F.max("b").alias("b")).collect()}
    assert top == {3: rows["enum"][0][2], 5: [r for r in rows["enum"] if r[0] == 5][0][2]}


def test_probabilities_sum_to_one(spark):
    g = graph_of(spark, ["ab cd", "ab", "x y", "x"], [(0, 2, "r"), (1, 2, "r"), (0, 3, "r")])
    q = make(["ab", "x"], [(0, 1)], k=50)
    s = S.space(Batch({0: q}), g)
    assert abs(S.probabilities(S.tree_search(s), s).agg(F.sum("probability")).first()[0] - 1) < 1e-9


def test_identical_first_and_empty_results(spark):
    g = graph_of(spark, ["obama", "barack obama"], [])
    m = S.search(g, Batch({0: make(["barack obama"], k=5)}), method="tree", pin_identical=True).collect()
    assert m[0]["nodes"] == [1]
    assert S.search(g, Batch({0: make(["nobody"])})).count() == 0
    with pytest.raises(ValueError):
        S.search(g, Batch({0: make(["x"])}), method="other")


def test_types_as_filter_and_as_feature(spark):
    g = load_graph(spark, SF)
    b = Batch({0: make([("NATION_3", "nation")])})
    f = S.space(b, g, type_mode="filter").cands.collect()
    assert len(f) == 1 and f[0]["f"] == pytest.approx(L.W0["identity"] + L.W0["type_identity"])
    q = Batch({0: make([("small", "nation")])})
    assert S.space(q, g, type_mode="filter").cands.count() == 0 and S.space(q, g, type_mode="feature").cands.count() > 0
    with pytest.raises(ValueError):
        S.space(b, g, type_mode="other")


def test_times_and_speed_ups(spark):
    assert measures.timed(lambda: spark.range(5), 2).count() == 2
    t = spark.createDataFrame([("a", 4.0), ("b", 1.0)], "method string, seconds double")
    assert {r["method"]: r["speedup"] for r in measures.speedup(t, "a").collect()} == {"a": 1.0, "b": 4.0}


def test_paths_and_implicit_edges(spark):
    g = graph_of(spark, ["aa", "mm", "bb", "nn"], [(0, 1, "r"), (1, 2, "r"), (2, 3, "r")])
    for d, target, hops in ((1, "mm", 1), (2, "bb", 2), (3, "nn", 3)):
        p = S.space(Batch({0: make(["aa", target], [(0, 1)])}), g, d=d).pairs.collect()
        assert [(r["a"], r["hops"]) for r in p] == [(0, hops)]
    q = keyword_query(["aa", "bb"])
    p = S.space(Batch({0: q}), g, d=2).pairs.collect()
    assert p[0]["f_e"] == L.W0["implicit2"]


# Learning


def test_gradient_and_training():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 3, (60, len(learning.NAMES))).astype(float)
    q = np.repeat(np.arange(6), 10)
    y = np.zeros(60)
    y[::10] = 1
    t = learning.Training(x, q, y, learning.NAMES)
    w = rng.standard_normal(len(learning.NAMES))
    v, g = t.objective(w)
    for j in range(0, len(w), 5):
        d = np.zeros(len(w))
        d[j] = 1e-5
        assert abs((t.objective(w + d)[0] - t.objective(w - d)[0]) / 2e-5 - g[j]) < 1e-4
    _, trace = learning.train(t)
    assert all(b <= a + 1e-9 for a, b in zip(trace, trace[1:])) and trace[-1] < trace[0]


def test_lbfgs_on_a_quadratic():
    a = np.diag([1.0, 10.0, 100.0])
    w, _ = learning.lbfgs(lambda v: (float(v @ a @ v) / 2 - v.sum(), a @ v - 1), np.zeros(3))
    assert np.allclose(w, [1, 0.1, 0.01], atol=1e-4)


def test_training_prefers_what_leads_to_the_origin(spark):
    names = ("anna", "bert", "carl", "dora", "adam", "bill")
    g = graph_of(spark, [f"{a} stone" for a in names] + ["stone age"], [])
    made = [learning.Template(QueryGraph((QNode(0, "stone"),), ()), (i,)) for i in range(len(names))]
    w, _ = learning.train(learning.build_training(g, made, chunk=50))
    assert w["last_token"] > w["first_token"]


def test_templates_and_injection(spark):
    g = load_graph(spark, SF)
    for shape in ("path", "star", "tree"):
        t = learning.sample_templates(g, 5, 3, shape)
        assert len(t) == 5 and all(x.query.is_tree() and len(x.nodes) == 3 for x in t)
    made = learning.inject(t, 0.3)
    assert all(any(a.label != b.label for a, b in zip(x.query.nodes, y.query.nodes)) for x, y in zip(t, made))
    assert learning.sample_templates(g, 5, 3, "path") == learning.sample_templates(g, 5, 3, "path")
    cyc = learning.sample_templates(g, 3, 3, "cycle")
    assert all(len(x.query.edges) == 3 for x in cyc)


def test_full_labels_and_origins_in_training(spark):
    long = " ".join(f"word{i}" for i in range(60))
    g = graph_of(spark, [f"{long} one", f"{long} two", "mid", "end"], [(0, 2, "r"), (1, 2, "r"), (2, 3, "s")])
    t = learning.sample_templates(g, 4, 1)
    assert {x.query.nodes[0].label for x in t} == {f"{long} one", f"{long} two", "mid", "end"}
    got = learning.build_training(g, t)
    assert sorted(set(got.query.tolist())) == [0, 1, 2, 3] and (got.wanted.reshape(-1) == 3).sum() == 4


def test_edge_weights_are_learned(spark):
    # A path of two hops leads to the origin, while a direct edge leads elsewhere.
    labels, edges, made = [], [], []
    for i in range(6):
        a, m, b, c = range(4 * i, 4 * i + 4)
        labels += [f"aa{i}", f"mm{i}", f"zz{i} left", f"zz{i} right"]
        edges += [(a, m, "r"), (m, b, "r"), (a, c, "r")]
        made.append(learning.Template(make([f"aa{i}", f"zz{i}"], [(0, 1)]), (a, b)))
    t = learning.build_training(graph_of(spark, labels, edges), made, d=2)
    w, _ = learning.train(t)
    assert "hop2" in t.varying() and w["hop2"] > w["hop1"]
    named = [learning.Template(make([f"aa{i}", f"zz{i}"], [(0, 1, "s" if i else "r")]), (4 * i, 4 * i + 3)) for i in range(6)]
    t = learning.build_training(graph_of(spark, labels, [*edges, *((4 * i, 4 * i + 3, "s") for i in range(6))]), named, d=2)
    assert learning.train(t)[0]["rel_identity"] > 0.1


def test_kinds_have_the_likelihood_of_all_matches(spark):
    g = load_graph(spark, SF)
    q = make([("plate", "part"), ("1998", "order")], [(0, 1, "contains")], k=5)
    s = S.space(Batch({0: q}), g, d=2)
    every = S.enumerate_query(s, 0).collect()
    origin = tuple(every[3]["nodes"])
    t = learning.training_of(s, {0: {origin}})
    w = np.array([L.W0[f] for f in t.names])
    value, _ = t.objective(w, 0.0)
    score = np.array([r["score"] for r in every])
    assert t.count.sum() == len(every)
    assert abs(value - (np.log(np.exp(score).sum()) - score[3])) < 1e-6


def test_contraction_and_values(spark):
    t = learning.Template(make(["red plate", "order 1998-10-03", "x y"], [(0, 1, "r"), (1, 2, "s")]), (1, 2, 3), (((30.0, "cm", None),), ((None, "", "1998-10-03"),), ()))
    c = learning.contracted(t, random.Random(1))
    assert c.nodes == (1, 3) and [(e.a, e.b, e.rel) for e in c.query.edges] == [(0, 1, None)]
    ways = learning.transformed("red plate", t.values[0])
    assert ways["range"] == "~30" and ways["unit"].split()[1] in ("in", "km", "m", "mi", "mm") and ways["synonym"] == "crimson plate" and ways["ontology"] == "metalwork"
    assert learning.transformed("order 1998-10-03", t.values[1])["date_gap"] == "2 yrs ago"
    made = learning.inject([t] * 30, 0.9, 3, contract=0.5)
    assert {len(x.nodes) for x in made} == {2, 3}


def test_feedback_teaches(spark):
    names = ("anna", "bert", "carl")
    g = graph_of(spark, [f"{a} stone" for a in names] + ["stone age"], [])
    b = Batch({0: make(["stone"], k=5)})
    m = S.search(g, b, method="tree")
    log = spark.createDataFrame([(0, r["rank"], True) for r in m.collect() if r["nodes"][0] < 3][:2], "query_id int, rank int, good boolean")
    t = learning.feedback_training(g, b, learning.instances_from_log(log, m))
    assert t.wanted.sum() == 2 and learning.train(t)[0]["last_token"] > learning.train(t)[0]["first_token"]
    assert not len(learning.feedback_training(g, b, learning.instances_from_log(log.where("false"), m)).x)


def test_cross_validation_picks_a_ratio(spark):
    best, scores = learning.cross_validate(load_graph(spark, SF), learning.sample_templates(load_graph(spark, SF), 5, 2), [0.2, 0.6], k=2)
    assert best in scores and len(scores) == 2


def test_many_ranges_and_keys_reach_the_scan(spark, tmp_path):
    g = graph_of(spark, ["red plate"], [], [(0, "size", "3", 3.0, "cm", None), (0, "day", "x", None, "", "1998-10-03")])
    idx = I.build_indexes(g, str(tmp_path / "i"))
    plan = C.lookup(Batch({0: make(["~3", "1998-10"])}), idx)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(nval,2.7)" in plan and "GreaterThanOrEqual(tval,1998-10-01)" in plan
    many = Batch({i: make([f"key{i} word{i}"]) for i in range(1400)})
    plan = C.lookup(many, idx)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(key" in plan
    assert C.lookup(Batch({**many.queries, 999: make(["red plate"])}), idx).count() == 1


def test_explain_edges(spark):
    g = graph_of(spark, ["aa", "mm", "bb"], [(0, 1, "r"), (1, 2, "r")])
    for labels, d, hint in ((["aa", "mm"], 1, "draw this edge"), (["aa", "bb"], 2, "add the nodes on the path")):
        s = S.space(Batch({0: keyword_query(labels)}), g, d=d)
        assert [r["hint"] for r in S.explain_edges(S.tree_search(s), s).collect()] == [hint]


def test_model_roundtrip(spark, tmp_path):
    learning.save_model(spark, {"identity": 1.5}, str(tmp_path / "m"), "a")
    assert learning.load_model(spark, str(tmp_path / "m"), "a") == {"identity": 1.5}
    with pytest.raises(ValueError):
        learning.load_model(spark, str(tmp_path / "m"), "b")
    learning.mark_good(spark, str(tmp_path / "log"), 1, 2)
    m = spark.createDataFrame([(1, 2, 1.0, [5])], S.MATCH)
    assert learning.instances_from_log(spark.read.parquet(str(tmp_path / "log")), m).first()["nodes"] == [5]


# Measures


def test_measures_by_hand(spark):
    m = spark.createDataFrame([(1, i + 1, 1.0, [i]) for i in range(5)], S.MATCH)
    t = spark.createDataFrame([(1, [0]), (1, [2])], "query_id int, nodes array<bigint>")
    one = spark.createDataFrame([(1, [0])], "query_id int, nodes array<bigint>")
    assert measures.map_at_k(m, t, 5).first()["value"] == 0.133333
    assert measures.map_at_k(m, one, 5).first()["value"] == 0.2
    assert measures.precision_at_k(m, t, 5).first()["value"] == 0.4
    g = spark.createDataFrame([(1, [0], 3), (1, [1], 1), (1, [3], 3), (1, [4], 1)], "query_id int, nodes array<bigint>, grade int")
    assert measures.ndcg_at_k(m, g, 5).first()["value"] == 0.893525
    assert measures.quality_loss(0.9, 1.0) == pytest.approx(0.1)
    assert math.isclose(measures.runtime_ratio(spark.createDataFrame([("a", 2.0), ("b", 3.0)], "graph string, seconds double")).orderBy("graph").collect()[1]["ratio"], 1.5)


def test_selectivity_and_equal_weights(spark):
    idx = I.build_indexes(load_graph(spark, SF))
    w = baselines.selectivity_weights(idx.postings)
    assert w["identity"] > w["first_token"] and set(baselines.equal_weights().values()) == {1.0}


def test_templates_are_queries():
    t = W.templates()
    assert len(t) == 45 and all(check(q) for _, q in t.values())
    assert all(q.is_tree() for n, (_, q) in t.items() if n.startswith("A"))
    assert QEdge(0, 1) in t["B01"][1].edges
