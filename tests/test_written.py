from graphmatch.operators import learning
from graphmatch.operators.state import write_graph
from graphmatch.sources.ingest import load_graph

SF = "/root/testdata/sf0.001"


def test_a_written_graph_has_all_rows_and_templates_grow_without_a_shuffle_of_edges(spark, tmp_path, monkeypatch):
    g = load_graph(spark, SF)
    w, _ = write_graph(g, str(tmp_path / "g"))
    for a, b in ((g.nodes, w.nodes), (g.both_ways(), w.both_ways()), (g.attrs, w.attrs)):
        a = a.select(*b.columns)
        assert a.count() == b.count() and a.exceptAll(b).isEmpty()
    plans, keep = [], learning.S.keep

    def seen(df):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return keep(df)

    monkeypatch.setattr(learning.S, "keep", seen)
    rel = dict[tuple, str]()
    for r in w.both_ways().collect():
        rel[r["u"], r["v"]] = min(r["rel"], rel.get((r["u"], r["v"]), r["rel"]))
    made = learning.sample_templates(w, 12, 3, "path", 2)
    assert made and all(e.rel == rel[x.nodes[e.a], x.nodes[e.b]] for x in made for e in x.query.edges)
    assert plans and all("BroadcastHashJoin" in p and "hashpartitioning(u" not in p and "hashpartitioning(src" not in p for p in plans)
