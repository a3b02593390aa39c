import inspect

from graphmatch.operators import learning
from graphmatch.plans import workloads as W

SF = "/root/testdata/sf0.001"


def test_training_covers_the_share_on_both_graphs(spark):
    rows = {(r["setting"], r["method"], r["metric"]): r["value"] for r in W.exp4_coverage(spark, SF, shares=(0.003,), ratios=(0.2, 0.4)).collect()}
    for family in ("star", "all"):
        at = f"{family} coverage=0.003"
        assert rows[at, "engine", "covered"] >= 0.003
        scores = {m: v for (s, m, x), v in rows.items() if s == at and x == "held_out_loglik"}
        assert len(scores) == 2 and scores[f"ratio={rows[at, 'engine', 'ratio']}"] == max(scores.values())
    assert inspect.signature(W.exp4_coverage).parameters["shares"].default == (0.0005, 0.001, 0.002, 0.005, 0.01, 0.02)


def test_templates_of_the_whole_graph_start_at_all_large_types(spark):
    g, _ = W.prepared(spark, SF, "all")
    made = learning.sample_templates(g, 60, 1, seed=3, mixed=True)
    assert len(made) == 60 and {"customer", "order", "event", "document"} <= {learning.type_of(t.nodes[0]) for t in made}
    gone = frozenset(frozenset(t.nodes) for t in made[:30])
    drawn = W.covering(g, 30, seed=2, without=gone)
    assert W.covered(drawn)[-1] >= 30 and not gone & {frozenset(t.nodes) for t in drawn}
