"""Query templates on the tables, and the experiments: each returns its report as a DataFrame."""

from __future__ import annotations

import bisect
import math
import random
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.operators import baselines, learning, measures
from graphmatch.operators import search as S
from graphmatch.operators.index import Indexes, build_indexes, timed_build
from graphmatch.operators.state import scratch, write_graph
from graphmatch.query import Batch, QueryGraph, connect, make
from graphmatch.sources.ingest import Graph, load_graph

ADJECTIVES = "small large hot cold old new red blue".split()
NOUNS = "bolt ring rod gear anvil plate widget gizmo".split()
SEGMENTS = "AUTOMOBILE BUILDING FURNITURE HOUSEHOLD MACHINERY".split()
REGIONS = ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]
PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
LANGS = ["en", "de", "fr", "es"]


def constants(seed: int) -> dict[str, str]:
    r = random.Random(seed)
    a, n, y = r.choice(ADJECTIVES), r.choice(NOUNS), r.randint(1996, 2000)
    return {
        "part": f"{a} {n}", "abbr": f"{a[0]}. {n}", "noun": n, "date": f"{y}-{r.randint(1, 12):02d}", "year": str(y), "segment": r.choice(SEGMENTS), "region": r.choice(REGIONS), "nation": f"NATION_{r.randrange(25)}",
        "priority": r.choice(PRIORITIES), "brand": f"Brand#{r.randint(1, 25)}", "size": f"~{r.randint(10, 40)}", "lang": r.choice(LANGS), "source": f"src{r.randrange(20)}", "etype": r.choice(["click", "view", "purchase"]), "acronym": "me",
    }


O, C, N, R, P, SUP, SEG, PRI, B, PT = (("order", "order"), ("customer", "customer"), ("nation", "nation"), "region", "part", ("supplier", "supplier"), "segment", "priority", "brand", ("economy", "part_type"))


def templates(seed: int = 1) -> dict[str, tuple[str, QueryGraph]]:
    """All templates by name, with the graph family and the query that a seed's constants make."""
    c = constants(seed)
    part, abbr, order, seg, reg, nat, pri, brand = (c["part"], "part"), (c["abbr"], "part"), (c["date"], "order"), (c["segment"], "segment"), (c["region"], "region"), (c["nation"], "nation"), (c["priority"], "priority"), (c["brand"], "brand")
    src, lang = (c["source"], "source"), (c["lang"], "lang")
    doc, page, item, turn, conv = ("licensed", "document"), ("the", "page"), ("the", "item"), ("the", "turn"), ("conversation", "conversation")
    qual, tox, et = ("quality 1", "quality"), ("toxic 1", "toxicity"), (c["etype"], "event_type")
    ev = (c["etype"], "event")
    t: dict[str, tuple[str, list, list]] = {
        "A01": ("star", [abbr], []), "A02": ("star", [order], []), "A03": ("star", [seg], []), "A04": ("text", [doc], []), "A05": ("star", [reg], []),
        "A06": ("star", [abbr, order], [(0, 1)]), "A07": ("star", [part, SUP], [(0, 1)]), "A08": ("star", [order, C, nat], [(0, 1), (1, 2)]), "A09": ("star", [abbr, O, C], [(0, 1), (1, 2)]), "A10": ("star", [C, N, reg], [(0, 1), (1, 2)]),
        "A11": ("text", [doc, src], [(0, 1)]), "A12": ("text", [page, ("example", "host")], [(0, 1)]),
        "A13": ("star", [order, part, C, pri], [(0, 1), (0, 2), (0, 3)]), "A14": ("star", [SUP, nat, part], [(0, 1), (0, 2)]), "A15": ("star", [part, brand, PT, SUP], [(0, 1), (0, 2), (0, 3)]), "A16": ("text", [doc, lang, src, qual], [(0, 1), (0, 2), (0, 3)]),
        "A17": ("text", [turn, conv, turn], [(0, 1), (0, 2)]), "A18": ("all", [C, ev, seg], [(0, 1), (0, 2)]), "A19": ("star", [order, SUP, part, C, pri], [(0, 1), (0, 2), (0, 3), (0, 4)]), "A20": ("star", [nat, reg, C, SUP], [(0, 1), (0, 2), (0, 3)]),
        "A21": ("star", [O, C, N, reg, abbr], [(0, 1), (1, 2), (2, 3), (0, 4)]), "A22": ("star", [order, C, seg, part, brand, SUP, nat], [(0, 1), (1, 2), (0, 3), (3, 4), (0, 5), (5, 6)]), "A23": ("star", [part, PT, SUP, N, reg, order, pri], [(0, 1), (0, 2), (2, 3), (3, 4), (0, 5), (5, 6)]),
        "A24": ("text", [lang, doc, src, page, ("example", "host")], [(0, 1), (1, 2), (0, 3), (3, 4)]), "A25": ("all", [C, ev, et, order, part, brand], [(0, 1), (1, 2), (0, 3), (3, 4), (4, 5)]),
        "B01": ("star", [c["noun"], c["date"], "supplier"], [(0, 1), (1, 2), (0, 2)]), "B02": ("star", [part, O, SUP], [(0, 1), (1, 2), (0, 2)]), "B03": ("star", [(c["noun"], "part"), order, SUP], [(0, 1), (1, 2), (0, 2)]), "B04": ("star", [part, order, SUP, brand], [(0, 1), (1, 2), (0, 2), (0, 3)]),
        "B05": ("star", [part, SUP, (c["noun"], "part"), brand], [(0, 1), (1, 2), (0, 3), (2, 3)]), "B06": ("star", [part, order, SUP, pri], [(0, 1), (1, 2), (0, 2), (1, 3)]), "B07": ("star", [SUP, nat, C, order], [(0, 1), (1, 2), (2, 3), (3, 0)]), "B08": ("star", [part, order, (c["noun"], "part"), SUP], [(0, 1), (1, 2), (1, 3), (0, 3), (2, 3)]),
        "B09": ("star", [C, order, (c["year"], "order"), part], [(0, 1), (0, 2), (1, 3), (2, 3)]), "B10": ("star", [nat, SUP, ("Supplier", "supplier"), part], [(0, 1), (0, 2), (1, 3), (2, 3)]), "B11": ("text", [doc, src, lang, ("cc", "document")], [(0, 1), (0, 2), (3, 1), (3, 2)]), "B12": ("text", [("the", "document"), item, ("and", "document"), lang], [(0, 1), (2, 1), (0, 3), (2, 3)]),
        "B13": ("star", [SUP, nat, C, order, part], [(0, 1), (1, 2), (2, 3), (3, 0), (3, 4)]), "B14": ("star", [SUP, nat, C, order, reg], [(0, 1), (1, 2), (2, 3), (3, 0), (1, 4)]), "B15": ("star", [part, order, (c["noun"], "part"), SUP, C, N], [(0, 1), (1, 2), (1, 3), (0, 3), (2, 3), (1, 4), (4, 5)]),
        "B16": ("all", [C, ev, order, part, SUP, nat], [(0, 1), (0, 2), (2, 3), (3, 4), (4, 5), (5, 0)]), "B17": ("text", [("the", "document"), item, ("and", "document"), qual, tox], [(0, 1), (2, 1), (0, 3), (2, 4)]),
        "B18": ("star", [part, order, C, nat], [(0, 1), (2, 3)]), "B19": ("star", [reg, nat, seg], []), "B20": ("star", [order, C, reg], [(0, 1)]),
    }
    out = {}
    for name, (family, labels, edges) in t.items():
        q = make(labels, edges)
        out[name] = (family, connect(q) if len(q.components()) > 1 else q)
    return out


def template_query(name: str, seed: int = 1, k: int = 20) -> tuple[Callable, str]:
    """A query that runs a template by the sketch, and its SQL."""
    from graphmatch.plans import oracle

    family, q = templates(seed)[name]
    q = QueryGraph(q.nodes, q.edges, k, q.as_of)
    d = 2 if any(e.implicit for e in q.edges) else 1

    def run(spark: SparkSession, sf: str) -> DataFrame:
        m = S.topk(S.space(Batch({0: q}), load_graph(spark, sf, family), d=d))
        return m.select("rank", "score", *[F.col("nodes")[i].alias(f"n{i}") for i in range(len(q.nodes))])

    return run, oracle.match_sql(q, family, d=d)


# Experiments


def workload(graph: Graph, n: int, size: int, ratio: float, seed: int, shape: str = "any", k: int = 20) -> tuple[list[learning.Template], list[learning.Template]]:
    """Origins and the queries made of them."""
    origin = learning.sample_templates(graph, n, size, shape, seed)
    made = learning.inject(origin, ratio, seed)
    return origin, [learning.Template(QueryGraph(t.query.nodes, t.query.edges, k), t.nodes) for t in made]


def truth_of(spark: SparkSession, queries: list[learning.Template], s: S.Space, shift: int = 0) -> DataFrame:
    """(query_id, nodes): the origins and the identical matches."""
    own = spark.createDataFrame([(i + shift, list(t.nodes)) for i, t in enumerate(queries)], "query_id int, nodes array<bigint>")
    return own.unionByName(learning.identical_matches(s)).distinct()


def grades_of(spark: SparkSession, queries: list[learning.Template], s: S.Space, matches: DataFrame) -> DataFrame:
    """(query_id, nodes, grade): 3 for origins and identical matches, 1 for answers with half of an origin's nodes or more."""
    good = S.keep(truth_of(spark, queries, s))
    own = F.broadcast(spark.createDataFrame([(i, list(t.nodes)) for i, t in enumerate(queries)], "query_id int, origin array<bigint>"))
    half = matches.select("query_id", "nodes").distinct().join(own, "query_id").where(F.size(F.array_intersect("nodes", "origin")) * 2 >= F.size("origin")).select("query_id", "nodes").join(good, ["query_id", "nodes"], "left_anti")
    return good.withColumn("grade", F.lit(3)).unionByName(half.withColumn("grade", F.lit(1)))


def learn(graph: Graph, idx: Indexes, n: int, ratio: float = 0.3, seed: int = 7, w0: dict | None = None) -> tuple[dict[str, float], learning.Training]:
    t = learning.build_training(graph, [x for size in (1, 2, 3) for x in workload(graph, max(1, n // 3), size, ratio, seed + size)[1]], idx)
    return learning.train(t, w0)[0], t


def method_matches(method: str, graph: Graph, idx: Indexes, base: S.Space, learned: dict[str, float]) -> DataFrame:
    if method == "ir_keyword":
        return baselines.ir_keyword(base.batch, graph, idx)
    w = {"equal_weight": baselines.equal_weights, "selectivity_weight": lambda: baselines.selectivity_weights(idx.postings), "engine": lambda: learned, "exhaustive": lambda: learned}[method]()
    return S.search_grouped(S.reweigh(base, w), "exhaustive" if method == "exhaustive" else "sketch").where("rank is not null").select("query_id", "rank", "score", "nodes")


METHODS = ("ir_keyword", "equal_weight", "selectivity_weight", "engine", "exhaustive")


def prepared(spark: SparkSession, sf: str, family: str) -> tuple[Graph, Indexes]:
    """The family's graph and indexes, written once for many searches."""
    return write_graph(load_graph(spark, sf, family), scratch(spark, f"graph-{family}"))


def quality(spark: SparkSession, graph: Graph, idx: Indexes, learned: dict[str, float], *, n: int, size: int, ratio: float, methods: tuple = METHODS, seed: int = 101) -> dict[str, float]:
    """MAP@5 by method on fresh test queries."""
    _, queries = workload(graph, n, size, ratio, seed)
    if not queries:
        return {}
    base = S.space(Batch({i: t.query for i, t in enumerate(queries)}), graph, idx)
    truth = S.keep(truth_of(spark, queries, base))
    return {m: measures.map_at_k(method_matches(m, graph, idx, base, learned), truth, 5).first()["value"] for m in methods}


def report(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """(setting, method, metric, value)."""
    return spark.createDataFrame([(str(a), b, c, float(v)) for a, b, c, v in rows if v is not None], "setting string, method string, metric string, value double")


def exp0_case_study(spark: SparkSession, sf: str) -> DataFrame:
    """Three queries, by the engine and by keyword search: (query_id, method, rank, score, nodes)."""
    g, idx = prepared(spark, sf, "star")
    qs = {
        0: make(["~30", "Brand#7", ("order", "order"), ("customer", "customer"), "BUILDING"], [(0, 1), (0, 2), (2, 3), (3, 4)], k=5),
        1: connect(make([("red gear", "part"), ("1998-10", "order"), ("NATION_7", "nation")], [(0, 1)], k=5)),
        2: make([("2 yrs ago", "order"), ("customer", "customer"), ("nation", "nation"), "me"], [(0, 1), (1, 2), (2, 3)], k=5),
    }
    s = S.space(Batch(qs), g, idx, d=2)
    ours = S.search_grouped(s).where("rank is not null").select("query_id", F.lit("engine").alias("method"), "rank", "score", "nodes")
    return ours.unionByName(baselines.ir_keyword(Batch(qs), g, idx).select("query_id", F.lit("ir_keyword").alias("method"), "rank", "score", "nodes"))


def exp1_graded(spark: SparkSession, sf: str, families: tuple = ("star",), n: int = 12) -> DataFrame:
    """NDCG@5 by family and method, with grades by rule."""
    rows = []
    for family in families:
        g, idx = prepared(spark, sf, family)
        learned, _ = learn(g, idx, n)
        _, queries = workload(g, n, 2, 0.3, 55)
        base = S.space(Batch({i: t.query for i, t in enumerate(queries)}), g, idx)
        for m in METHODS:
            found = S.keep(method_matches(m, g, idx, base, learned))
            rows.append((family, m, "ndcg_at_5", measures.ndcg_at_k(found, grades_of(spark, queries, base, found), 5).first()["value"]))
    return report(spark, rows)


def exp2_by_size(spark: SparkSession, sf: str, family: str = "star", sizes: tuple = (1, 2, 3), n: int = 10, ratio: float = 0.3) -> DataFrame:
    """MAP@5 by query size and method."""
    g, idx = prepared(spark, sf, family)
    learned, _ = learn(g, idx, 12)
    return report(spark, [(f"size={s}", m, "map_at_5", v) for s in sizes for m, v in quality(spark, g, idx, learned, n=n, size=s, ratio=ratio).items()])


def exp2_by_ratio(spark: SparkSession, sf: str, family: str = "star", ratios: tuple = (0.2, 0.3, 0.4, 0.5, 0.6), n: int = 10, size: int = 3) -> DataFrame:
    """MAP@5 by transformation ratio and method, and the loss against enumeration."""
    g, idx = prepared(spark, sf, family)
    learned, _ = learn(g, idx, 12)
    rows = []
    for r in ratios:
        q = quality(spark, g, idx, learned, n=n, size=size, ratio=r)
        rows += [(f"ratio={r}", m, "map_at_5", v) for m, v in q.items()]
        rows.append((f"ratio={r}", "engine", "loss", measures.quality_loss(q.get("engine", 0.0), q.get("exhaustive", 0.0))))
    return report(spark, rows)


def times(spark: SparkSession, graph: Graph, idx: Indexes, queries: list[QueryGraph], methods: tuple = ("sketch", "exhaustive", "direct"), weights: dict | None = None, d: int = 1) -> list[tuple[str, str, float]]:
    """(method, measure, value): search seconds a query on one core, batch seconds with the lookup, and work, by method."""
    out = []
    began = time.time()
    s = S.space(Batch(dict(enumerate(queries))), graph, idx, weights, d=d)
    lookup = time.time() - began
    for m in methods:
        began = time.time()
        r = S.search_grouped(s, m).groupBy("query_id").agg(F.first("seconds").alias("s"), F.first("visited").alias("v"), F.first("regions_opened").alias("o"), F.first("propagations").alias("p")).agg(F.avg("s"), F.avg("v"), F.avg("o"), F.avg("p")).first()
        batch = time.time() - began
        if r[0] is None:
            continue
        out += [(m, "search_seconds", r[0]), (m, "batch_seconds", batch), (m, "visited", r[1]), (m, "regions_opened", r[2]), (m, "propagations", r[3])]
    out.append(("lookup", "batch_seconds", lookup))
    return out


def template_batch(size: int, seeds: tuple = (1, 2, 3), k: int = 20) -> list[QueryGraph]:
    """The templates of the star graph with this many nodes, for some seeds' constants."""
    return [QueryGraph(q.nodes, q.edges, k, q.as_of) for s in seeds for f, q in templates(s).values() if f == "star" and len(q.nodes) == size and not any(e.implicit for e in q.edges)]


def exp3_time_by_size(spark: SparkSession, sf: str, sizes: tuple = (2, 3, 4, 5), seeds: tuple = (1, 2, 3), methods: tuple = ("sketch", "exhaustive", "direct")) -> DataFrame:
    """Search time and work by query size, on the templates: sketch, enumeration, message passing."""
    g, idx = prepared(spark, sf, "star")
    return report(spark, [(f"size={s}", *x) for s in sizes for x in times(spark, g, idx, template_batch(s, seeds), methods)])


def exp3_time_by_ratio(spark: SparkSession, sf: str, ratios: tuple = (0.2, 0.3, 0.4, 0.5, 0.6), n: int = 10) -> DataFrame:
    """Search time and work by transformation ratio."""
    g, idx = prepared(spark, sf, "star")
    return report(spark, [(f"ratio={r}", *x) for r in ratios for x in times(spark, g, idx, [t.query for t in workload(g, n, 3, r, 31)[1]])])


def exp3_time_by_k(spark: SparkSession, sf: str, ks: tuple = (20, 40, 60, 80, 100), n: int = 8) -> DataFrame:
    """Search time and work by the number of answers."""
    g, idx = prepared(spark, sf, "star")
    return report(spark, [(f"k={k}", *x) for k in ks for x in times(spark, g, idx, [t.query for t in workload(g, n, 3, 0.4, 31, k=k)[1]])])


def covered(templates: list[learning.Template]) -> list[int]:
    """How many different nodes and edges the first templates have together, after each."""
    seen: set = set()
    out = []
    for t in templates:
        seen.update(t.nodes)
        seen.update((*sorted((t.nodes[e.a], t.nodes[e.b])), e.rel) for e in t.query.edges)
        out.append(len(seen))
    return out


def covering(graph: Graph, elements: float, seed: int = 7, without: frozenset = frozenset()) -> list[learning.Template]:
    """Templates of one to three nodes in random order that have at least so many nodes and edges together, or as many as there are; none on the node sets without."""
    n, last = math.ceil(elements / 7) + 2, -1
    while True:
        drawn = [t for size in (1, 2, 3) for t in learning.sample_templates(graph, n, size, seed=seed + size, mixed=True) if frozenset(t.nodes) not in without]
        random.Random(seed).shuffle(drawn)
        reached = covered(drawn)[-1] if drawn else 0
        if reached >= elements or len(drawn) <= last:
            return drawn
        last, n = len(drawn), math.ceil(1.2 * n * elements / max(reached, elements / 4))


def exp4_coverage(spark: SparkSession, sf: str, shares: tuple = (0.0005, 0.001, 0.002, 0.005, 0.01, 0.02), families: tuple = ("star", "all"), ratios: tuple = (0.2, 0.4, 0.6)) -> DataFrame:
    """Training time and P@5 by the share of the graph's nodes and edges that the training queries cover, on both graphs.

    Of templates in random order the first that have the share (five at least, one for each part) are a training set, so that a larger one continues a smaller one. Its transformation
    ratio is cross-validated in five parts on itself. The times are those of the training set with the chosen ratio and its model, and of validation, the other sets among it.
    Test queries are not trained on.
    """
    rows = []
    for family in families:
        g, idx = prepared(spark, sf, family)
        size = g.nodes.count() + g.edges.count() // 2
        origin = learning.sample_templates(g, 12, 2, seed=909, mixed=True)
        test = learning.inject(origin, 0.3, 909)
        base = S.space(Batch({i: t.query for i, t in enumerate(test)}), g, idx)
        truth = S.keep(truth_of(spark, test, base))
        began = time.time()
        drawn = covering(g, max(shares) * size, without=frozenset(frozenset(t.nodes) for t in origin))
        rows.append((family, "engine", "sampling_seconds", time.time() - began))
        reached = covered(drawn)
        made = {r: learning.inject(drawn, r, 17) for r in ratios}
        parts: dict[float, list[learning.Training]] = {r: [] for r in ratios}
        seconds, lo = dict.fromkeys(ratios, 0.0), 0
        for c in sorted(shares):
            hi = min(len(drawn), max(5, bisect.bisect_left(reached, c * size) + 1))
            for r in ratios:
                began = time.time()
                if hi > lo:
                    parts[r].append(learning.build_training(g, made[r][lo:hi], idx, chunk=100))
                seconds[r] += time.time() - began
            lo = max(lo, hi)
            sets = {r: learning.joined_training(parts[r]) for r in ratios}
            began = time.time()
            scores = {r: learning.held_out(sets[r]) for r in ratios}
            ratio = learning.best_ratio(scores)
            validated = time.time() - began + sum(seconds.values()) - seconds[ratio]
            began = time.time()
            w = learning.train(sets[ratio])[0]
            trained = time.time() - began + seconds[ratio]
            found = S.keep(method_matches("engine", g, idx, base, w))
            setting = f"{family} coverage={c}"
            rows += [(setting, f"ratio={r}", "held_out_loglik", v) for r, v in scores.items()]
            rows += [(setting, "engine", "covered", reached[lo - 1] / size), (setting, "engine", "queries", lo), (setting, "engine", "ratio", ratio), (setting, "engine", "training_seconds", trained), (setting, "engine", "validation_seconds", validated), (setting, "engine", "instances", len(sets[ratio].x))]
            rows += [(setting, "engine", f"p_at_5_{mode}", measures.precision_at_k(found, truth, 5, mode).first()["value"]) for mode in ("fraction", "hit")]
    return report(spark, rows)


def snapshot(graph: Graph, cutoff: str) -> Graph:
    """The graph as of a day: orders dated later, and their edges, are not there yet."""
    late = graph.attrs.where((F.col("attr") == "date") & (F.col("tval") > cutoff)).select("node_id")
    nodes = graph.nodes.join(late, "node_id", "left_anti")
    edges = graph.edges.join(late.withColumnRenamed("node_id", "src"), "src", "left_anti").join(late.withColumnRenamed("node_id", "dst"), "dst", "left_anti")
    return type(graph)(graph.family, nodes, edges, graph.attrs.join(late, "node_id", "left_anti"))


def cutoffs(graph: Graph, shares: tuple = (0.25, 0.5, 0.75, 1.0)) -> list[str]:
    days = graph.attrs.where("attr = 'date'").select(F.unix_date(F.to_date("tval")).alias("d"))
    import datetime

    return [str(datetime.date(1970, 1, 1) + datetime.timedelta(days=int(x))) for x in days.agg(F.percentile("d", list(shares))).first()[0]]


def exp5_quality_growth(spark: SparkSession, sf: str, n: int = 8) -> DataFrame:
    """MAP@5 on growing snapshots: a model of the first, one that is updated, and the baselines."""
    full = load_graph(spark, sf)
    rows, static, now, parts = [], None, None, []
    for i, day in enumerate(cutoffs(full)):
        g, idx = write_graph(snapshot(full, day), scratch(spark, "snapshot"))
        w, t = learn(g, idx, 6, seed=7 + i)
        parts.append(t)
        static = static or w
        now = learning.train(learning.joined_training(parts), now)[0]
        q = quality(spark, g, idx, static, n=n, size=2, ratio=0.3, methods=("ir_keyword", "equal_weight", "selectivity_weight", "engine"), seed=500 + i)
        q["incremental"] = quality(spark, g, idx, now, n=n, size=2, ratio=0.3, methods=("engine",), seed=500 + i).get("engine")
        rows += [(f"G{i + 1}", "static" if m == "engine" else m, "map_at_5", v) for m, v in q.items()]
    return report(spark, rows)


def exp5_time_growth(spark: SparkSession, sf: str, n: int = 8) -> DataFrame:
    """Search time on growing snapshots, and its ratio to the first."""
    full = load_graph(spark, sf)
    rows, first = [], {}
    for i, day in enumerate(cutoffs(full)):
        g, idx = write_graph(snapshot(full, day), scratch(spark, "snapshot"))
        for m, what, v in times(spark, g, idx, [t.query for t in workload(g, n, 3, 0.3, 41)[1]]):
            if what == "search_seconds":
                first.setdefault(m, v)
                rows += [(f"G{i + 1}", m, what, v), (f"G{i + 1}", m, "runtime_ratio", v / first[m])]
    return report(spark, rows)


def exp6_transfer(spark: SparkSession, sf: str, n: int = 8, sizes: tuple = (2, 3)) -> DataFrame:
    """MAP@5 on the star graph of a model trained on text, the native one, and native selectivity weights."""
    a, ai = prepared(spark, sf, "text")
    g, idx = prepared(spark, sf, "star")
    foreign, native = learn(a, ai, 9)[0], learn(g, idx, 9)[0]
    rows = []
    for s in sizes:
        q = quality(spark, g, idx, native, n=n, size=s, ratio=0.3, methods=("selectivity_weight", "engine"))
        t = quality(spark, g, idx, foreign, n=n, size=s, ratio=0.3, methods=("engine",))
        rows += [(f"size={s}", "native", "map_at_5", q.get("engine")), (f"size={s}", "selectivity_weight", "map_at_5", q.get("selectivity_weight")), (f"size={s}", "transferred", "map_at_5", t.get("engine"))]
    return report(spark, rows)


def exp7_index_cost(spark: SparkSession, sf: str, families: tuple = ("star", "text")) -> DataFrame:
    """Rows, bytes and seconds of the indexes by family."""
    out = None
    for f in families:
        r = timed_build(load_graph(spark, sf, f), scratch(spark, f"index-{f}")).withColumn("family", F.lit(f))
        out = r if out is None else out.unionByName(r)
    return out


def exp8_ablations(spark: SparkSession, sf: str, n: int = 8) -> DataFrame:
    """Regions and time by the sketch's edges, and agreement of the tree methods."""
    g, idx = prepared(spark, sf, "star")
    queries = [t.query for t in workload(g, n, 3, 0.4, 77)[1]]
    s = S.space(Batch(dict(enumerate(queries[:3]))), g, idx)
    rows = []
    for e in ("existential", "query"):
        c: list = []
        began = time.time()
        S.topk(s, edges=e, counters=c).count()
        rows += [(f"edges={e}", "sketch", "seconds", time.time() - began), (f"edges={e}", "sketch", "regions_opened", sum(c[0].regions_opened.values())), (f"edges={e}", "sketch", "rounds", c[0].rounds)]
    trees = S.space(Batch({i: q for i, q in enumerate(queries) if q.is_tree()}), g, idx)
    for m, f in (("kbest_dp", S.tree_search), ("sketch_grouped", lambda x: S.search_grouped(x).where("rank is not null")), ("exhaustive", lambda x: S.search_grouped(x, "exhaustive").where("rank is not null"))):
        began = time.time()
        total = f(trees).agg(F.round(F.sum("score"), 6)).first()[0]
        rows += [("trees", m, "seconds", time.time() - began), ("trees", m, "score_sum", total or 0.0)]
    return report(spark, rows)

