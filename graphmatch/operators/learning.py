"""Offline learning: manufactured training queries, the log-linear objective, and L-BFGS."""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.functions.labels import FEATURES, STOPWORDS, W0, norm
from graphmatch.functions.semantic import UNITS
from graphmatch.operators import search as S
from graphmatch.operators.index import Indexes, build_indexes
from graphmatch.query import SYNONYMS, Batch, QEdge, QNode, QueryGraph, number_ranges, plain, related
from graphmatch.sources.ingest import Graph, TYPES, SHIFT

NAMES = [f for f in FEATURES if f in W0]


@dataclass(frozen=True)
class Template:
    """A connected piece of the graph: the query that its own labels make, and its nodes."""

    query: QueryGraph
    nodes: tuple[int, ...]
    #: For each node its numbers and dates (number or None, unit, day or None).
    values: tuple[tuple[tuple[float | None, str, str | None], ...], ...] = ()


def sample_templates(graph: Graph, n: int, size: int = 3, shape: str = "any", seed: int = 1, mixed: bool = False) -> list[Template]:
    """n connected subgraphs of size nodes, grown from nodes drawn by a seeded hash; path, star, tree, cycle or any.

    Each step sends the frontier, a row a piece, to the edges and keeps, for each piece, the neighbour with the smallest seeded hash; of
    several edges to it the one with the least name. The edges themselves are not shuffled. Pieces that can't grow are dropped, so that more are started than asked for. Labels are whole, and
    edges have the names of their relations. Of the pieces that grew, those with the least ids of their first nodes are kept, which favours the first types; with mixed, those
    with the least hashes, so that all types are started from.
    """
    if shape not in ("any", "path", "star", "tree", "cycle"):
        raise ValueError(f"unknown shape {shape}")
    spark = graph.nodes.sparkSession
    both = graph.links()
    labelled = graph.nodes.where("label is not null").where(norm("label") != "").select("node_id", "label")
    starts = labelled.select("node_id", F.xxhash64("node_id", F.lit(seed)).alias("h")).orderBy("h", "node_id").limit(3 * n).select(F.col("node_id").alias("start"), F.array("node_id").alias("nodes"), F.array().cast("array<struct<a:int,b:int,rel:string>>").alias("edges"))
    state = starts
    for step in range(1, size):
        if shape == "path" or shape == "cycle":
            at = F.lit(step - 1)
        elif shape == "star":
            at = F.lit(0)
        else:
            at = F.pmod(F.xxhash64("start", F.lit(seed + step)), F.lit(step)).cast("int")
        grown = both.join(F.broadcast(state.withColumn("at", at).withColumn("u", F.expr("nodes[at]"))), "u").where(~F.array_contains("nodes", F.col("v")))
        grown = grown.join(labelled.select(F.col("node_id").alias("v")), "v", "left_semi")
        pick = grown.groupBy("start").agg(F.min_by(F.struct("nodes", "edges", "at", "v", "rel"), F.struct(F.xxhash64("v", "start", F.lit(seed)), F.col("v"), F.col("rel"))).alias("s"))
        state = pick.select("start", F.concat("s.nodes", F.array("s.v")).alias("nodes"), F.concat("s.edges", F.array(F.struct(F.col("s.at").alias("a"), F.lit(step).alias("b"), F.col("s.rel").alias("rel")))).alias("edges"))
        state = S.keep(state)
    if shape == "cycle":
        closing = both.select(F.col("u").alias("x"), F.col("v").alias("y"), "rel")
        ends = state.withColumn("x", F.element_at("nodes", -1)).withColumn("y", F.col("nodes")[0])
        closed = closing.join(F.broadcast(ends), ["x", "y"]).groupBy("start", "nodes", "edges").agg(F.min("rel").alias("rel"))
        state = closed.withColumn("edges", F.concat("edges", F.array(F.struct(F.lit(size - 1).alias("a"), F.lit(0).alias("b"), F.col("rel").alias("rel"))))).drop("rel")
    rows = state.orderBy(*([F.xxhash64("start", F.lit(seed))] if mixed else []), "start").limit(n).collect()  # n small rows
    ids = [(x,) for r in rows for x in r["nodes"]]
    if not ids:
        return []
    asked = F.broadcast(spark.createDataFrame(ids, "node_id bigint").distinct())
    names = {r["node_id"]: r["label"] for r in labelled.join(asked, "node_id").collect()}
    values: dict[int, list] = {}
    for r in graph.attrs.join(asked, "node_id").where("nval is not null or tval is not null").select("node_id", "attr", "nval", "unit", "tval").distinct().orderBy("node_id", "attr", "nval", "tval").collect():
        values.setdefault(r["node_id"], []).append((r["nval"], r["unit"] or "", r["tval"]))
    out = []
    for r in rows:
        nodes = tuple(QNode(i, names[x], None) for i, x in enumerate(r["nodes"]))
        out.append(Template(QueryGraph(nodes, tuple(QEdge(e["a"], e["b"], e["rel"]) for e in r["edges"]), 20), tuple(r["nodes"]), tuple(tuple(values.get(x, ())) for x in r["nodes"])))
    return out


def string_forms(label: str) -> dict[str, str]:
    """What each transformation of strings makes of a label, where it changes it."""
    n = plain(label)
    t = n.split(" ")
    out = {"first_token": t[0], "last_token": t[-1], "abbreviation": " ".join([x[0] for x in t[:-1]] + [t[-1]]), "drop_last": " ".join(t[:-1]), "prefix": n[:3], "acronym": "".join(x[0] for x in t if x not in STOPWORDS)} if n else {}
    if len(t) > 2:
        out["bag_of_words"] = t[1]
    return {k: v for k, v in out.items() if v and v != n}


def transformed(label: str, values: tuple = (), as_of: int = 2000) -> dict[str, str]:
    """What each transformation makes of a node's label, where it changes it, and of its numbers and dates."""
    n = plain(label)
    t = n.split(" ")
    out = string_forms(label)
    for i, x in enumerate(t):
        if x in SYNONYMS:
            out["synonym"] = " ".join([*t[:i], SYNONYMS[x][0], *t[i + 1 :]])
    above = related(n) or related(t[-1])
    if n and above:
        out["ontology"] = above[0]
    units = {u: (d, f, o) for u, d, f, o in UNITS}
    for number, unit, day in values:
        if number is not None:
            out.setdefault("range", f"~{number:g}")
            if unit in units:
                dim, f, o = units[unit]
                for other, (d2, f2, o2) in sorted(units.items()):
                    text = f"{(f * number + o - o2) / f2:.10g} {other}"
                    if other != unit and d2 == dim and any(u == unit and lo <= number <= hi for lo, hi, u, _ in number_ranges(text)):
                        out.setdefault("unit", text)
        if day:
            out.setdefault("date_abbrev", day[:7])
            if int(day[:4]) < as_of:
                out.setdefault("date_gap", f"{as_of - int(day[:4])} yrs ago")
    return {k: v for k, v in out.items() if v and v != n}


def contracted(t: Template, rng: random.Random) -> Template:
    """The template without one of its inner nodes of two edges, drawn at random: its neighbours are joined by an edge that stands for the path; itself where it has none."""
    near = t.query.neighbours()
    inner = [n.qv for n in t.query.nodes if len(near[n.qv]) == 2 and not any(w in {x for x, _ in near[near[n.qv][1][0]]} for w in (near[n.qv][0][0],))]
    if not inner or len(t.nodes) < 3:
        return t
    gone = rng.choice(inner)
    (a, _), (b, _) = near[gone]
    left = [i for i, n in enumerate(t.query.nodes) if n.qv != gone]
    number = {t.query.nodes[i].qv: k for k, i in enumerate(left)}
    edges = [QEdge(number[e.a], number[e.b], e.rel, e.implicit) for e in t.query.edges if gone not in (e.a, e.b)] + [QEdge(number[a], number[b])]
    nodes = tuple(QNode(k, t.query.nodes[i].label, t.query.nodes[i].ntype) for k, i in enumerate(left))
    return Template(QueryGraph(nodes, tuple(edges), t.query.k, t.query.as_of), tuple(t.nodes[i] for i in left), tuple(t.values[i] for i in left) if t.values else ())


def inject(templates: list[Template], ratio: float = 0.3, seed: int = 1, library: list[str] | None = None, contract: float = 0.0) -> list[Template]:
    """Training queries: of each template, ratio of the labels (at least one) replaced by one of their transformations.

    contract is the share of templates of which a path of two edges becomes one edge, for the distance transformation.
    """
    out = []
    for i, t in enumerate(templates):
        rng = random.Random(f"{seed}-{i}")
        if contract and rng.random() < contract:
            t = contracted(t, rng)
        nodes = list(t.query.nodes)
        ways_of = [{k: v for k, v in transformed(n.label, t.values[j] if t.values else (), t.query.as_of).items() if library is None or k in library} for j, n in enumerate(nodes)]
        order = [j for j in rng.sample(range(len(nodes)), len(nodes)) if ways_of[j]]
        for j in order[: max(1, math.ceil(ratio * len(nodes)))]:
            nodes[j] = QNode(nodes[j].qv, ways_of[j][rng.choice(sorted(ways_of[j]))], nodes[j].ntype)
        out.append(Template(QueryGraph(tuple(nodes), t.query.edges, t.query.k, t.query.as_of), t.nodes, t.values))
    return out


def injected_ratio(before: list[Template], after: list[Template]) -> float:
    """The share of labels that injection changed."""
    changed = sum(a.label != b.label for x, y in zip(before, after, strict=True) for a, b in zip(x.query.nodes, y.query.nodes, strict=True))
    return changed / max(1, sum(len(x.query.nodes) for x in before))


def identical_matches(s: S.Space, hops: int = 1) -> DataFrame:
    """(query_id, nodes): all matches whose labels are the query's own, over edges of so many hops."""
    same = S.Space(s.batch, s.cands.where("(sig & 1) = 1"), s.pairs.where(F.col("hops") == hops))
    return S.pool_grouped(same).select("query_id", "nodes")


@dataclass
class Training:
    """Feature counts of the kinds of matches of each query, how often they are wanted, and how many matches each kind has (1 if not given)."""

    x: np.ndarray
    query: np.ndarray
    wanted: np.ndarray
    names: list[str]
    count: np.ndarray | None = None

    def objective(self, w: np.ndarray, l2: float = 1e-3) -> tuple[float, np.ndarray]:
        """Minus the log-likelihood of the wanted matches, with the ridge, and its gradient: expected less observed features."""
        score = self.x @ w
        cut = np.flatnonzero(np.r_[True, self.query[1:] != self.query[:-1]])
        most = np.maximum.reduceat(score, cut)
        size = np.diff(np.r_[cut, len(score)])
        e = np.exp(score - np.repeat(most, size)) * (1.0 if self.count is None else self.count)
        z = np.add.reduceat(e, cut)
        logz = most + np.log(z)
        n = np.add.reduceat(self.wanted, cut)
        p = e / np.repeat(z, size)
        value = float((n * logz).sum() - (self.wanted * score).sum()) + l2 * float(w @ w) / 2
        grad = (self.x * (np.repeat(n, size) * p - self.wanted)[:, None]).sum(0) + l2 * w
        return value, grad

    def part(self, rows: np.ndarray) -> Training:
        return Training(self.x[rows], self.query[rows], self.wanted[rows], self.names, None if self.count is None else self.count[rows])

    def varying(self) -> list[str]:
        """The features that differ between matches of some query: what can be learned from it."""
        cut = np.flatnonzero(np.r_[True, self.query[1:] != self.query[:-1]]) if len(self.query) else []
        if not len(cut):
            return []
        moved = (np.maximum.reduceat(self.x, cut) != np.minimum.reduceat(self.x, cut)).any(0)
        return [f for f, m in zip(self.names, moved, strict=True) if m]


def feature_names() -> list[str]:
    """All features with a weight, plug-ins among them."""
    return [f for f in FEATURES if f in W0]


def counts_of(sigs: list[list[int]], marks: list[list[int]], names: list[str]) -> np.ndarray:
    """How often each feature holds in each kind of match: of nodes and types by their signatures, of edges by their marks."""
    x = np.zeros((len(sigs), len(names)))
    for r, (s, m) in enumerate(zip(sigs, marks, strict=True)):
        shown = [(k & 3, (k >> 2) & 3, k >> 4) for k in m]
        for c, f in enumerate(names):
            b = FEATURES[f]
            if f.startswith("hop"):
                x[r, c] = sum(not i and h == int(f[3:]) for h, _, i in shown)
            elif f.startswith("implicit"):
                x[r, c] = sum(i and h == int(f[8:]) for h, _, i in shown)
            elif f.startswith("rel_"):
                x[r, c] = sum(not i and n == (2 if f == "rel_identity" else 1) for _, n, i in shown)
            else:
                x[r, c] = sum((g >> b) & 1 for g in s)
    return x


def training_of(s: S.Space, origins: dict[int, set[tuple[int, ...]]], identical: float = 2.0) -> Training:
    """The kinds of matches of a batch with their counts; wanted are the origins, once, and the identical matches, `identical` times.

    All matches of each query take part. What comes to the driver is a row for each kind.
    """
    names = feature_names()
    rows = sorted(S.pool_kinds(s, origins).collect(), key=lambda r: (r["query_id"], list(r["sigs"]), list(r["marks"])))
    sigs, marks = [list(r["sigs"]) for r in rows], [list(r["marks"]) for r in rows]
    n = np.array([r["n"] for r in rows], float)
    same = np.array([all(g & 1 for g in a) and all(k & 19 == 1 for k in b) for a, b in zip(sigs, marks, strict=True)], float).reshape(-1)
    return Training(counts_of(sigs, marks, names), np.array([r["query_id"] for r in rows], int), identical * same * n + np.array([r["n_origin"] for r in rows], float).reshape(-1), names, n)


def build_training(graph: Graph, queries: list[Template], indexes: Indexes | None = None, chunk: int = 25, d: int = 1, weights: dict[str, float] | None = None) -> Training:
    """Training from queries with known origins: the origin and the identical matches are wanted.

    Identical matches count twice, so that the origin ends below them. All matches are in the normaliser, none is cut off; queries
    whose origin is no match (over paths of d hops) and that have no identical one teach nothing and are left out.
    """
    idx = indexes or build_indexes(graph)
    parts = []
    for lo in range(0, len(queries), chunk):
        own = {lo + j: t for j, t in enumerate(queries[lo : lo + chunk])}
        s = S.space(Batch({i: t.query for i, t in own.items()}), graph, idx, weights, d=d)
        parts.append(training_of(s, {i: {t.nodes} for i, t in own.items()}))
    t = Training(np.concatenate([p.x for p in parts]), np.concatenate([p.query for p in parts]), np.concatenate([p.wanted for p in parts]), parts[0].names, np.concatenate([p.count for p in parts])) if parts else Training(np.zeros((0, len(NAMES))), np.zeros(0, int), np.zeros(0), NAMES, np.zeros(0))
    return t.part(np.isin(t.query, np.unique(t.query[t.wanted > 0])))


def feedback_training(graph: Graph, batch: Batch, instances: DataFrame, indexes: Indexes | None = None, d: int = 1) -> Training:
    """Training from matches that users chose (query_id, nodes): these alone are wanted, against all matches of their queries."""
    chosen: dict[int, set[tuple[int, ...]]] = {}
    for r in instances.select("query_id", "nodes").distinct().collect():  # a row a choice
        chosen.setdefault(r["query_id"], set()).add(tuple(r["nodes"]))
    own = {i: q for i, q in batch.queries.items() if i in chosen}
    if not own:
        return Training(np.zeros((0, len(NAMES))), np.zeros(0, int), np.zeros(0), NAMES, np.zeros(0))
    t = training_of(S.space(Batch(own), graph, indexes or build_indexes(graph), d=d), chosen, 0.0)
    return t.part(np.isin(t.query, np.unique(t.query[t.wanted > 0])))


def lbfgs(fun, w0: np.ndarray, m: int = 10, tol: float = 1e-5, max_iter: int = 100) -> tuple[np.ndarray, list[float]]:
    """Limited-memory BFGS with backtracking; the weights and the objective after each step."""
    w, (value, g) = w0.copy(), fun(w0)
    pairs: list[tuple[np.ndarray, np.ndarray]] = []
    trace = [value]
    for _ in range(max_iter):
        d, alpha = g.copy(), []
        for s, y in reversed(pairs):
            a = (s @ d) / (s @ y)
            alpha.append(a)
            d -= a * y
        d *= (pairs[-1][0] @ pairs[-1][1]) / (pairs[-1][1] @ pairs[-1][1]) if pairs else 1 / max(1.0, float(np.linalg.norm(g)))
        for (s, y), a in zip(pairs, reversed(alpha), strict=True):
            d += s * (a - (y @ d) / (s @ y))
        t = 1.0
        while True:
            new = w - t * d
            nv, ng = fun(new)
            if nv <= value - 1e-4 * t * (g @ d) or t < 1e-8:
                break
            t /= 2
        s, y = new - w, ng - g
        if s @ y > 1e-12:
            pairs = [*pairs, (s, y)][-m:]
        w, g = new, ng
        trace.append(nv)
        if np.linalg.norm(g) <= tol * max(1.0, np.linalg.norm(w)) or abs(value - nv) < 1e-9 * max(1.0, abs(value)):
            value = nv
            break
        value = nv
    return w, trace


def train(training: Training, w0: dict[str, float] | None = None, l2: float = 1e-3, max_iter: int = 100) -> tuple[dict[str, float], list[float]]:
    """Weights by maximum likelihood; w0 is where to start (an old model, for an update with a few instances)."""
    start = np.array([(w0 or {}).get(f, 0.0) for f in training.names])
    if not len(training.x):
        return dict(zip(training.names, start.tolist(), strict=True)), []
    w, trace = lbfgs(lambda v: training.objective(v, l2), start, max_iter=max_iter)
    out = dict(zip(training.names, w.tolist(), strict=True))
    # An edge or type weight that no query can teach, as its feature is alike in all matches, stays as it was.
    seen = set(training.varying())
    for f in ("hop1", "hop2", "hop3", "implicit1", "implicit2", "implicit3", "rel_identity", "rel_transformed", "type_identity", "type_ontology", "type_transformed"):
        if f not in seen:
            out[f] = (w0 or W0).get(f, W0[f])
    return out, trace


def joined_training(parts: list[Training]) -> Training:
    shift, q = 0, []
    for p in parts:
        q.append(p.query + shift)
        shift += int(p.query.max(initial=0)) + 1
    return Training(np.concatenate([p.x for p in parts]), np.concatenate(q), np.concatenate([p.wanted for p in parts]), parts[0].names, np.concatenate([np.ones(len(p.x)) if p.count is None else p.count for p in parts]))


def folds(n: int, k: int = 5) -> list[int]:
    """The fold of each query."""
    return [i % k for i in range(n)]


def cross_validate(graph: Graph, templates: list[Template], ratios: list[float], k: int = 5, seed: int = 1, indexes: Indexes | None = None) -> tuple[float, dict[float, float]]:
    """The transformation ratio whose models give held-out queries the best mean log-likelihood, and all scores."""
    scores = {r: held_out(build_training(graph, inject(templates, r, seed), indexes), k) for r in ratios}
    return best_ratio(scores), scores


def held_out(t: Training, k: int = 5) -> float:
    """The mean log-likelihood that models of the other parts give the queries of each of k parts."""
    f = t.query % k
    total, n = 0.0, 0
    for i in range(k):
        a, b = f != i, f == i
        if a.any() and b.any():
            w, _ = train(t.part(a))
            v, _ = t.part(b).objective(np.array([w[x] for x in t.names]), 0.0)
            total, n = total - v, n + float(t.wanted[b].sum())
    return total / max(1.0, n)


def best_ratio(scores: dict[float, float]) -> float:
    """The ratio with the best score; of equal ones the least."""
    return max(scores, key=lambda r: (scores[r], -r))


def save_model(spark: SparkSession, weights: dict[str, float], path: str, model_id: str) -> None:
    spark.createDataFrame([(model_id, FEATURES[f], f, float(w)) for f, w in weights.items()], "model_id string, feature_id int, feature string, w double").coalesce(1).write.mode("append").parquet(path)


def load_model(spark: SparkSession, path: str, model_id: str) -> dict[str, float]:
    rows = spark.read.parquet(path).where(F.col("model_id") == model_id).collect()
    if not rows:
        raise ValueError(f"unknown model {model_id}")
    return {r["feature"]: r["w"] for r in rows}


def instances_from_log(log: DataFrame, matches: DataFrame) -> DataFrame:
    """Training instances (query_id, nodes, kind) from a query log (query_id, rank, good) and the matches that users saw."""
    return matches.join(log.where("good"), ["query_id", "rank"]).select("query_id", "nodes", F.lit("feedback").alias("kind")).distinct()


def mark_good(spark: SparkSession, path: str, query_id: int, rank: int) -> None:
    """Appends a user's choice to the query log."""
    spark.createDataFrame([(query_id, rank, True)], "query_id int, rank int, good boolean").coalesce(1).write.mode("append").parquet(path)


def type_of(node: int) -> str:
    return {v: k for k, v in TYPES.items()}[node // SHIFT]
