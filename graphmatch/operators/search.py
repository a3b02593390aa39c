"""Ranked matches: by enumeration, on trees exactly by dynamic programming, by message passing, and by the sketch.

A match is (query_id, rank, score, nodes): nodes in the order of the query's nodes; the score is the sum of
the weights of all nodes and edges, the logarithm of the unnormalised probability. Ties go to the smaller
nodes; scores are compared after rounding to nine digits.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphmatch.functions.labels import W0
from graphmatch.operators import candidates as C
from graphmatch.operators.index import Indexes, build_indexes
from graphmatch.operators.model import LogLinear, Model
from graphmatch.operators.paths import edge_pairs, reduce_candidates
from graphmatch.operators.state import keep
from graphmatch.query import Batch, QueryGraph, check
from graphmatch.sources.ingest import Graph

MATCH = "query_id int, rank int, score double, nodes array<bigint>"


@dataclass(frozen=True)
class Space:
    """What a batch of queries searches: candidates with signatures, and edge pairs."""

    batch: Batch
    cands: DataFrame
    pairs: DataFrame


def space(batch: Batch, graph: Graph, indexes: Indexes | None = None, weights: dict[str, float] | None = None, *, d: int = 1, type_mode: str = "filter", library: list[str] | None = None, plugins: list[str] | None = None, words: str = "whole", siblings: bool = False, reduce: bool = True, hold: bool = True) -> Space:
    """Candidates by index lookup, their pairs, and both without what has no partner.

    plugins names registered transformations and real-valued features that take part; words and siblings are those of lookup.
    """
    for q in batch.queries.values():
        check(q)
    w = weights or W0
    idx = indexes or build_indexes(graph)
    raw = C.lookup(batch, idx, library, words, siblings)
    if plugins:
        raw = raw.withColumn("value", F.lit(1.0)).unionByName(C.plugged(batch, graph.nodes, plugins))
    cands = C.typed(C.signatures(raw, w), batch, graph.nodes, w, type_mode)
    cands = keep(cands) if hold else cands
    pairs = edge_pairs(cands, batch, graph, w, d)
    pairs = keep(pairs) if hold else pairs
    if reduce:
        # Searches read the reduced candidates several times.
        cands = keep(reduce_candidates(cands, pairs, batch)) if hold else reduce_candidates(cands, pairs, batch)
    return Space(batch, cands, pairs)


def ranked(rows: DataFrame, k: int | Column = 20) -> DataFrame:
    """The k best of each query from (query_id, score, nodes)."""
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "nodes")
    limit = k if isinstance(k, Column) else F.lit(k)
    return rows.withColumn("rank", F.row_number().over(w).cast("int")).where(F.col("rank") <= limit).select("query_id", "rank", "score", "nodes")


def limits(batch: Batch, spark) -> DataFrame:
    return F.broadcast(spark.createDataFrame([(i, q.k) for i, q in batch.queries.items()], "query_id int, k int"))


def top(rows: DataFrame, batch: Batch) -> DataFrame:
    """The best of each query, as many as it asks for."""
    most = max(q.k for q in batch.queries.values())
    out = ranked(rows, most)
    if all(q.k == most for q in batch.queries.values()):
        return out
    return out.join(limits(batch, rows.sparkSession), "query_id").where("rank <= k").select("query_id", "rank", "score", "nodes")


# Enumeration


def join_order(q: QueryGraph) -> list[tuple[int, list[int]]]:
    """Query nodes so that each but a component's first has an edge to one before; with the edges to those before."""
    near, out, placed = q.neighbours(), [], set()
    for part in q.components():
        left = list(part)
        while left:
            v = next((x for x in left if any(w in placed for w, _ in near[x])), left[0])
            out.append((v, [e for w, e in near[v] if w in placed]))
            placed.add(v)
            left.remove(v)
    return out


def enumerate_query(s: Space, query_id: int, injective: bool = False, regions: DataFrame | None = None) -> DataFrame:
    """(query_id, [region,] score, nodes, sigs): all matches of one query by a chain of joins over the pairs.

    With regions (region, qv, sig), only matches within each region, with its number.
    """
    q = s.batch.queries[query_id]
    order = join_order(q)
    extra = ["region"] if regions is not None else []

    def cand(v: int) -> DataFrame:
        c = s.cands.where((F.col("query_id") == query_id) & (F.col("qv") == v)).select(F.col("node_id").alias(f"n{v}"), F.col("f").alias(f"f{v}"), F.col("sig").alias(f"s{v}"))
        if regions is not None:
            c = c.join(F.broadcast(regions.where(F.col("qv") == v).select("region", F.col("sig").alias(f"s{v}"))), f"s{v}")
        return c

    def pair(e: int) -> DataFrame:
        x = q.edges[e]
        return s.pairs.where((F.col("query_id") == query_id) & (F.col("qe") == e)).select(F.col("a").alias(f"n{x.a}"), F.col("b").alias(f"n{x.b}"), F.col("f_e").alias(f"e{e}"))

    rows = cand(order[0][0])
    for v, edges in order[1:]:
        for e in edges:
            x = q.edges[e]
            other = x.a if x.b == v else x.b
            rows = rows.join(pair(e), [f"n{other}"] if e == edges[0] else [f"n{x.a}", f"n{x.b}"])
        rows = rows.join(cand(v), [*extra, f"n{v}"]) if edges else rows.join(cand(v), extra) if extra else rows.crossJoin(cand(v))
    if injective:
        names = [f"n{n.qv}" for n in q.nodes]
        rows = rows.where(F.size(F.array_distinct(F.array(*names))) == len(names))
    total = sum((F.col(f"f{n.qv}") for n in q.nodes), F.lit(0.0)) + sum((F.col(f"e{e}") for e in range(len(q.edges))), F.lit(0.0))
    return rows.select(F.lit(query_id).alias("query_id"), *extra, F.round(total, 9).alias("score"), F.array(*[F.col(f"n{n.qv}") for n in q.nodes]).alias("nodes"), F.array(*[F.col(f"s{n.qv}") for n in q.nodes]).alias("sigs"))


def exhaustive(s: Space, injective: bool = False) -> DataFrame:
    """The best matches by enumeration of all."""
    out = None
    for i in s.batch.queries:
        rows = enumerate_query(s, i, injective).select("query_id", "score", "nodes")
        out = rows if out is None else out.unionByName(rows)
    return top(out, s.batch)


# Trees


def root_of(q: QueryGraph) -> int:
    """A node in the middle of the tree, to keep the passes short."""
    return min((max((d for *_, d in q.rooted(n.qv)), default=0), n.qv) for n in q.nodes)[1]


def tree_search(s: Space) -> DataFrame:
    """The exact best matches of tree queries, by one pass from the leaves to the root that keeps the k best of each subtree.

    All queries of the batch go together, level by level: a join with the pairs and a limit for each pair of a parent and
    a child; then the children's lists are merged. 2 * depth shuffles; state is bounded by k for each candidate.
    """
    spark = s.cands.sparkSession
    k = max(q.k for q in s.batch.queries.values())
    rows, roots = [], []
    for i, q in s.batch.queries.items():
        if not q.is_tree():
            raise ValueError("the query is no tree")
        root = root_of(q)
        size = max(n.qv for n in q.nodes) + 1
        kids: dict[int, int] = {}
        for _, p, _, _ in q.rooted(root):
            kids[p] = kids.get(p, 0) + 1
        rows += [(i, v, p, e, d, kids.get(v, 0), size) for v, p, e, d in q.rooted(root)]
        rows.append((i, root, None, None, 0, kids.get(root, 0), size))
        roots.append(root)
    plan = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, parent int, qe int, depth int, kids int, size int"))
    deepest = max(r[4] for r in rows)
    base = s.cands.select("query_id", "qv", "node_id", "f").join(plan, ["query_id", "qv"])
    own = F.transform(F.sequence(F.lit(0), F.col("size") - 1), lambda x: F.when(x == F.col("qv"), F.col("node_id")).otherwise(F.lit(-1).cast("bigint")))
    base = base.withColumn("parts", F.array(F.struct((-F.col("f")).alias("s"), own.alias("m"))))
    both = s.pairs.select("query_id", "qe", F.col("a").alias("x"), F.col("b").alias("y"), "f_e", F.col("qa").alias("xv")).unionByName(s.pairs.select("query_id", "qe", F.col("b").alias("x"), F.col("a").alias("y"), "f_e", F.col("qb").alias("xv")))
    ready = base.where("kids = 0 AND depth = " + str(deepest))
    for depth in range(deepest, 0, -1):
        # Child partials offered to each parent candidate, the k best for each child.
        sent = ready.select("query_id", F.col("qv").alias("xv"), "parent", "qe", F.col("node_id").alias("x"), "parts").join(both, ["query_id", "qe", "xv", "x"])
        sent = sent.select("query_id", F.col("xv").alias("qv"), "parent", F.col("y").alias("node_id"), "f_e", F.explode("parts").alias("p"))
        sent = sent.select("query_id", "qv", "parent", "node_id", F.round(F.col("p.s") - F.col("f_e"), 9).alias("s"), F.col("p.m").alias("m"))
        w = Window.partitionBy("query_id", "parent", "qv", "node_id").orderBy("s", "m")
        best = sent.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k)
        lists = best.groupBy("query_id", "parent", "qv", "node_id").agg(F.sort_array(F.collect_list(F.struct("s", "m"))).alias("l"))
        merged = lists.groupBy("query_id", F.col("parent").alias("qv"), "node_id").agg(F.sort_array(F.collect_list(F.struct("qv", "l"))).alias("ls"))
        up = base.where(F.col("depth") == depth - 1)
        inner = up.where("kids > 0").join(merged, ["query_id", "qv", "node_id"]).where(F.size("ls") == F.col("kids"))
        inner = inner.withColumn("parts", F.aggregate("ls", F.col("parts"), lambda acc, x: combine(acc, x["l"], k))).drop("ls")
        ready = inner.unionByName(up.where("kids = 0"))
    final = ready.select("query_id", F.explode("parts").alias("p")).select("query_id", F.round(-F.col("p.s"), 9).alias("score"), F.col("p.m").alias("nodes"))
    return top(final, s.batch)


def combine(a: Column, b: Column, k: int) -> Column:
    """The k best sums of two lists of partial matches."""
    every = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: F.struct(F.round(x["s"] + y["s"], 9).alias("s"), F.zip_with(x["m"], y["m"], lambda p, q: F.greatest(p, q)).alias("m")))))
    return F.slice(F.sort_array(every), 1, k)


def log_partition(s: Space) -> DataFrame:
    """(query_id, log_z): the logarithm of the partition function of tree queries, by one sum-product pass."""
    spark = s.cands.sparkSession
    rows = []
    for i, q in s.batch.queries.items():
        root = root_of(q)
        kids: dict[int, int] = {}
        for _, p, _, _ in q.rooted(root):
            kids[p] = kids.get(p, 0) + 1
        rows += [(i, v, p, e, d, kids.get(v, 0)) for v, p, e, d in q.rooted(root)] + [(i, root, None, None, 0, kids.get(root, 0))]
    plan = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, parent int, qe int, depth int, kids int"))
    base = s.cands.select("query_id", "qv", "node_id", F.col("f").alias("v")).join(plan, ["query_id", "qv"])
    both = s.pairs.select("query_id", "qe", F.col("a").alias("x"), F.col("b").alias("y"), "f_e", F.col("qa").alias("xv")).unionByName(s.pairs.select("query_id", "qe", F.col("b").alias("x"), F.col("a").alias("y"), "f_e", F.col("qb").alias("xv")))
    deepest = max(r[4] for r in rows)
    ready = base.where(F.col("depth") == deepest)
    for depth in range(deepest, 0, -1):
        j = ready.alias("r").join(both.alias("p"), F.expr("r.query_id = p.query_id AND r.qe = p.qe AND r.node_id = p.x AND r.qv = p.xv"))
        msg = log_sum_exp(j.select("r.query_id", F.col("r.parent").alias("up"), "r.qv", F.col("p.y").alias("node_id"), (F.col("r.v") + F.col("p.f_e")).alias("v")), ["query_id", "up", "qv", "node_id"])
        merged = msg.groupBy("query_id", F.col("up").alias("qv"), "node_id").agg(F.sum("v").alias("m"), F.count("*").alias("n"))
        up = base.where(F.col("depth") == depth - 1)
        inner = up.where("kids > 0").join(merged, ["query_id", "qv", "node_id"]).where("n = kids").withColumn("v", F.col("v") + F.col("m")).drop("m", "n")
        ready = inner.unionByName(up.where("kids = 0"))
    return log_sum_exp(ready.select("query_id", "v"), ["query_id"]).withColumnRenamed("v", "log_z")


def log_sum_exp(df: DataFrame, keys: list[str]) -> DataFrame:
    """Of v by group, against the group's largest."""
    most = df.groupBy(*keys).agg(F.max("v").alias("__m"))
    return df.join(most, keys).groupBy(*keys).agg((F.first("__m") + F.log(F.sum(F.exp(F.col("v") - F.col("__m"))))).alias("v"))


def probabilities(matches: DataFrame, s: Space) -> DataFrame:
    """Matches with the probability that the log-linear model gives them, on trees."""
    return matches.join(log_partition(s), "query_id").select("query_id", "rank", "score", "nodes", F.exp(F.col("score") - F.col("log_z")).alias("probability"))


# Message passing over all candidates


def directed(s: Space, semiring: str = "max_sum") -> DataFrame:
    """(query_id, qe, src, dst, n, m, f_e): pairs from node n of src to node m of dst, both ways."""
    p = s.pairs
    out = p.select("query_id", "qe", F.col("qa").alias("src"), F.col("qb").alias("dst"), F.col("a").alias("n"), F.col("b").alias("m"), "f_e").unionByName(p.select("query_id", "qe", F.col("qb").alias("src"), F.col("qa").alias("dst"), F.col("b").alias("n"), F.col("a").alias("m"), "f_e"))
    if semiring == "literal_product":
        return out.withColumn("f_e", F.log(F.greatest("f_e", F.lit(1e-300))))
    return out


def messages_once(s: Space, messages: DataFrame | None = None, semiring: str = "max_sum", damping: float = 0.0) -> DataFrame:
    """One round in which every query node sends to every neighbour: (query_id, src, dst, node_id, v), v for node_id of dst."""
    cands = s.cands.select("query_id", "qv", "node_id", F.log(F.greatest("f", F.lit(1e-300))).alias("f") if semiring == "literal_product" else F.col("f"))
    d = directed(s, semiring)
    if messages is None:
        total = cands.select("query_id", F.col("qv").alias("src"), F.col("node_id").alias("n"), F.col("f").alias("t"))
        j = d.join(total, ["query_id", "src", "n"]).withColumn("back", F.lit(0.0))
    else:
        arrived = messages.groupBy("query_id", F.col("dst").alias("qv"), "node_id").agg(F.sum("v").alias("got"), F.count("*").alias("n_in"))
        need = F.broadcast(cands.sparkSession.createDataFrame([(i, n.qv, len(q.neighbours()[n.qv])) for i, q in s.batch.queries.items() for n in q.nodes], "query_id int, qv int, deg int"))
        total = cands.join(arrived, ["query_id", "qv", "node_id"]).join(need, ["query_id", "qv"]).where("n_in = deg").select("query_id", F.col("qv").alias("src"), F.col("node_id").alias("n"), (F.col("f") + F.col("got")).alias("t"))
        old = messages.select("query_id", F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("node_id").alias("n"), F.col("v").alias("back"))
        j = d.join(total, ["query_id", "src", "n"]).join(old, ["query_id", "src", "dst", "n"])
    new = j.groupBy("query_id", "src", "dst", F.col("m").alias("node_id")).agg(F.round(F.max(F.col("t") + F.col("f_e") - F.col("back")), 9).alias("v"))
    if damping and messages is not None:
        new = new.join(messages.withColumnRenamed("v", "o"), ["query_id", "src", "dst", "node_id"]).select("query_id", "src", "dst", "node_id", ((1 - damping) * F.col("v") + damping * F.col("o")).alias("v"))
    return new


def beliefs(s: Space, messages: DataFrame, semiring: str = "max_sum") -> DataFrame:
    """(query_id, qv, node_id, b): own weight and all messages; candidates without one from each neighbour are out."""
    f = F.log(F.greatest("f", F.lit(1e-300))) if semiring == "literal_product" else F.col("f")
    arrived = messages.groupBy("query_id", F.col("dst").alias("qv"), "node_id").agg(F.sum("v").alias("got"), F.count("*").alias("n_in"))
    need = F.broadcast(s.cands.sparkSession.createDataFrame([(i, n.qv, len(q.neighbours()[n.qv])) for i, q in s.batch.queries.items() for n in q.nodes], "query_id int, qv int, deg int"))
    return s.cands.join(need, ["query_id", "qv"]).join(arrived, ["query_id", "qv", "node_id"], "left").where("coalesce(n_in, 0) = deg").select("query_id", "qv", "node_id", F.round(f + F.coalesce("got", F.lit(0.0)), 9).alias("b"))


def propagate(s: Space, *, eps: float = 1e-6, max_iter: int = 20, semiring: str = "max_sum", damping: float = 0.0) -> tuple[DataFrame, int]:
    """Beliefs after message passing until none changes by more than eps, and the rounds it took. Loops may not settle; then max_iter ends it."""
    messages, before = None, None
    for n in range(1, max_iter + 1):
        messages = keep(messages_once(s, messages, semiring, damping))
        now = keep(beliefs(s, messages, semiring))
        if before is not None:
            lost = before.join(now, ["query_id", "qv", "node_id"], "left_anti").limit(1).count()
            # On loops the level of all values of a query rises with each round: changes are taken against the best.
            w = Window.partitionBy("query_id", "qv")
            x = before.withColumn("x", F.col("b") - F.max("b").over(w)).select("query_id", "qv", "node_id", "x")
            y = now.withColumn("y", F.col("b") - F.max("b").over(w)).select("query_id", "qv", "node_id", "y")
            change = x.join(y, ["query_id", "qv", "node_id"]).agg(F.max(F.abs(F.col("x") - F.col("y")))).first()[0]
            if not lost and (change is None or change <= eps):
                return now, n
        before = now
    return before, max_iter


# In one process, for one query or region: message passing, decoding, backtracking, trees


class Local:
    """Candidates (by query node, node: weight) and pairs (by edge, node of a: node of b: weight) of one query."""

    def __init__(self, q: QueryGraph, cands: dict[int, dict[int, float]], pairs: dict[int, dict[int, dict[int, float]]], sigs: dict[int, dict[int, int]] | None = None):
        self.q, self.cands, self.pairs, self.sigs = q, cands, pairs, sigs or {}
        self.near = q.neighbours()
        self.reverse: dict[int, dict[int, dict[int, float]]] = {}
        self.sketch_edges: dict[int, dict[tuple[int, int], float]] | None = None
        self.marks: dict[int, dict[tuple[int, int], int]] = {}
        self.rounds = self.visited = self.opened = 0

    def across(self, e: int, v: int) -> dict[int, dict[int, float]]:
        """Of an edge, from nodes of its end v."""
        if self.q.edges[e].a == v:
            return self.pairs.get(e, {})
        if e not in self.reverse:
            back = self.reverse[e] = {}
            for a, bs in self.pairs.get(e, {}).items():
                for b, w in bs.items():
                    back.setdefault(b, {})[a] = w
        return self.reverse[e]

    def solve(self, allowed: dict[int, set[int]], eps: float, max_iter: int) -> tuple[float, tuple[int, ...]] | None:
        """The best match found by message passing among allowed nodes, scored exactly; None if none holds together."""
        live = {v: {n: w for n, w in c.items() if v not in allowed or n in allowed[v]} for v, c in self.cands.items()}
        msg: dict[tuple[int, int], dict[int, float]] = {}
        belief: dict[int, dict[int, float]] = {}
        for _ in range(max_iter):
            self.rounds += 1
            new: dict[tuple[int, int], dict[int, float]] = {}
            for v in live:
                for w, e in self.near[v]:
                    out: dict[int, float] = {}
                    for n, weight in live[v].items():
                        t, ok = weight, True
                        if msg:
                            for x, _ in self.near[v]:
                                if x != w:
                                    got = msg[x, v].get(n)
                                    if got is None:
                                        ok = False
                                        break
                                    t += got
                        if ok:
                            for m, fe in self.across(e, v).get(n, {}).items():
                                if m in live[w] and t + fe > out.get(m, -math.inf):
                                    out[m] = t + fe
                    top_value = max(out.values(), default=0.0)
                    new[v, w] = {m: x - top_value for m, x in out.items()}
            msg = new
            now = {v: {n: weight + sum(msg[x, v][n] for x, _ in self.near[v]) for n, weight in live[v].items() if all(n in msg[x, v] for x, _ in self.near[v])} for v in live}
            same = belief and all(now[v].keys() == belief[v].keys() and all(abs(now[v][n] - belief[v][n]) <= eps for n in now[v]) for v in now)
            belief = now
            if same or any(not b for b in belief.values()):
                break
        return self.decode(belief, msg)

    def decode(self, belief: dict[int, dict[int, float]], msg: dict[tuple[int, int], dict[int, float]]) -> tuple[float, tuple[int, ...]] | None:
        """From each node's beliefs a match, walking outwards with what the edges allow; the first that holds together."""
        order = join_order(self.q)
        chosen: dict[int, int] = {}

        def go(i: int) -> bool:
            if i == len(order):
                return True
            v, edges = order[i]
            options = belief.get(v, {})
            for e in edges:
                x = self.q.edges[e]
                other = x.a if x.b == v else x.b
                ok = self.across(e, other).get(chosen[other], {})
                options = {n: b for n, b in options.items() if n in ok}
            def worth(n: int) -> float:
                # What a placed neighbour's message promised is replaced by what the edge to its chosen node is worth.
                total = belief[v][n]
                for e in edges:
                    x = self.q.edges[e]
                    o = x.a if x.b == v else x.b
                    total += self.across(e, v)[n][chosen[o]] - msg[o, v][n]
                return total

            for n in sorted(options, key=lambda n: (-round(worth(n), 9), n)):
                chosen[v] = n
                if go(i + 1):
                    return True
            chosen.pop(v, None)
            return False

        if not go(0):
            return None
        nodes = tuple(chosen[n.qv] for n in self.q.nodes)
        return self.score(nodes), nodes

    def score(self, nodes: tuple[int, ...]) -> float:
        at = {n.qv: x for n, x in zip(self.q.nodes, nodes, strict=True)}
        return round(sum(self.cands[v][x] for v, x in at.items()) + sum(self.pairs[e][at[x.a]][at[x.b]] for e, x in enumerate(self.q.edges)), 9)

    def kbest(self, k: int, eps: float = 1e-6, max_iter: int = 20) -> list[tuple[float, tuple[int, ...]]]:
        """The k best by splitting: the matches that are left once the best is out fall into disjoint sets, by the first node that differs."""
        first = self.solve({}, eps, max_iter)
        heap = [(-first[0], first[1], {}, 0)] if first else []
        out = []
        while heap and len(out) < k:
            value, nodes, allowed, fixed = heapq.heappop(heap)
            out.append((-value, nodes))
            kept = dict(allowed)
            for i in range(fixed, len(nodes)):
                v = self.q.nodes[i].qv
                rest = dict(kept)
                rest[v] = (kept.get(v) or set(self.cands[v])) - {nodes[i]}
                if rest[v]:
                    found = self.solve(rest, eps, max_iter)
                    if found:
                        heapq.heappush(heap, (-found[0], found[1], rest, i))
                kept = {**kept, v: {nodes[i]}}
        return sorted(out, key=lambda x: (-x[0], x[1]))


    def conditioned(self, k: int, eps: float = 1e-6, max_iter: int = 20) -> list[tuple[float, tuple[int, ...]]]:
        """The k best of a query with loops, exactly: nodes that cut all loops are fixed to each of their candidates in turn,
        and what is left is a tree to message passing. Exponential in the nodes fixed only.
        """
        fixed: list[int] = []
        left = {n.qv for n in self.q.nodes}

        def loops(nodes: set[int]) -> bool:
            inner = [e for e in self.q.edges if e.a in nodes and e.b in nodes]
            root = {v: v for v in nodes}

            def find(v: int) -> int:
                while root[v] != v:
                    v = root[v]
                return v

            for e in inner:
                a, b = find(e.a), find(e.b)
                if a == b:
                    return True
                root[a] = b
            return False

        while loops(left):
            v = max(left, key=lambda x: (sum(w in left for w, _ in self.near[x]), -len(self.cands[x]), -x))
            fixed.append(v)
            left.discard(v)
        out: list[tuple[float, tuple[int, ...]]] = []
        for values in itertools.product(*[sorted(self.cands[v]) for v in fixed]):
            one = Local(self.q, {**self.cands, **{v: {n: self.cands[v][n]} for v, n in zip(fixed, values, strict=True)}}, self.pairs, self.sigs)
            out = sorted([*out, *one.kbest(k, eps, max_iter)], key=lambda x: (-x[0], x[1]))[:k]
            self.rounds += one.rounds
        return out

    def matches(self, k: int | None, groups: dict[int, set[int]] | None, best: list[tuple[float, tuple[int, ...]]], most: list[float]) -> None:
        """Adds the matches (of the groups) to best, kept sorted and k long; with k, branches that can't reach the k-th are left.

        Where nodes are tried in the order that breaks ties, k matches that reach the groups' bound end the search: what
        comes later can't score more, and loses ties.
        """
        order = join_order(self.q)
        tied = bool(k and groups and [v for v, _ in order] == [n.qv for n in self.q.nodes])
        full = [0]
        place = {n.qv: i for i, n in enumerate(self.q.nodes)}
        chosen: dict[int, int] = {}

        def go(i: int, score: float) -> None:
            if i == len(order):
                nodes = [0] * len(order)
                for v, n in chosen.items():
                    nodes[place[v]] = n
                best.append((round(score, 9), tuple(nodes)))
                full[0] += tied and score >= most[0] - 1e-9
                if k and len(best) >= 4 * k + 64:
                    best.sort(key=lambda x: (-x[0], x[1]))
                    del best[k:]
                    kth[0] = best[-1][0]
                return
            if k and len(best) >= k and score + most[i] < kth[0] - 1e-9:
                return
            v, edges = order[i]
            if edges:
                e = edges[0]
                x = self.q.edges[e]
                options = self.across(e, x.a if x.b == v else x.b).get(chosen[x.a if x.b == v else x.b], {})
            else:
                options = self.cands[v]
            if tied:
                options = sorted(groups[v].intersection(options)) if edges else sorted(groups[v])
            for n in options:
                if full[0] >= (k or 1) and tied:
                    return
                if n not in self.cands[v] or groups and n not in groups[v]:
                    continue
                self.visited += 1
                more = self.cands[v][n]
                for e in edges:
                    x = self.q.edges[e]
                    w = self.across(e, x.a if x.b == v else x.b).get(chosen[x.a if x.b == v else x.b], {}).get(n)
                    if w is None:
                        break
                    more += w
                else:
                    chosen[v] = n
                    go(i + 1, score + more)
                    del chosen[v]

        kth = [best[k - 1][0] if k and len(best) >= k else -math.inf]
        go(0, 0.0)
        best.sort(key=lambda x: (-x[0], x[1]))
        if k:
            del best[k:]

    def all_matches(self, k: int | None) -> list[tuple[float, tuple[int, ...]]]:
        """By enumeration of all matches."""
        best: list[tuple[float, tuple[int, ...]]] = []
        self.matches(None, None, best, [])
        return best[:k]

    def groups_of(self, v: int, n: int, group: str) -> list[int]:
        """The groups of a candidate: its set of transformations, or each of them."""
        sig = self.sigs[v][n]
        return [sig] if group == "signature" else [b for b in range(63) if (sig >> b) & 1]

    def sketched(self, k: int, group: str = "signature", inner: str = "enumerate", refresh: bool = False) -> list[tuple[float, tuple[int, ...]]]:
        """By regions of the sketch, in the order of their bounds, until the k-th match beats the next bound.

        group "transformation" has each candidate in a group of each of its transformations, so that regions overlap. inner
        is how a region is searched: by enumeration with bounds, or by message passing ("propagate"). refresh searches earlier
        regions again that hold nodes whose best match has become better, until none changes; regions are searched
        exactly, so that it finds nothing new on trees.
        """
        groups: dict[int, dict[int, set[int]]] = {}
        nodes: dict[int, dict[int, float]] = {}
        for v, c in self.cands.items():
            for n, w in c.items():
                for g in self.groups_of(v, n, group):
                    groups.setdefault(v, {}).setdefault(g, set()).add(n)
                    nodes.setdefault(v, {})[g] = max(w, nodes.get(v, {}).get(g, -math.inf))
        edges = self.sketch_edges if group == "signature" and self.sketch_edges is not None else {}
        if not edges:
            for e, rows in self.pairs.items():
                x, es = self.q.edges[e], edges.setdefault(e, {})
                for a, bs in rows.items():
                    for b, w in bs.items():
                        if a in self.cands[x.a] and b in self.cands[x.b]:
                            for key in itertools.product(self.groups_of(x.a, a, group), self.groups_of(x.b, b, group)):
                                if w > es.get(key, -math.inf):
                                    es[key] = w
        order = join_order(self.q)
        best: list[tuple[float, tuple[int, ...]]] = []
        at_node: dict[tuple[int, int], float] = {}
        earlier: list[dict[int, int]] = []

        def search_region(region: dict[int, int]) -> None:
            inside = {v: groups[v][g] for v, g in region.items()}
            if inner == "propagate":
                part = Local(self.q, {v: {n: self.cands[v][n] for n in c} for v, c in inside.items()}, self.pairs, self.sigs)
                best.extend(part.kbest(k))
                self.rounds += part.rounds
            else:
                most = [0.0] * (len(order) + 1)
                for i in range(len(order) - 1, -1, -1):
                    v, es = order[i]
                    most[i] = most[i + 1] + nodes[v][region[v]] + sum(edges[e][region[self.q.edges[e].a], region[self.q.edges[e].b]] for e in es)
                # Regions that overlap find some matches again, which must not push others out.
                found = best if group == "signature" else []
                self.matches(k, inside, found, most)
                best.extend(found if found is not best else ())
            best[:] = sorted(set(best), key=lambda x: (-x[0], x[1]))[:k]

        for bound, region in regions(self.q, {n.qv: nodes.get(n.qv, {}) for n in self.q.nodes}, edges):
            if len(best) >= k and best[k - 1][0] > round(bound, 9):
                break
            self.opened += 1
            search_region(region)
            earlier.append(region)
            while refresh:
                moved = set()
                for score, m in best:
                    for n, x in zip(self.q.nodes, m, strict=True):
                        if score > at_node.get((n.qv, x), -math.inf):
                            at_node[n.qv, x] = score
                            moved.add((n.qv, x))
                touched = [r for r in earlier[:-1] if any(x in groups[v][r[v]] for v, x in moved)]
                if not touched:
                    break
                for r in touched:
                    search_region(r)
        return best


GROUPED = {"sketch": lambda x, k: x.sketched(k), "sketch_by_transformation": lambda x, k: x.sketched(k, "transformation"), "sketch_propagate": lambda x, k: x.sketched(k, "transformation", "propagate", True), "exhaustive": lambda x, k: x.all_matches(k), "direct": lambda x, k: x.kbest(k), "conditioned": lambda x, k: x.conditioned(k)}
TIMED = MATCH + ", seconds double, candidates bigint, pairs bigint, visited bigint, regions_opened bigint, propagations bigint"


def search_grouped(s: Space, method: str = "sketch") -> DataFrame:
    """A batch of queries, each in one group on one core, with its time and work: (query_id, rank, score, nodes, seconds, ...).

    For queries whose reduced candidates fit a process; a query without a match has one row with a null rank.
    """
    queries, run_one = s.batch.queries, GROUPED[method]

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        import time

        i = int(frame["query_id"].iloc[0])
        x = local_of(queries[i], frame)
        began = time.perf_counter()
        found = run_one(x, queries[i].k)
        took = time.perf_counter() - began
        work = {"seconds": took, "candidates": sum(map(len, x.cands.values())), "pairs": sum(len(b) for rows in x.pairs.values() for b in rows.values()), "visited": x.visited, "regions_opened": x.opened, "propagations": x.rounds}
        rows = found or [(None, [])]
        return pd.DataFrame({"query_id": i, "rank": pd.array([r + 1 for r in range(len(found))] or [None], dtype="Int32"), "score": [r[0] for r in rows], "nodes": [list(r[1]) for r in rows], **work})

    return grouped(s, method == "sketch").groupBy("query_id").applyInPandas(run, TIMED)


def pool_grouped(s: Space, limit: int | None = None) -> DataFrame:
    """(query_id, nodes, sigs): the best limit matches of each query, all if None, each query enumerated in one group."""
    queries = s.batch.queries

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        i = int(frame["query_id"].iloc[0])
        x = local_of(queries[i], frame)
        found = x.all_matches(limit)
        qvs = [n.qv for n in queries[i].nodes]
        sigs = [[x.sigs[v][n] for v, n in zip(qvs, m, strict=True)] for _, m in found]
        return pd.DataFrame({"query_id": pd.Series([i] * len(found), dtype="int32"), "nodes": pd.Series([list(m) for _, m in found], dtype=object), "sigs": pd.Series(sigs, dtype=object)})

    return grouped(s).groupBy("query_id").applyInPandas(run, "query_id int, nodes array<bigint>, sigs array<bigint>")


def pool_kinds(s: Space, origins: dict[int, set[tuple[int, ...]]]) -> DataFrame:
    """(query_id, sigs, marks, n, n_origin): all matches of each query by kind, that is by the signatures of their nodes and the marks of their edges.

    A mark is the hops of an edge, 4 * named and 16 if it is implicit. Matches of one kind have the same features, so that kinds with
    their counts are all that the likelihood needs: no match is left out, and their number doesn't grow with the graph.
    """
    queries = s.batch.queries

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        i = int(frame["query_id"].iloc[0])
        q, x = queries[i], local_of(queries[i], frame)
        qvs = [n.qv for n in q.nodes]
        place = {v: k for k, v in enumerate(qvs)}
        wanted = origins.get(i, set())
        count: dict[tuple, list[int]] = {}
        for _, m in x.all_matches(None):
            kind = (tuple(x.sigs[v][n] for v, n in zip(qvs, m, strict=True)), tuple(x.marks[e][m[place[y.a]], m[place[y.b]]] for e, y in enumerate(q.edges)))
            have = count.setdefault(kind, [0, 0])
            have[0] += 1
            have[1] += m in wanted
        rows = sorted(count.items())
        return pd.DataFrame({"query_id": pd.Series([i] * len(rows), dtype="int32"), "sigs": pd.Series([list(k[0]) for k, _ in rows], dtype=object), "marks": pd.Series([list(k[1]) for k, _ in rows], dtype=object), "n": pd.Series([c[0] for _, c in rows], dtype="int64"), "n_origin": pd.Series([c[1] for _, c in rows], dtype="int64")})

    return grouped(s).groupBy("query_id").applyInPandas(run, "query_id int, sigs array<bigint>, marks array<int>, n bigint, n_origin bigint")


def reweigh(s: Space, weights: dict[str, float] | Model) -> Space:
    """The same candidates and pairs under other weights or another model; nothing is searched again."""
    model = LogLinear(weights) if isinstance(weights, dict) else weights
    return Space(s.batch, s.cands.withColumn("f", model.node(s.cands)), s.pairs.withColumn("f_e", model.edge()))


def local_of(q: QueryGraph, frame: pd.DataFrame) -> Local:
    """From rows (kind, v, n, m, w, x): candidates have kind 0 and m their signature, pairs kind 1 with v their edge and x their mark, edges of the sketch kind 2."""
    cands: dict[int, dict[int, float]] = {n.qv: {} for n in q.nodes}
    sigs: dict[int, dict[int, int]] = {n.qv: {} for n in q.nodes}
    pairs: dict[int, dict[int, dict[int, float]]] = {e: {} for e in range(len(q.edges))}
    marks: dict[int, dict[tuple[int, int], int]] = {e: {} for e in range(len(q.edges))}
    upper: dict[int, dict[tuple[int, int], float]] = {e: {} for e in range(len(q.edges))}
    for kind, v, n, m, w, x in zip(*(frame[c].tolist() for c in ("kind", "v", "n", "m", "w", "x")), strict=True):
        if kind == 0:
            cands[v][n], sigs[v][n] = w, m
        elif kind == 2:
            upper[v][n, m] = w
        else:
            pairs[v].setdefault(n, {})[m] = w
            marks[v][n, m] = x
    out = Local(q, cands, pairs, sigs)
    out.marks = marks
    out.sketch_edges = upper if any(upper.values()) else None
    return out


def grouped(s: Space, sketch: bool = False) -> DataFrame:
    """Candidates and pairs of all queries as one table, for a group a query; with the edges of their sketches, aggregated before."""
    c = s.cands.select("query_id", F.lit(0).alias("kind"), F.col("qv").alias("v"), F.col("node_id").alias("n"), F.col("sig").alias("m"), F.col("f").alias("w"), F.lit(0).alias("x"))
    p = s.pairs.select("query_id", F.lit(1).alias("kind"), F.col("qe").alias("v"), F.col("a").alias("n"), F.col("b").alias("m"), F.col("f_e").alias("w"), (F.col("hops") + 4 * F.col("named") + 16 * F.col("implicit").cast("int")).cast("int").alias("x"))
    out = c.unionByName(p)
    if sketch:
        out = out.unionByName(hyper_edges(s).select("query_id", F.lit(2).alias("kind"), F.col("qe").alias("v"), F.col("ga").alias("n"), F.col("gb").alias("m"), F.col("ub").alias("w"), F.lit(0).alias("x")))
    return out


def direct_propagation(s: Space, *, eps: float = 1e-6, max_iter: int = 20) -> DataFrame:
    """The baseline without a sketch: message passing over all candidates of a query, its k best by backtracking. One group a query."""
    queries = s.batch.queries

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        i = int(frame["query_id"].iloc[0])
        found = local_of(queries[i], frame).kbest(queries[i].k, eps, max_iter)
        return pd.DataFrame({"query_id": pd.Series([i] * len(found), dtype="int32"), "rank": pd.Series(range(1, len(found) + 1), dtype="int32"), "score": pd.Series([x[0] for x in found], dtype=float), "nodes": pd.Series([list(x[1]) for x in found], dtype=object)})

    return grouped(s).groupBy("query_id").applyInPandas(run, MATCH)


# The sketch


def hyper_nodes(s: Space, group: str = "signature") -> DataFrame:
    """(query_id, qv, grp, ub, n_members): candidates that match alike. signature: the same set of transformations;
    transformation: each transformation has those that satisfy it, with the largest of their weights as the bound.
    """
    c = s.cands
    if group == "transformation":
        c = c.withColumn("grp", F.explode(F.expr("filter(sequence(0, 62), b -> (shiftright(sig, b) & 1) = 1)"))).withColumn("grp", F.col("grp").cast("bigint"))
    elif group == "signature":
        c = c.withColumn("grp", F.col("sig"))
    else:
        raise ValueError(f"unknown grouping {group}")
    return c.groupBy("query_id", "qv", "grp").agg(F.max("f").alias("ub"), F.count("*").alias("n_members"))


def hyper_edges(s: Space, edges: str = "existential") -> DataFrame:
    """(query_id, qe, ga, gb, ub): existential: groups with a real pair between them, and the largest weight of one;
    query: all groups of an edge's ends, with the largest weight that any pair of the edge has.
    """
    g = s.cands.select("query_id", "qv", "node_id", F.col("sig").alias("g"))
    if edges == "query":
        best = s.pairs.groupBy("query_id", "qe", "qa", "qb").agg(F.max("f_e").alias("ub"))
        groups = g.select("query_id", "qv", "g").distinct()
        a = groups.select("query_id", F.col("qv").alias("qa"), F.col("g").alias("ga"))
        b = groups.select("query_id", F.col("qv").alias("qb"), F.col("g").alias("gb"))
        return best.join(a, ["query_id", "qa"]).join(b, ["query_id", "qb"]).select("query_id", "qe", "ga", "gb", "ub")
    if edges != "existential":
        raise ValueError(f"unknown sketch edges {edges}")
    a = g.select("query_id", F.col("qv").alias("qa"), F.col("node_id").alias("a"), F.col("g").alias("ga"))
    b = g.select("query_id", F.col("qv").alias("qb"), F.col("node_id").alias("b"), F.col("g").alias("gb"))
    return s.pairs.join(a, ["query_id", "qa", "a"]).join(b, ["query_id", "qb", "b"]).groupBy("query_id", "qe", "ga", "gb").agg(F.max("f_e").alias("ub"))


def regions(q: QueryGraph, nodes: dict[int, dict[int, float]], edges: dict[int, dict[tuple[int, int], float]]) -> Iterator[tuple[float, dict[int, int]]]:
    """Regions (bound, group of each query node) with descending bounds, best first with a bound for what is not yet chosen."""
    order = join_order(q)
    most_n = {v: max(g.values(), default=-math.inf) for v, g in nodes.items()}
    most_e = {e: max(x.values(), default=-math.inf) for e, x in edges.items()}
    later = [0.0] * (len(order) + 1)
    for i in range(len(order) - 1, -1, -1):
        v, es = order[i]
        later[i] = later[i + 1] + most_n.get(v, -math.inf) + sum(most_e.get(e, -math.inf) for e in es)
    heap: list[tuple[float, tuple[int, ...]]] = [(-later[0], ())]
    sums = {(): 0.0}
    while heap:
        bound, chosen = heapq.heappop(heap)
        if bound == math.inf:
            return
        done = sums.pop(chosen)
        if len(chosen) == len(order):
            yield -bound, {order[i][0]: g for i, g in enumerate(chosen)}
            continue
        v, es = order[len(chosen)]
        at = {order[i][0]: g for i, g in enumerate(chosen)}
        for g, ub in nodes.get(v, {}).items():
            total, ok = done + ub, True
            for e in es:
                x = q.edges[e]
                key = (at[x.a], g) if x.b == v else (g, at[x.b])
                w = edges.get(e, {}).get(key)
                if w is None:
                    ok = False
                    break
                total += w
            if ok:
                nxt = (*chosen, g)
                sums[nxt] = total
                heapq.heappush(heap, (-(total + later[len(nxt)]), nxt))


@dataclass
class Counters:
    regions_opened: dict[int, int]
    regions_left: dict[int, bool]
    rounds: int


def topk(s: Space, *, edges: str = "existential", per_round: int = 4, max_rounds: int = 1000, counters: list | None = None) -> DataFrame:
    """The best matches by the sketch: regions in the order of their bounds, until the k-th match beats the next bound.

    The sketch has a row for each group of alike candidates and is collected; it does not grow with the graph (its size
    is checked). Each round opens per_round regions for each unfinished query, enumerates the matches within them, and
    compares. The stop is strict, so that ties are found; the result is that of enumeration.
    """
    spark = s.cands.sparkSession
    hn, he = hyper_nodes(s), hyper_edges(s, edges)
    size_limit = 2_000_000
    n_rows, e_rows = hn.limit(size_limit + 1).collect(), he.limit(size_limit + 1).collect()
    if len(n_rows) > size_limit or len(e_rows) > size_limit:
        raise ValueError("the sketch is too large for the driver; search fewer queries at once")
    iters, best = {}, {i: [] for i in s.batch.queries}
    opened, waiting = {i: 0 for i in s.batch.queries}, {}
    for i, q in s.batch.queries.items():
        nodes: dict[int, dict[int, float]] = {n.qv: {} for n in q.nodes}
        es: dict[int, dict[tuple[int, int], float]] = {e: {} for e in range(len(q.edges))}
        for r in n_rows:
            if r["query_id"] == i:
                nodes[r["qv"]][r["grp"]] = r["ub"]
        for r in e_rows:
            if r["query_id"] == i:
                es[r["qe"]][r["ga"], r["gb"]] = r["ub"]
        iters[i] = regions(q, nodes, es)
        waiting[i] = next(iters[i], None)
    rounds = 0
    while rounds < max_rounds:
        rows, number = [], 0
        for i, q in s.batch.queries.items():
            for _ in range(per_round):
                nxt = waiting[i]
                if nxt is None or len(best[i]) >= q.k and best[i][q.k - 1][0] > round(nxt[0], 9):
                    break
                rows += [(i, number, v, g) for v, g in nxt[1].items()]
                number += 1
                opened[i] += 1
                waiting[i] = next(iters[i], None)
        if not rows:
            break
        rounds += 1
        table = spark.createDataFrame(rows, "query_id int, region int, qv int, sig bigint")
        found = None
        for i in {r[0] for r in rows}:
            part = enumerate_query(s, i, regions=table.where(F.col("query_id") == i)).select("query_id", "score", "nodes")
            found = part if found is None else found.unionByName(part)
        for r in top(found, s.batch).collect():  # k rows a query at most
            best[r["query_id"]].append((r["score"], tuple(r["nodes"])))
        for i, q in s.batch.queries.items():
            best[i] = sorted(set(best[i]), key=lambda x: (-x[0], x[1]))[: q.k]
    if counters is not None:
        counters.append(Counters(opened, {i: waiting[i] is not None for i in waiting}, rounds))
    return spark.createDataFrame([(i, r + 1, x[0], list(x[1])) for i, b in best.items() for r, x in enumerate(b)], MATCH)


def search(graph: Graph, batch: Batch, *, indexes: Indexes | None = None, weights: dict[str, float] | None = None, method: str = "sketch", d: int = 1, type_mode: str = "filter", pin_identical: bool = False, plugins: list[str] | None = None, words: str = "whole", siblings: bool = False, model: Model | None = None, **options) -> DataFrame:
    """Ranked matches by method: sketch, tree, direct, exhaustive or naive. plugins, words and siblings are those of space.

    model is a ranking model other than the log-linear one of the weights.
    """
    if method not in ("sketch", "tree", "direct", "exhaustive", "naive"):
        raise ValueError(f"unknown method {method}")
    if method == "naive":
        w = weights or W0
        cands = C.typed(C.signatures(C.scan(batch, graph, plugins), w), batch, graph.nodes, w, type_mode)
        s = Space(batch, cands, edge_pairs(cands, batch, graph, w, d))
    else:
        s = space(batch, graph, indexes, weights, d=d, type_mode=type_mode, plugins=plugins, words=words, siblings=siblings)
    if model is not None:
        s = reweigh(s, model)
    run = {"sketch": topk, "tree": tree_search, "direct": direct_propagation, "exhaustive": exhaustive, "naive": exhaustive}[method]
    out = run(s, **options)
    if not pin_identical:
        return out
    # Matches with all labels identical come first whatever they score, so that they are searched for by themselves too.
    same = run(Space(batch, s.cands.where("(sig & 1) = 1"), s.pairs.where("hops = 1")), **options)
    both = out.select("query_id", "score", "nodes").unionByName(same.select("query_id", "score", "nodes")).distinct()
    ahead = pinned(both.withColumn("rank", F.lit(0)), s)
    return ahead.join(limits(batch, ahead.sparkSession), "query_id").where("rank <= k").select("query_id", "rank", "score", "nodes")


def pinned(matches: DataFrame, s: Space) -> DataFrame:
    """Matches whose labels are all identical first."""
    pos = {i: {n.qv: j for j, n in enumerate(q.nodes)} for i, q in s.batch.queries.items()}
    spark = matches.sparkSession
    places = F.broadcast(spark.createDataFrame([(i, v, j) for i, p in pos.items() for v, j in p.items()], "query_id int, qv int, j int"))
    each = matches.select("query_id", "rank", "score", "nodes", F.posexplode("nodes").alias("j", "node_id")).join(places, ["query_id", "j"])
    sig = each.join(s.cands.select("query_id", "qv", "node_id", "sig"), ["query_id", "qv", "node_id"])
    flag = sig.groupBy("query_id", "rank", "score", "nodes").agg(F.min(F.col("sig").bitwiseAND(F.lit(1))).alias("same"))
    w = Window.partitionBy("query_id").orderBy(F.desc("same"), F.desc("score"), "nodes")
    return flag.select("query_id", F.row_number().over(w).cast("int").alias("rank"), "score", "nodes")


def explain(matches: DataFrame, s: Space) -> DataFrame:
    """(query_id, rank, qv, node_id, transformations): which transformations matched each node."""
    from graphmatch.functions.labels import FEATURES

    names = F.array(*[F.struct(F.lit(b).alias("b"), F.lit(f).alias("f")) for f, b in FEATURES.items()])
    spark = matches.sparkSession
    places = F.broadcast(spark.createDataFrame([(i, n.qv, j) for i, q in s.batch.queries.items() for j, n in enumerate(q.nodes)], "query_id int, qv int, j int"))
    each = matches.select("query_id", "rank", F.posexplode("nodes").alias("j", "node_id")).join(places, ["query_id", "j"]).join(s.cands.select("query_id", "qv", "node_id", "sig"), ["query_id", "qv", "node_id"])
    on = F.expr("transform(filter(names, x -> (shiftright(sig, x.b) & 1) = 1), x -> x.f)")
    return each.withColumn("names", names).select("query_id", "rank", "qv", "node_id", on.alias("transformations"))


def explain_edges(matches: DataFrame, s: Space) -> DataFrame:
    """(query_id, rank, qe, hops, mid, hint): over how many hops each query edge holds, and how the query could be refined.

    An implicit edge that is a direct one can be drawn; an edge over a path can be replaced by the nodes on it.
    """
    spark = matches.sparkSession
    ends = F.broadcast(spark.createDataFrame([(i, e, [n.qv for n in q.nodes].index(x.a), [n.qv for n in q.nodes].index(x.b)) for i, q in s.batch.queries.items() for e, x in enumerate(q.edges)], "query_id int, qe int, ia int, ib int"))
    each = matches.join(ends, "query_id").select("query_id", "rank", "qe", F.expr("nodes[ia]").alias("a"), F.expr("nodes[ib]").alias("b"))
    hint = F.when(F.col("implicit") & (F.col("hops") == 1), "draw this edge").when(F.col("hops") > 1, "add the nodes on the path")
    return each.join(s.pairs, ["query_id", "qe", "a", "b"]).select("query_id", "rank", "qe", "hops", "mid", hint.alias("hint"))
