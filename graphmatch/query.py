"""Query graphs: parsing, checks, shape, and their tables."""

from __future__ import annotations

import json
import re
from collections import deque
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession

from graphmatch.functions import semantic
from graphmatch.functions.labels import FEATURES, STOPWORDS
from graphmatch.sources.ingest import TYPES

MAX_NODES = 12


@dataclass(frozen=True)
class QNode:
    qv: int
    label: str
    ntype: str | None = None


@dataclass(frozen=True)
class QEdge:
    a: int
    b: int
    rel: str | None = None
    implicit: bool = False


@dataclass(frozen=True)
class QueryGraph:
    nodes: tuple[QNode, ...]
    edges: tuple[QEdge, ...] = ()
    k: int = 20
    as_of: int = 2000  # the year that "n yrs ago" counts from
    extra: dict = field(default_factory=dict, compare=False, hash=False)

    def neighbours(self) -> dict[int, list[tuple[int, int]]]:
        """By node: (other node, number of the edge)."""
        out: dict[int, list[tuple[int, int]]] = {n.qv: [] for n in self.nodes}
        for i, e in enumerate(self.edges):
            out[e.a].append((e.b, i))
            out[e.b].append((e.a, i))
        return out

    def components(self) -> list[list[int]]:
        near, seen, out = self.neighbours(), set(), []
        for n in self.nodes:
            if n.qv in seen:
                continue
            queue, own = deque([n.qv]), []
            seen.add(n.qv)
            while queue:
                v = queue.popleft()
                own.append(v)
                for w, _ in near[v]:
                    if w not in seen:
                        seen.add(w)
                        queue.append(w)
            out.append(sorted(own))
        return out

    def is_tree(self) -> bool:
        return len(self.components()) == 1 and len(self.edges) == len(self.nodes) - 1

    def diameter(self) -> int:
        near = self.neighbours()

        def depths(root: int) -> dict[int, int]:
            out, queue = {root: 0}, deque([root])
            while queue:
                v = queue.popleft()
                for w, _ in near[v]:
                    if w not in out:
                        out[w] = out[v] + 1
                        queue.append(w)
            return out

        return max((max(depths(n.qv).values()) for n in self.nodes), default=0)

    def rooted(self, root: int) -> list[tuple[int, int, int, int]]:
        """(node, parent, number of the edge between, depth), from the root outwards; of a tree."""
        near, out, queue, seen = self.neighbours(), [], deque([(root, 0)]), {root}
        while queue:
            v, d = queue.popleft()
            for w, e in near[v]:
                if w not in seen:
                    seen.add(w)
                    out.append((w, v, e, d + 1))
                    queue.append((w, d + 1))
        return out


def check(q: QueryGraph) -> QueryGraph:
    ids = [n.qv for n in q.nodes]
    if not ids:
        raise ValueError("the query has no nodes")
    if len(ids) != len(set(ids)):
        raise ValueError("a query node occurs twice")
    if len(ids) > MAX_NODES:
        raise ValueError(f"a query has {MAX_NODES} nodes at most")
    if q.k < 1:
        raise ValueError("k has to be 1 or more")
    for n in q.nodes:
        if not n.label or not n.label.strip():
            raise ValueError("a query node has no label")
        if n.ntype is not None and n.ntype not in TYPES and not any(type_like(t, n.ntype) for t in TYPES) and not any(t in TYPES for t in related(n.ntype)):
            raise ValueError(f"unknown type {n.ntype}")
    for e in q.edges:
        if e.a not in ids or e.b not in ids:
            raise ValueError("an edge leads to an unknown node")
        if e.a == e.b:
            raise ValueError("an edge leads from a node to itself")
    return q


def parse_query(source: str | dict) -> QueryGraph:
    """A query from JSON: {"nodes": [{"id", "label", "type"}], "edges": [{"from", "to", "rel"}], "k", "as_of"}."""
    d = json.loads(source) if isinstance(source, str) else source
    nodes = tuple(QNode(int(n["id"]), str(n.get("label") or ""), n.get("type")) for n in d.get("nodes", []))
    edges = tuple(QEdge(int(e["from"]), int(e["to"]), e.get("rel")) for e in d.get("edges", []))
    return check(QueryGraph(nodes, edges, int(d.get("k", 20)), int(d.get("as_of", 2000))))


def make(labels: list, edges: list = (), k: int = 20, **options) -> QueryGraph:
    """A query from labels (or (label, type) pairs) numbered from 0 and edges (a, b) or (a, b, rel)."""
    nodes = tuple(QNode(i, *(x if isinstance(x, tuple) else (x,))) for i, x in enumerate(labels))
    return check(QueryGraph(nodes, tuple(QEdge(*e) for e in edges), k, **options))


def keyword_query(words: list[str], k: int = 20, strategy: str = "spanning") -> QueryGraph:
    """Bare keywords, connected by implicit edges."""
    return connect(make(words, k=k), strategy)


def connect(q: QueryGraph, strategy: str = "spanning") -> QueryGraph:
    """The query with implicit edges between its components: a chain of them, or one for each pair of nodes of two components."""
    parts = q.components()
    if strategy == "spanning":
        extra = [QEdge(a[0], b[0], None, True) for a, b in zip(parts, parts[1:])]
    elif strategy == "all_pairs":
        extra = [QEdge(x, y, None, True) for i, a in enumerate(parts) for b in parts[i + 1 :] for x in a for y in b]
    else:
        raise ValueError(f"unknown strategy {strategy}")
    return replace(q, edges=(*q.edges, *extra))


def plain(label: str) -> str:
    """The label as the index has it."""
    return re.sub("[^a-z0-9à-ÿ]+", " ", label.lower()).strip()


SYNONYMS: dict[str, list[str]] = {}
for _a, _b in semantic.synonym_pairs():
    SYNONYMS.setdefault(_a, []).append(_b)


def type_like(own: str, want: str) -> bool:
    """Whether a transformation but the identity leads from a type's name to what a query says, as from part type to pt; never where that is a type itself."""
    if want in TYPES:
        return False
    n, x = plain(own), plain(want)
    t = n.split(" ")
    ways = {t[0], t[-1], " ".join([*(y[0] for y in t[:-1]), t[-1]]), " ".join(t[:-1]), n[:3], "".join(y[0] for y in t if y not in STOPWORDS), *t}
    return bool(x) and n != x and x in ways


def related(term: str, max_depth: int = 2, siblings: bool = False) -> list[str]:
    """Terms above and below in the hierarchy, and with siblings those beside."""
    out = []
    if siblings:
        above = {p for c, p in semantic.HIERARCHY if c == term}
        out += [c for c, p in semantic.HIERARCHY if p in above and c != term]
    for c, p, _ in semantic.closure(max_depth):
        if c == term:
            out.append(p)
        if p == term:
            out.append(c)
    return sorted(set(out))


def string_keys(label: str, max_depth: int = 2, library: list[str] | None = None, words: str = "whole", siblings: bool = False) -> list[tuple[str, int, int]]:
    """(key, transformation of the index to look it up in, feature that a hit proves).

    words: "whole" takes a label as one word of a bag; with "any" each of its words is one.
    """
    n = plain(label)
    if not n:
        return []
    direct = ["identity", "first_token", "last_token", "abbreviation", "drop_last", "bag_of_words", "prefix", "acronym"]
    out = [(n, FEATURES[t], FEATURES[t]) for t in direct]
    tokens = n.split(" ")
    if words == "any" and len(tokens) > 1:
        out += [(t, FEATURES["bag_of_words"], FEATURES["bag_of_words"]) for t in dict.fromkeys(tokens)]
    same = set(SYNONYMS.get(n, ()))
    for i, t in enumerate(tokens):
        same |= {" ".join([*tokens[:i], s, *tokens[i + 1 :]]) for s in SYNONYMS.get(t, ())}
    out += [(s, FEATURES["identity"], FEATURES["synonym"]) for s in sorted(same - {n})]
    for r in related(n, max_depth, siblings):
        out += [(r, FEATURES["identity"], FEATURES["ontology"]), (r, FEATURES["last_token"], FEATURES["ontology"])]
    if library is not None:
        keep = {FEATURES[t] for t in library}
        out = [x for x in out if x[2] in keep]
    return out


def number_ranges(label: str, tolerance: float = 0.1) -> list[tuple[float, float, str, int]]:
    """(low, high, unit, feature) that the label asks of numbers; any unit if ''."""
    x = label.strip().lower()
    num = r"(-?\d+(?:\.\d+)?)"
    if m := re.fullmatch(rf"~\s*{num}", x):
        v = float(m[1])
        return [(v - tolerance * abs(v), v + tolerance * abs(v), "", FEATURES["range"])]
    if m := re.fullmatch(rf"(<=|≤|>=|≥)\s*{num}", x):
        v = float(m[2])
        return [(float("-1e300"), v, "", FEATURES["range"]) if m[1] in ("<=", "≤") else (v, 1e300, "", FEATURES["range"])]
    if m := re.fullmatch(rf"{num}\s*[-–]\s*{num}", x):
        a, b = float(m[1]), float(m[2])
        return [(a, b, "", FEATURES["range"])] if a <= b and not re.fullmatch(r"\d{4}-\d{2}", x) else []
    if m := re.fullmatch(num, x):
        return [(float(x), float(x), "", FEATURES["identity"])]
    if m := re.fullmatch(rf"{num}\s*([a-z]+)", x):
        units = {u: (d, f, o) for u, d, f, o in semantic.UNITS}
        if m[2] in units:
            dim, f, o = units[m[2]]
            base, out = f * float(m[1]) + o, []
            for u, (d2, f2, o2) in sorted(units.items()):
                if d2 == dim:
                    # Equal at the precision of a whole unit of the graph's value.
                    v = round((base - o2) / f2)
                    out.append((v - 1e-9, v + 1e-9, u, FEATURES["identity" if u == m[2] else "unit"]))
            return out
    return []


def date_ranges(label: str, as_of: int, tolerance: int = 0) -> list[tuple[str, str, int]]:
    """(first day, last day, feature) that the label asks of dates."""
    x = label.strip().lower()
    if m := re.fullmatch(r"(\d+)\s*(?:yrs|years|year|yr)(?:\s+ago)?", x):
        y = as_of - int(m[1])
        return [(f"{y - tolerance:04d}-01-01", f"{y + tolerance:04d}-12-31", FEATURES["date_gap"])]
    if re.fullmatch(r"\d{4}-\d{2}-\d{2}", x):
        return [(x, x, FEATURES["identity"])]
    if re.fullmatch(r"\d{4}-\d{2}", x):
        return [(f"{x}-01", f"{x}-31", FEATURES["date_abbrev"])]
    if re.fullmatch(r"(?:19|20)\d{2}", x):
        return [(f"{x}-01-01", f"{x}-12-31", FEATURES["date_abbrev"])]
    return []


@dataclass(frozen=True)
class Batch:
    """Queries by id, with their tables; all are tiny and are broadcast."""

    queries: dict[int, QueryGraph]

    def nodes(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, n.qv, n.label, n.ntype) for i, q in self.queries.items() for n in q.nodes], "query_id int, qv int, label string, ntype string")

    def edges(self, spark: SparkSession) -> DataFrame:
        rows = [(i, e, x.a, x.b, None if x.rel is None else plain(x.rel), x.implicit) for i, q in self.queries.items() for e, x in enumerate(q.edges)]
        return spark.createDataFrame(rows, "query_id int, qe int, qa int, qb int, rel string, implicit boolean")

    def keys(self, spark: SparkSession, library: list[str] | None = None, **options) -> DataFrame:
        rows = [(i, n.qv, *k) for i, q in self.queries.items() for n in q.nodes for k in string_keys(n.label, library=library, **options)]
        return spark.createDataFrame(rows, "query_id int, qv int, key string, tf int, feature int")

    def numbers(self, spark: SparkSession, library: list[str] | None = None) -> DataFrame:
        rows = [(i, n.qv, *r) for i, q in self.queries.items() for n in q.nodes for r in number_ranges(n.label) if library is None or r[3] in {FEATURES[t] for t in library}]
        return spark.createDataFrame(rows, "query_id int, qv int, low double, high double, unit string, feature int")

    def dates(self, spark: SparkSession, library: list[str] | None = None) -> DataFrame:
        rows = [(i, n.qv, *r) for i, q in self.queries.items() for n in q.nodes for r in date_ranges(n.label, q.as_of) if library is None or r[2] in {FEATURES[t] for t in library}]
        return spark.createDataFrame(rows, "query_id int, qv int, first string, last string, feature int")
