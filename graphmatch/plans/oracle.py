"""DuckDB SQL for what the operators compute: scan, enumerate, sort."""

from __future__ import annotations

from graphmatch.functions.labels import DUCKDB, FEATURES, KEYED, W0, name_matches
from graphmatch.functions.semantic import values_sql
from graphmatch.operators.search import join_order
from graphmatch.query import QNode, QueryGraph, date_ranges, number_ranges, plain, related, string_keys, type_like
from graphmatch.sources.ingest import SHIFT, TYPES, VALUE_TYPES, graph_ctes

D = DUCKDB


def key_ctes() -> str:
    """keys(node_id, tf, key), as the string index has them."""
    parts = ["SELECT node_id, n, 0 AS tf, n AS key FROM lab"]
    parts += [f"SELECT node_id, n, {FEATURES[k]}, {f(D, 'n')} FROM lab" for k, f in KEYED.items()]
    parts.append(f"SELECT node_id, n, {FEATURES['bag_of_words']}, unnest(list_distinct({D.tokens('n')})) FROM lab")
    return f"lab AS (SELECT node_id, {D.norm('label')} AS n FROM nodes WHERE {D.norm('label')} <> ''), keys AS (SELECT node_id, tf, key FROM ({' UNION ALL '.join(parts)}) WHERE key <> '' AND (tf = 0 OR key <> n))"


def hits_sql(n: QNode, as_of: int, library: list[str] | None = None) -> str:
    """(node_id, feature) of a query node, without types."""
    keys = string_keys(n.label, library=library)
    parts = []
    if keys:
        parts.append(f"SELECT k.node_id, w.feature FROM keys k JOIN {values_sql([(a, b, c) for a, b, c in keys], 'key, tf, feature').replace('AS t(', 'AS w(')} ON k.key = w.key AND k.tf = w.tf")
    own = None if library is None else {FEATURES[t] for t in library}
    for lo, hi, unit, f in number_ranges(n.label):
        if own is None or f in own:
            parts.append(f"SELECT node_id, {f} FROM attrs WHERE nval >= {lo!r} AND nval <= {hi!r}" + (f" AND unit = '{unit}'" if unit else ""))
    for a, b, f in date_ranges(n.label, as_of):
        if own is None or f in own:
            parts.append(f"SELECT node_id, {f} FROM attrs WHERE tval >= '{a}' AND tval <= '{b}'")
    return " UNION ".join(parts) or "SELECT CAST(NULL AS BIGINT) AS node_id, 0 AS feature WHERE false"


def weights_sql(w: dict[str, float]) -> str:
    return values_sql([(FEATURES[f], float(x)) for f, x in w.items() if f in FEATURES], "feature, weight").replace("AS t(", "AS w(")


def cand_sql(n: QNode, as_of: int, w: dict[str, float] | None = None, library: list[str] | None = None, more: str | None = None) -> str:
    """(node_id, sig, f) of a query node; a named type is a filter."""
    w = w or W0
    hits = f"SELECT DISTINCT node_id, feature FROM ({hits_sql(n, as_of, library)}{f' UNION {more}' if more else ''}) h"
    if n.ntype:
        kinds = [(n.ntype, FEATURES["type_identity"])] + [(r, FEATURES["type_ontology"]) for r in related(n.ntype)]
        member = " OR ".join(f"(node_id // {SHIFT} = {TYPES[t]})" for t, _ in kinds if t in TYPES)
        like = [t for t in TYPES if type_like(t, n.ntype)]
        member = " OR ".join([member or "false", *(f"(node_id // {SHIFT} = {TYPES[t]})" for t in like)])
        kinds += [(t, FEATURES["type_transformed"]) for t in like]
        hits = f"SELECT node_id, feature FROM ({hits}) WHERE {member}"
        hits += "".join(f" UNION SELECT node_id, {b} FROM ({hits}) WHERE node_id // {SHIFT} = {TYPES[t]}" for t, b in kinds if t in TYPES)
    return f"SELECT node_id, bit_or(CAST(1 AS BIGINT) << h.feature) AS sig, round(sum(coalesce(w.weight, 0)), 9) AS f FROM ({hits}) h LEFT JOIN {weights_sql(w)} ON h.feature = w.feature GROUP BY node_id"


def pair_sql(q: QueryGraph, e: int, w: dict[str, float] | None = None, d: int = 1) -> str:
    """(a, b, hops, f_e) of a query edge over the candidates c0, c1, ..."""
    w, x = w or W0, q.edges[e]
    kind = "implicit" if x.implicit else "hop"
    named = f"max(CASE WHEN {D.norm('rel')} = '{plain(x.rel)}' THEN 2 WHEN {name_matches(D, D.norm('rel'), repr(plain(x.rel)))} THEN 1 ELSE 0 END)" if x.rel else "0"
    extra = " + CAST(0 AS DOUBLE)" if x.implicit else f" + CAST(CASE named WHEN 2 THEN {w.get('rel_identity', 0.0)!r} WHEN 1 THEN {w.get('rel_transformed', 0.0)!r} ELSE 0.0 END AS DOUBLE)"
    direct = f"SELECT a.node_id AS a, b.node_id AS b, 1 AS hops, {named} AS named FROM c{x.a} a JOIN both_ways ON a.node_id = u JOIN c{x.b} b ON b.node_id = v GROUP BY 1, 2"
    parts = [direct]
    codes = ", ".join(str(TYPES[t]) for t in VALUE_TYPES)
    if d >= 2:
        parts.append(f"SELECT DISTINCT a.node_id, b.node_id, 2, 0 FROM c{x.a} a JOIN both_ways s ON a.node_id = s.u JOIN both_ways t ON s.v = t.u JOIN c{x.b} b ON b.node_id = t.v WHERE s.v // {SHIFT} NOT IN ({codes}) AND a.node_id <> b.node_id AND s.v <> a.node_id AND s.v <> b.node_id")
    if d >= 3:
        parts.append(
            f"SELECT DISTINCT a.node_id, b.node_id, 3, 0 FROM c{x.a} a JOIN both_ways s ON a.node_id = s.u JOIN both_ways t ON s.v = t.u JOIN both_ways r ON t.v = r.u JOIN c{x.b} b ON b.node_id = r.v "
            f"WHERE s.v // {SHIFT} NOT IN ({codes}) AND t.v // {SHIFT} NOT IN ({codes}) AND a.node_id <> b.node_id AND s.v <> a.node_id AND t.v <> a.node_id AND t.v <> b.node_id"
        )
    hop = " ".join(f"WHEN hops = {h} THEN {w.get(f'{kind}{h}', 0.0)!r}" for h in (1, 2, 3))
    return f"SELECT a, b, hops, round(CASE {hop} END{extra}, 9) AS f_e FROM (SELECT a, b, min(hops) AS hops, CAST(arg_min(named, hops) AS DOUBLE) AS named FROM ({' UNION ALL '.join(parts)}) GROUP BY a, b)"


def ctes(q: QueryGraph, family: str = "star", w: dict[str, float] | None = None, d: int = 1, library: list[str] | None = None, more: dict[int, str] | None = None) -> str:
    out = [graph_ctes(family), key_ctes()]
    out += [f"c{n.qv} AS ({cand_sql(n, q.as_of, w, library, (more or {}).get(n.qv))})" for n in q.nodes]
    out += [f"e{i} AS ({pair_sql(q, i, w, d)})" for i in range(len(q.edges))]
    return "WITH " + ", ".join(out)


def joined(q: QueryGraph, columns: str, injective: bool = False) -> str:
    """All matches: the candidates and pairs joined in a connected order."""
    order = join_order(q)
    sql = f"SELECT {columns} FROM c{order[0][0]}"
    on = []
    for v, edges in order[1:]:
        for j, e in enumerate(edges):
            x = q.edges[e]
            other = x.a if x.b == v else x.b
            mine, theirs = ("b", "a") if x.b == v else ("a", "b")
            cond = f"e{e}.{theirs} = c{other}.node_id"
            if j:
                cond += f" AND e{e}.{mine} = e{edges[0]}.{'b' if q.edges[edges[0]].b == v else 'a'}"
            sql += f" JOIN e{e} ON {cond}"
        if edges:
            x = q.edges[edges[0]]
            sql += f" JOIN c{v} ON c{v}.node_id = e{edges[0]}.{'b' if x.b == v else 'a'}"
        else:
            sql += f" CROSS JOIN c{v}"
    if injective:
        names = [f"c{n.qv}.node_id" for n in q.nodes]
        on = [f"{a} <> {b}" for i, a in enumerate(names) for b in names[i + 1 :]]
    return sql + (" WHERE " + " AND ".join(on) if on else "")


def total(q: QueryGraph) -> str:
    return "round(" + " + ".join([f"c{n.qv}.f" for n in q.nodes] + [f"e{i}.f_e" for i in range(len(q.edges))]) + ", 9)"


def match_sql(q: QueryGraph, family: str = "star", w: dict[str, float] | None = None, d: int = 1, injective: bool = False, library: list[str] | None = None, score: str | None = None, more: dict[int, str] | None = None) -> str:
    """(rank, score, n0, n1, ...): the query's best matches."""
    cols = ", ".join(f"c{n.qv}.node_id AS n{i}" for i, n in enumerate(q.nodes))
    order = ", ".join(f"n{i}" for i in range(len(q.nodes)))
    rows = joined(q, f"{score or total(q)} AS score, {cols}", injective)
    return f"{ctes(q, family, w, d, library, more)} SELECT CAST(row_number() OVER (ORDER BY score DESC, {order}) AS INTEGER) AS rank, score, {order} FROM ({rows}) ORDER BY score DESC, {order} LIMIT {q.k}"
