"""The dictionary of related terms, units, and what a label says as a number or a date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SYNONYMS = [("small", "little", "mini"), ("large", "big"), ("hot", "warm"), ("cold", "chilly"), ("old", "vintage"), ("new", "modern"), ("red", "crimson"), ("blue", "azure"), ("automobile", "car"), ("machinery", "equipment"), ("household", "home"), ("1 urgent", "critical"), ("en", "english"), ("de", "german"), ("fr", "french"), ("es", "spanish")]
#: (child, parent)
HIERARCHY = [
    ("bolt", "hardware"), ("ring", "hardware"), ("rod", "hardware"), ("gear", "hardware"), ("anvil", "metalwork"), ("plate", "metalwork"), ("widget", "gadget"), ("gizmo", "gadget"),
    ("hardware", "product"), ("metalwork", "product"), ("gadget", "product"), ("view", "browse"), ("browse", "interaction"), ("click", "interaction"), ("purchase", "transaction"), ("signup", "registration"),
    ("asia", "world"), ("africa", "world"), ("america", "world"), ("europe", "world"), ("middle east", "world"),
]
#: (unit, dimension, factor, offset): value in the base unit is factor * x + offset.
UNITS = [("cm", "length", 0.01, 0.0), ("m", "length", 1.0, 0.0), ("mm", "length", 0.001, 0.0), ("in", "length", 0.0254, 0.0), ("km", "length", 1000.0, 0.0), ("mi", "length", 1609.344, 0.0), ("kg", "mass", 1.0, 0.0), ("g", "mass", 0.001, 0.0), ("lb", "mass", 0.45359237, 0.0), ("c", "temperature", 1.0, 0.0), ("f", "temperature", 5 / 9, -160 / 9)]


def synonym_pairs() -> list[tuple[str, str]]:
    """Both directions, within each set."""
    return [(a, b) for s in SYNONYMS for a in s for b in s if a != b]


def closure(max_depth: int = 2) -> list[tuple[str, str, int]]:
    """(term, ancestor, depth) up to max_depth steps up."""
    up: dict[str, list[str]] = {}
    for c, p in HIERARCHY:
        up.setdefault(c, []).append(p)
    out, level = [], [(c, p, 1) for c, p in HIERARCHY]
    while level and level[0][2] <= max_depth:
        out += level
        level = [(c, q, d + 1) for c, p, d in level for q in up.get(p, [])]
    return out


def semantic_pairs(spark: SparkSession, max_depth: int = 2, direction: str = "both") -> DataFrame:
    """(term, related, kind, depth); kind is syn or ont. direction: up, down or both, for the hierarchy."""
    rows = [(a, b, "syn", 1) for a, b in synonym_pairs()]
    for c, p, d in closure(max_depth):
        if direction in ("up", "both"):
            rows.append((c, p, "ont", d))
        if direction in ("down", "both"):
            rows.append((p, c, "ont", d))
    return spark.createDataFrame(rows, "term string, related string, kind string, depth int")


def values_sql(rows: list[tuple], names: str) -> str:
    """A table of constants for SQL."""
    def lit(x: object) -> str:
        return "'" + x.replace("'", "''") + "'" if isinstance(x, str) else "NULL" if x is None else f"CAST({x!r} AS DOUBLE)" if isinstance(x, float) else str(x)

    return f"(VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS t({names})"
