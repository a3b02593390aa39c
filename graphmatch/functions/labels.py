"""The transformation library: how a label of the graph turns into what a user may type.

Each transformation on the graph's side is an expression over a normalised label that yields a key; it holds
for a query label when the key equals the normalised query label, and differs from the whole label (else
the identity holds already). Expressions are SQL text, so that they stay inside generated code.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STOPWORDS = ("of", "the", "and", "a", "in")

#: Feature numbers are bits of a signature; they are the same for all graphs, so that models travel.
FEATURES = {
    "identity": 0, "first_token": 1, "last_token": 2, "abbreviation": 3, "drop_last": 4, "bag_of_words": 5, "prefix": 6, "acronym": 7, "synonym": 8, "ontology": 9,
    "date_gap": 10, "date_abbrev": 11, "range": 12, "unit": 13, "edit": 14, "jaccard": 15, "type_identity": 20, "type_ontology": 21, "type_transformed": 22,
    "rel_identity": 30, "rel_transformed": 34, "hop1": 31, "hop2": 32, "hop3": 33, "implicit1": 40, "implicit2": 41, "implicit3": 42,
}

W0 = {
    "identity": 3.0, "abbreviation": 2.0, "unit": 1.8, "synonym": 1.6, "acronym": 1.2, "ontology": 1.1, "date_gap": 1.0, "date_abbrev": 0.9, "drop_last": 0.9, "last_token": 0.8, "range": 0.8,
    "prefix": 0.7, "first_token": 0.6, "edit": 0.6, "jaccard": 0.6, "bag_of_words": 0.5, "rel_identity": 1.0, "rel_transformed": 0.5, "hop1": 1.5, "hop2": 0.6, "hop3": 0.2, "type_identity": 1.0, "type_ontology": 0.5, "type_transformed": 0.4,
    "implicit1": 0.8, "implicit2": 0.4, "implicit3": 0.1,
}


@dataclass(frozen=True)
class Dialect:
    """How an engine writes what the transformations need."""

    name: str

    def norm(self, x: str) -> str:
        flags = ", 'g'" if self.name == "duckdb" else ""
        return f"trim(regexp_replace(lower({x}), '[^a-z0-9\\u00e0-\\u00ff]+', ' '{flags}))".replace("\\u00e0-\\u00ff", "à-ÿ")

    def tokens(self, n: str) -> str:
        return f"string_split({n}, ' ')" if self.name == "duckdb" else f"split({n}, ' ')"

    def size(self, a: str) -> str:
        return f"len({a})" if self.name == "duckdb" else f"size({a})"

    def at(self, a: str, i: int) -> str:
        return f"({a})[{i}]" if self.name == "duckdb" else f"element_at({a}, {i})"

    def but_last(self, a: str) -> str:
        return f"({a})[1:len({a})-1]" if self.name == "duckdb" else f"slice({a}, 1, greatest(size({a}) - 1, 0))"

    def each(self, a: str, body: str) -> str:
        return f"list_transform({a}, lambda x: {body})" if self.name == "duckdb" else f"transform({a}, x -> {body})"

    def where(self, a: str, body: str) -> str:
        return f"list_filter({a}, lambda x: {body})" if self.name == "duckdb" else f"filter({a}, x -> {body})"

    def join(self, a: str, sep: str) -> str:
        return f"array_to_string({a}, '{sep}')" if self.name == "duckdb" else f"array_join({a}, '{sep}')"


SPARK, DUCKDB = Dialect("spark"), Dialect("duckdb")


def first_token(d: Dialect, n: str) -> str:
    return d.at(d.tokens(n), 1)


def last_token(d: Dialect, n: str) -> str:
    return d.at(d.tokens(n), -1)


def abbreviation(d: Dialect, n: str) -> str:
    """Initials of all tokens but the last, then the last: "red plate" as "r plate"."""
    t = d.tokens(n)
    return f"concat({d.join(d.each(d.but_last(t), 'left(x, 1)'), ' ')}, ' ', {d.at(t, -1)})"


def drop_last(d: Dialect, n: str) -> str:
    return d.join(d.but_last(d.tokens(n)), " ")


def prefix(d: Dialect, n: str, length: int = 3) -> str:
    return f"left({n}, {length})"


def acronym(d: Dialect, n: str) -> str:
    words = ", ".join(f"'{w}'" for w in STOPWORDS)
    return d.join(d.each(d.where(d.tokens(n), f"x NOT IN ({words})"), "left(x, 1)"), "")


def bag_of_words(d: Dialect, n: str) -> str:
    """An array: each token is a key."""
    return f"list_distinct({d.tokens(n)})" if d.name == "duckdb" else f"array_distinct({d.tokens(n)})"


#: Transformations with one key for a label.
KEYED: dict[str, Callable[[Dialect, str], str]] = {"first_token": first_token, "last_token": last_token, "abbreviation": abbreviation, "drop_last": drop_last, "prefix": prefix, "acronym": acronym}


def norm(column: str | Column) -> Column:
    """Lower case, with all between letters and digits as single blanks."""
    c = F.col(column) if isinstance(column, str) else column
    return F.trim(F.regexp_replace(F.lower(c), "[^a-z0-9à-ÿ]+", " "))


def keys_of(labels: DataFrame, keep: list[str] | None = None, *, max_df: float | None = None) -> DataFrame:
    """(tf, key, and the columns of labels) for all string transformations of the column label; no key is empty.

    max_df leaves out the words of more than this share of the labels from the bag of words; the count is over all labels.
    """
    n = labels.withColumn("__n", norm("label")).where("__n <> ''")
    cols = labels.columns
    wanted = keep or ["identity", *KEYED, "bag_of_words"]
    structs = [F.struct(F.lit(FEATURES[k]).alias("tf"), F.expr(f(SPARK, "__n")).alias("key")) for k, f in KEYED.items() if k in wanted]
    if "identity" in wanted:
        structs.append(F.struct(F.lit(FEATURES["identity"]).alias("tf"), F.col("__n").alias("key")))
    # One pass: all keys of a label are made in one row and then spread, without a shuffle.
    every = F.array(*structs) if structs else F.array().cast("array<struct<tf:int,key:string>>")
    if "bag_of_words" in wanted:
        words = F.transform(F.expr(bag_of_words(SPARK, "__n")), lambda x: F.struct(F.lit(FEATURES["bag_of_words"]).alias("tf"), x.alias("key")))
        every = F.concat(every, words)
    out = n.select(*cols, "__n", F.inline(every)).where(f"key <> '' and (tf = {FEATURES['identity']} or key <> __n)").drop("__n")
    if max_df is not None and "bag_of_words" in wanted:
        common = out.where(f"tf = {FEATURES['bag_of_words']}").groupBy("key").count().where(F.col("count") > max_df * labels.count()).select("key", F.lit(FEATURES["bag_of_words"]).alias("tf"))
        out = out.join(common, ["key", "tf"], "left_anti")
    return out.select("tf", "key", *cols)


def name_matches(d: Dialect, name: str, want: str) -> str:
    """Whether a transformation but the identity leads from a normalised name, of a relation or a type, to what a query says."""
    ways = [f"{f(d, name)} = {want}" for f in KEYED.values()]
    inside = f"list_contains({bag_of_words(d, name)}, {want})" if d.name == "duckdb" else f"array_contains({bag_of_words(d, name)}, {want})"
    return f"({name} <> {want} AND {want} <> '' AND ({' OR '.join([*ways, inside])}))"


PLUGINS: dict[str, Callable[[Column, Column], Column]] = {}
#: Real-valued features: a number in [0, 1] for a pair of labels, and the least value that counts.
REALS: dict[str, tuple[Callable[[Column, Column], Column], float]] = {}


def register_transformation(name: str, predicate: Callable[[Column, Column], Column], weight: float) -> int:
    """Adds a transformation on pairs of labels, (query label, graph label) to a boolean column; returns its feature number."""
    number = new_feature(name, weight)
    PLUGINS[name] = predicate
    return number


def register_real(name: str, value: Callable[[Column, Column], Column], weight: float, least: float) -> int:
    """Adds a real-valued feature, (query label, graph label) to a number in [0, 1]; it counts weight * value from least on."""
    number = new_feature(name, weight)
    REALS[name] = (value, least)
    return number


def new_feature(name: str, weight: float) -> int:
    if name in FEATURES:
        raise ValueError(f"transformation {name} exists")
    number = max([49, *FEATURES.values()]) + 1
    if number > 62:
        raise ValueError("a signature has room for 62 features")
    FEATURES[name], W0[name] = number, weight
    return number


def edit_similarity(query: Column, label: Column, tau: int = 2) -> Column:
    """Edit distance of at most tau, blocked by length."""
    return (F.abs(F.length(query) - F.length(label)) <= tau) & (F.levenshtein(query, label, tau) >= 0) & (query != label)


def jaccard(query: Column, label: Column) -> Column:
    """Jaccard similarity of the word sets."""
    a, b = F.array_distinct(F.split(query, " ")), F.array_distinct(F.split(label, " "))
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two vectors, as a real-valued feature."""
    def dot(x: Column, y: Column) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


PLUGINS["edit"] = edit_similarity
PLUGINS["jaccard"] = lambda query, label: (jaccard(query, label) >= 0.5) & (query != label)
