"""Candidates of query nodes, by the indexes or by a scan, and their signatures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphmatch.functions.labels import FEATURES, KEYED, PLUGINS, REALS, SPARK, W0, bag_of_words, norm
from graphmatch.operators.index import Indexes
from graphmatch.query import Batch, date_ranges, number_ranges, plain, related, string_keys, type_like
from graphmatch.sources.ingest import SHIFT, TYPES, Graph


MAX_LITERALS, MAX_RANGES = 1000, 128


def lookup(batch: Batch, indexes: Indexes, library: list[str] | None = None, words: str = "whole", siblings: bool = False) -> DataFrame:
    """(query_id, qv, node_id, feature): one row for each transformation and attribute that holds. Query keys are broadcast:
    they are a few dozen for each query node, whatever the graph's size.

    words: "whole" takes a query label as one word of a bag, "any" takes each of its words, and "all" asks that a node has all
    of them. siblings adds terms beside in the hierarchy.
    """
    if words not in ("whole", "any", "all"):
        raise ValueError(f"unknown mode of words {words}")
    spark = indexes.postings.sparkSession
    keys = batch.keys(spark, library, words="any" if words == "any" else "whole", siblings=siblings)
    strings = hits(indexes, keys, [k[0] for q in batch.queries.values() for n in q.nodes for k in string_keys(n.label, library=library, words=words, siblings=siblings)])
    out = strings.select("query_id", "qv", "node_id", "feature")
    bag = FEATURES["bag_of_words"]
    parts = [(i, n.qv, t, bag, len(set(ts))) for i, q in batch.queries.items() for n in q.nodes for ts in [plain(n.label).split(" ")] if len(set(ts)) > 1 for t in dict.fromkeys(ts)]
    if words == "all" and parts and (library is None or "bag_of_words" in library):
        every = hits(indexes, spark.createDataFrame(parts, "query_id int, qv int, key string, tf int, need int"), [p[2] for p in parts])
        whole = every.groupBy("query_id", "qv", "node_id").agg(F.countDistinct("key").alias("n"), F.first("need").alias("need")).where("n = need")
        out = out.unionByName(whole.select("query_id", "qv", "node_id", F.lit(bag).alias("feature")))
    own = None if library is None else {FEATURES[t] for t in library}
    ranges = [r for q in batch.queries.values() for n in q.nodes for r in number_ranges(n.label) if own is None or r[3] in own]
    if ranges:
        # The batch's ranges as literals reach the scan, which skips what the sorted files don't have of them.
        near = within("nval", sorted({(r[0], r[1]) for r in ranges}))
        out = out.unionByName(indexes.numbers.where(near).alias("n").join(F.broadcast(batch.numbers(spark, library)).alias("r"), F.expr("n.nval >= r.low AND n.nval <= r.high AND (r.unit = '' OR r.unit = n.unit)")).select("query_id", "qv", "node_id", "feature"))
    days = [r for q in batch.queries.values() for n in q.nodes for r in date_ranges(n.label, q.as_of) if own is None or r[2] in own]
    if days:
        near = within("tval", sorted({(r[0], r[1]) for r in days}))
        out = out.unionByName(indexes.dates.where(near).alias("d").join(F.broadcast(batch.dates(spark, library)).alias("r"), F.expr("d.tval >= r.first AND d.tval <= r.last")).select("query_id", "qv", "node_id", "feature"))
    return out


def within(column: str, ranges: list[tuple]) -> Column:
    """Whether a column lies in one of the ranges; ranges that overlap are merged, and neighbours are joined so that MAX_RANGES are left at most.

    What the wider ranges let through is left to the join.
    """
    merged: list[list] = []
    for lo, hi in sorted(ranges):
        if merged and lo <= merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], hi)
        else:
            merged.append([lo, hi])
    step = -(-len(merged) // MAX_RANGES)
    merged = [[merged[i][0], merged[min(i + step, len(merged)) - 1][1]] for i in range(0, len(merged), step)]
    tests = [F.col(column).between(lo, hi) for lo, hi in merged]
    while len(tests) > 1:  # a flat tree
        tests = [reduce(lambda a, b: a | b, tests[i : i + 2]) for i in range(0, len(tests), 2)]
    return tests[0]


def hits(indexes: Indexes, keys: DataFrame, wanted: list[str]) -> DataFrame:
    """The postings of keys (key, tf, ...): a filter that the scan of a written index takes skips row groups by their key ranges and
    bloom filters; of more than MAX_LITERALS keys it has ranges between neighbours.
    """
    distinct = sorted(set(wanted))
    if not distinct:
        postings = indexes.postings.where("false")
    elif len(distinct) <= MAX_LITERALS:
        postings = indexes.postings.where(F.col("key").isin(distinct))
    else:
        postings = indexes.postings.where(within("key", [(k, k) for k in distinct]))
    return postings.join(F.broadcast(keys), ["key", "tf"])


def plugged(batch: Batch, nodes: DataFrame, plugins: list[str]) -> DataFrame:
    """(query_id, qv, node_id, feature, value) of transformations that are predicates or numbers on pairs of labels.

    Each distinct label is compared with the batch's labels, which are broadcast: one scan of the labels, and a join with the
    nodes that have the few that count. value is 1 for predicates.
    """
    spark = nodes.sparkSession
    rows = [(i, n.qv, plain(n.label)) for i, q in batch.queries.items() for n in q.nodes]
    q = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, qn string"))
    own = nodes.where("label is not null").select("node_id", norm("label").alias("gn")).where("gn <> ''")
    both = own.select("gn").distinct().crossJoin(q)
    out = None
    for name in plugins:
        if name in PLUGINS:
            hit = both.where(PLUGINS[name](F.col("qn"), F.col("gn"))).withColumn("value", F.lit(1.0))
        elif name in REALS:
            value, least = REALS[name]
            hit = both.withColumn("value", value(F.col("qn"), F.col("gn")).cast("double")).where(F.col("value") >= least)
        else:
            raise ValueError(f"unknown transformation {name}")
        hit = hit.join(own, "gn").select("query_id", "qv", "node_id", F.lit(FEATURES[name]).alias("feature"), "value")
        out = hit if out is None else out.unionByName(hit)
    return out


def scan(batch: Batch, graph: Graph, plugins: list[str] | None = None) -> DataFrame:
    """The same without an index: each label is transformed and compared with each query label, in a nested loop."""
    spark = graph.nodes.sparkSession
    rows = [(i, n.qv, plain(n.label), [{"key": k, "tf": t, "feature": f} for k, t, f in string_keys(n.label)]) for i, q in batch.queries.items() for n in q.nodes]
    q = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, qn string, wants array<struct<key:string,tf:int,feature:int>>"))
    g = graph.nodes.where("label is not null").select("node_id", norm("label").alias("gn")).where("gn <> ''")
    own = {FEATURES["identity"]: "gn", **{FEATURES[k]: f(SPARK, "gn") for k, f in KEYED.items()}}
    tests = [f"(w.tf = {b} AND w.key = {e}{'' if b == FEATURES['identity'] else ' AND w.key <> gn'})" for b, e in own.items()]
    tests.append(f"(w.tf = {FEATURES['bag_of_words']} AND array_contains({bag_of_words(SPARK, 'gn')}, w.key) AND w.key <> gn)")
    both = g.crossJoin(q)
    hits = both.select("query_id", "qv", "node_id", F.explode(F.expr(f"filter(wants, w -> {' OR '.join(tests)})")).alias("w"))
    out = hits.select("query_id", "qv", "node_id", "w.feature").where("true")
    idx = Indexes(spark.createDataFrame([], "key string, tf int, node_id bigint"), graph.attrs.where("nval is not null").select("node_id", "attr", "nval", "unit"), graph.attrs.where("tval is not null").select("node_id", "attr", "tval"), graph.nodes)
    out = out.unionByName(lookup(batch, idx))
    for name in plugins or []:
        hit = both.where(PLUGINS[name](F.col("qn"), F.col("gn")))
        out = out.unionByName(hit.select("query_id", "qv", "node_id", F.lit(FEATURES[name]).alias("feature")))
    return out


def weight_sum(sig: Column, weights: dict[str, float], names: list[str] | None = None) -> Column:
    """The weights of all features in a signature, as one expression."""
    parts = [F.lit(float(weights.get(f, 0.0))) * F.shiftright(sig, b).bitwiseAND(F.lit(1)) for f, b in FEATURES.items() if (names is None or f in names) and b < 63 and weights.get(f, 0.0) and f not in REALS]
    return F.round(reduce(lambda a, b: a + b, parts), 9) if parts else F.lit(0.0)


def node_weight(cands: DataFrame, weights: dict[str, float]) -> Column:
    """The weight of a candidate: of its signature, and of its real-valued features (reals, by feature number) by their values."""
    total = weight_sum(F.col("sig"), weights)
    if "reals" in cands.columns:
        for f in REALS:
            if weights.get(f):
                total = total + F.coalesce(F.col("reals")[FEATURES[f]], F.lit(0.0)) * float(weights[f])
    return F.round(total, 9)


def signatures(raw: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """(query_id, qv, node_id, sig, f): all transformations that hold as bits, and the sum of their weights; one shuffle with partial aggregation.

    Where raw has values of real-valued features, reals has the largest of each by its number.
    """
    rows = [F.expr("bit_or(shiftleft(1L, feature))").alias("sig")]
    real = [f for f in REALS if "value" in raw.columns]
    rows += [F.max(F.when(F.col("feature") == FEATURES[f], F.col("value"))).alias(f"r{FEATURES[f]}") for f in real]
    bits = raw.groupBy("query_id", "qv", "node_id").agg(*rows)
    if real:
        each = F.create_map(*[x for f in real for x in (F.lit(FEATURES[f]), F.col(f"r{FEATURES[f]}"))])
        bits = bits.select("query_id", "qv", "node_id", "sig", each.alias("reals"))
    return bits.withColumn("f", node_weight(bits, weights or W0))


def typed(cands: DataFrame, batch: Batch, nodes: DataFrame, weights: dict[str, float] | None = None, mode: str = "filter") -> DataFrame:
    """Candidates with type features, where a query node names a type; filter keeps only those with one."""
    if mode not in ("filter", "feature"):
        raise ValueError(f"unknown type mode {mode}")
    spark = cands.sparkSession
    rows = []
    for i, q in batch.queries.items():
        for n in q.nodes:
            if n.ntype:
                rows.append((i, n.qv, n.ntype, FEATURES["type_identity"]))
                rows += [(i, n.qv, t, FEATURES["type_transformed"]) for t in TYPES if type_like(t, n.ntype)]
                rows += [(i, n.qv, r, FEATURES["type_ontology"]) for r in related(n.ntype)]
            else:
                rows.append((i, n.qv, None, None))
    want = F.broadcast(spark.createDataFrame(rows, "query_id int, qv int, want string, tbit int"))
    if not any(r[2] for r in rows):
        return cands
    # Types follow from ids, so that no join with the nodes is needed.
    names = F.create_map(*[x for t, c in TYPES.items() for x in (F.lit(c), F.lit(t))])
    own = cands.withColumn("ntype", names[F.floor(F.col("node_id") / F.lit(SHIFT)).cast("int")])
    j = own.join(want, ["query_id", "qv"])
    kept = [F.first(c).alias(c) for c in cands.columns if c == "reals"]
    free = j.where("want is null").select("query_id", "qv", "node_id", "sig", *(c for c in cands.columns if c == "reals"))
    hit = j.where("want = ntype").groupBy("query_id", "qv", "node_id").agg(F.expr("bit_or(sig | shiftleft(1L, tbit))").alias("sig"), *kept)
    out = free.unionByName(hit)
    if mode == "feature":
        missed = j.where("want is not null").groupBy("query_id", "qv", "node_id").agg(F.first("sig").alias("sig"), F.max(F.col("want") == F.col("ntype")).alias("ok"), *kept).where("not ok").drop("ok")
        out = out.unionByName(missed)
    return out.withColumn("f", node_weight(out, weights or W0))
