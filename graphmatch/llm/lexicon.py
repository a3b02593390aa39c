"""Lexicon terms learned from labelled documents.

Features are whole words and open word beginnings, folded, with their accents.
A term is kept when it is in toxic texts far more often than in clean ones of its language, by a
likelihood ratio over texts; its weight is the share of toxic texts among all labelled texts that hold it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphmatch.llm import text as K

SHORTEST, LONGEST = 4, 8
WHOLE, OPEN = K.U64(0x5851F42D4C957F2D), K.U64(0x14057B7EF767814F)
MINIMA = 4
LABELLED = 8000


def features(s: np.ndarray, e: np.ndarray, low: np.ndarray, cls: np.ndarray, letters: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the features of words (folded bytes s to e), and the word of each: beginnings of SHORTEST to LONGEST letters that more follow, and whole words of three letters or more.

    Only words of letters that the automaton reads have any; accents count.
    """
    solid = np.flatnonzero((low & 0xC0) != 0x80)
    first = np.searchsorted(solid, s)
    size = np.searchsorted(solid, e) - first
    code = low[solid].astype(K.U64)
    wide = np.flatnonzero(low[solid] >= 0xC0)
    code[wide] = (code[wide] << K.U64(8)) | low[np.minimum(solid[wide] + 1, len(low) - 1)]
    bad = np.cumsum(np.append(0, cls > letters))
    live = np.flatnonzero((bad[e] == bad[s]) & (size >= 3)) if len(s) else np.zeros(0, np.int64)
    h = np.zeros(len(s), K.U64)
    keys, words = [], []
    k = 0
    while len(live):
        h[live] = h[live] * K.U64(K.BASE) + code[first[live] + k]
        k += 1
        over = live[size[live] == k]
        keys.append(K.mix(h[over] ^ WHOLE))
        words.append(over)
        live = live[size[live] > k]
        if SHORTEST <= k <= LONGEST:
            keys.append(K.mix(h[live] ^ OPEN))
            words.append(live)
    return (np.concatenate(keys), np.concatenate(words)) if keys else (np.zeros(0, K.U64), np.zeros(0, np.int64))


def labelled_texts(docs: DataFrame, labels: DataFrame, labelled: int) -> DataFrame:
    """(lang, text, toxic) of at most this many labelled documents, in the order of a hash of doc_id, one of each group of near copies.

    Texts that share the smallest hash of their word pairs under one of MINIMA hash functions count as copies.
    """
    asked = labels.where("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(labelled)
    lang = F.col("lang").cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    own = docs.where("text is not null").select("doc_id", lang.alias("lang"), "text").join(F.broadcast(asked), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            h, woff = K.word_hashes(part.column("text"))
            g, doc, _ = K.grams(h, woff, 2)
            cut = K.broken(doc)
            out = []
            for k in range(MINIMA):
                least = K.mix(K.mix(np.arange(len(woff) - 1, dtype=K.U64)) ^ np.append(h, K.U64(0))[np.minimum(woff[:-1], len(h))])
                if len(doc):
                    least[doc[cut[:-1]]] = np.minimum.reduceat(K.mix(g ^ K.U64(k * 0x9E3779B97F4A7C15 % (1 << 64))), cut[:-1])
                out.append(pa.array(K.signed(least)))
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in ("doc_id", "lang", "text", "toxic")), *out], ["doc_id", "lang", "text", "toxic", *(f"m{k}" for k in range(MINIMA))])

    rows = own.mapInArrow(run, "doc_id bigint, lang string, text string, toxic int, " + ", ".join(f"m{k} bigint" for k in range(MINIMA)))
    for k in range(MINIMA):
        rows = rows.withColumn("nth", F.row_number().over(Window.partitionBy(f"m{k}").orderBy("doc_id", "text"))).where("nth = 1")
    return K.checkpoint(rows.select("lang", "text", "toxic"))


def evidence(a: Column, b: Column, toxic: Column, clean: Column) -> Column:
    """The likelihood ratio (G squared) of a feature in a of the toxic and b of the clean texts."""
    n, got = toxic + clean, a + b
    total = F.lit(0.0)
    for x, row, column in ((a, toxic, got), (b, clean, got), (toxic - a, toxic, n - got), (clean - b, clean, n - got)):
        total = total + F.when(x > 0, x * F.log(x * n / (row * column))).otherwise(0.0)
    return 2 * total


def choose(found: list[tuple[str, bool, float, float]]) -> list[tuple[str, bool, float]]:
    """Of (term, open, evidence, weight) the terms with the most evidence that don't lie within each other; ties go to whole and longer ones."""
    kept: list[tuple[str, bool, float]] = []
    for term, is_open, _, weight in sorted(found, key=lambda x: (-round(x[2], 6), x[1], -len(x[0]), x[0])):
        if not any((o and term.startswith(t)) or (is_open and t.startswith(term)) or (t, o) == (term, is_open) for t, o, _ in kept):
            kept.append((term, is_open, weight))
    return kept


def mine(docs: DataFrame, labels: DataFrame, read: Callable, letters: int, *, labelled: int = LABELLED, least: float = 40.0, odds: float = 8.0, texts: int = 3, sure: float = 0.95, weak: float = 0.3) -> list[tuple[str, bool, float]]:
    """Terms (spelling, open, weight) learned from at most `labelled` labelled documents.

    A term has evidence of `least` or more and rates that differ by the factor `odds` in some language, and is in `texts` toxic
    texts or more. Its weight is its share of toxic texts over all languages, 1 from `sure` on; below `weak` it is
    dropped. Labels other than 0 and 1, null ids and null texts are left out; of several labels of a document the
    largest counts; without toxic and clean labels there are no terms. read gives the words of a column: starts, ends, offsets by
    text, folded bytes, classes.
    """
    sample = labelled_texts(docs, labels, labelled)
    totals = sample.groupBy(F.col("lang").alias("of")).agg(F.sum("toxic").alias("toxic"), F.sum(1 - F.col("toxic")).alias("clean"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            s, e, woff, low, cls = read(part.column("text"))
            key, word = features(s, e, low, cls, letters)
            doc = np.searchsorted(woff, word, "right") - 1
            order = np.lexsort((key, doc))
            key, doc = key[order], doc[order]
            one = K.broken(doc, key)[:-1] if len(key) else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([part.column("lang").take(pa.array(doc[one])), pa.array(K.signed(key[one])), part.column("toxic").take(pa.array(doc[one]))], ["lang", "key", "toxic"])

    counts = K.checkpoint(sample.mapInArrow(count, "lang string, key bigint, toxic int").groupBy("lang", "key").agg(F.sum("toxic").alias("a"), F.sum(1 - F.col("toxic")).alias("b")).where("a > 0"))
    a, b, toxic, clean = (F.col(c) for c in ("a", "b", "toxic", "clean"))
    rates = ((a + 0.5) / (toxic + 1)) >= odds * (b + 0.5) / (clean + 1)
    strong = {r["key"]: r["g"] for r in counts.join(F.broadcast(totals), counts["lang"].eqNullSafe(totals["of"])).where((clean > 0) & (a >= texts) & rates).withColumn("g", evidence(a, b, toxic, clean)).where(F.col("g") >= least).groupBy("key").agg(F.max("g").alias("g")).collect()}
    if not strong:
        return []
    wanted = np.sort(np.array(list(strong), np.int64))

    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            s, e, woff, low, cls = read(part.column("text"))
            key, word = features(s, e, low, cls, letters)
            key = K.signed(key)
            at = np.minimum(np.searchsorted(wanted, key), len(wanted) - 1)
            hit = np.flatnonzero(wanted[at] == key)
            doc = np.searchsorted(woff, word[hit], "right") - 1
            order = np.lexsort((key[hit], doc))
            hit, doc = hit[order], doc[order]
            one = K.broken(doc, key[hit])[:-1] if len(hit) else np.zeros(0, np.int64)
            hit, doc = hit[one], doc[one]
            names = [low[s[w] : e[w]].tobytes().decode("utf-8", "replace") for w in word[hit].tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(key[hit]), pa.array(names, pa.string()), part.column("toxic").take(pa.array(doc))], ["key", "word", "toxic"])

    # The features' words, and over all languages the texts that have them; a beginning is what its words share.
    rows = sample.mapInArrow(spell, "key bigint, word string, toxic int").groupBy("key").agg(F.min("word").alias("lo"), F.max("word").alias("hi"), F.sum("toxic").alias("a"), F.count("*").alias("n")).collect()
    out = []
    for r in rows:
        weight = r["a"] / r["n"]
        if weight < weak:
            continue
        whole = spelled(r["lo"], r["key"], True)
        term = r["lo"] if whole else next(r["lo"][:k] for k in range(SHORTEST, LONGEST + 1) if spelled(r["lo"][:k], r["key"], False))
        out.append((term, not whole, strong[r["key"]], 1.0 if weight >= sure else round(weight, 4)))
    return choose(out)


def spelled(word: str, key: int, whole: bool) -> bool:
    """Whether this is the key of the letters, as a whole word or as a beginning."""
    h = 0
    for c in word:
        h = (h * K.BASE + int.from_bytes(c.encode()[:2])) % (1 << 64)
    return int(K.signed(K.mix(np.array([h], K.U64) ^ (WHOLE if whole else OPEN)))[0]) == key
