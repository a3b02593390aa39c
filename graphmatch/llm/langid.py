"""Language identification of spans: script ranges narrow the candidates, Viterbi over word scores finds the spans.

A word's score for a language is the sum of the log probabilities of its byte trigrams. The
best labelling of all words of a text, with a penalty for each change of language, is found
for all texts of a batch together, one word position a step.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import text as K

BUCKETS = 1 << 15
#: Scripts by ranges of code points, each with the language that stands for it when no labelled text has it.
SCRIPTS = [("el", 0x370, 0x3FF), ("ru", 0x400, 0x52F), ("hy", 0x530, 0x58F), ("he", 0x590, 0x5FF), ("ar", 0x600, 0x6FF), ("hi", 0x900, 0x97F), ("th", 0xE00, 0xE7F), ("ka", 0x10A0, 0x10FF), ("ja", 0x3040, 0x30FF), ("zh", 0x4E00, 0x9FFF), ("ko", 0xAC00, 0xD7AF)]
UNDETERMINED = "und"


def scripts_of_bytes(data: np.ndarray) -> np.ndarray:
    """For each byte: 0 no letter, 1 Latin, 2 and above a script of SCRIPTS (at a character's first byte)."""
    out = np.zeros(len(data), np.uint8)
    t = np.zeros(256, bool)
    t[65:91] = t[97:123] = True
    out[t[data]] = 1
    if len(data) < 2 or data.max() < 0xC3:
        return out
    two = np.flatnonzero((data[:-1] >= 0xC3) & (data[:-1] < 0xE0))
    code = ((data[two].astype(np.int32) & 0x1F) << 6) | (data[two + 1] & 0x3F)
    out[two] = np.where(code < 0x250, 1, 0)
    for n, (_, lo, hi) in enumerate(SCRIPTS):
        if hi < 0x800:
            out[two[(code >= lo) & (code <= hi)]] = n + 2
    three = np.flatnonzero((data >= 0xE0) & (data < 0xF0))
    three = three[three + 2 < len(data)]
    if len(three):
        code = ((data[three].astype(np.int32) & 0xF) << 12) | ((data[three + 1].astype(np.int32) & 0x3F) << 6) | (data[three + 2] & 0x3F)
        for n, (_, lo, hi) in enumerate(SCRIPTS):
            if lo >= 0x800:
                out[three[(code >= lo) & (code <= hi)]] = n + 2
    return out


def features(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Trigram buckets of all words, with one byte of margin on both sides, and the offsets of the words into them."""
    low = K.fold(data).astype(np.int64) + 1
    n = np.maximum(e - s, 0)
    foff = np.concatenate(([0], np.cumsum(n)))
    word = np.repeat(np.arange(len(s)), n)
    at = np.arange(foff[-1]) - foff[word] + s[word]
    before = np.where(at > s[word], low[np.maximum(at - 1, 0)], 0)
    after = np.where(at + 1 < e[word], low[np.minimum(at + 1, len(low) - 1)], 0)
    code = (before * 263 + low[at]) * 263 + after
    return ((code * 0x9E3779B1) >> 12) & (BUCKETS - 1), foff


def train(docs: DataFrame, *, sample_docs: int = 4000, smoothing: float = 0.5) -> tuple[list[str], np.ndarray]:
    """Languages and their log probabilities by trigram bucket, from labelled rows.

    The classifier is fitted on at most sample_docs labelled texts: those with the smallest hash of doc_id. Without a labelled
    row there are no languages, and all words are undetermined or of the language of their script.
    """
    labelled = docs.where("lang is not null and lang <> '' and doc_id is not null")
    ids = labelled.select("doc_id", F.xxhash64("doc_id").alias("h")).orderBy("h", "doc_id").limit(sample_docs).select("doc_id").distinct()
    sample = labelled.select("doc_id", "text", "lang").join(F.broadcast(ids), "doc_id", "left_semi")  # at most sample_docs ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for part in K.slices(batches):
            data, off = K.flat(part.column("text"))
            s, e, woff = K.spans(K.word_mask(data), off)
            f, foff = features(data, s, e)
            doc = np.repeat(np.searchsorted(woff, np.arange(len(s)), "right") - 1, np.diff(foff))
            langs = part.column("lang").to_pylist()
            names = sorted(set(langs))
            which = np.array([names.index(x) for x in langs])
            count = np.bincount(which[doc] * BUCKETS + f, minlength=len(names) * BUCKETS).reshape(len(names), BUCKETS)
            for k, x in enumerate(names):
                total[x] = total.get(x, 0) + count[k]
        for x, v in total.items():
            i = np.flatnonzero(v)
            yield pa.RecordBatch.from_arrays([pa.array([x] * len(i)), pa.array(i.astype(np.int32)), pa.array(v[i].astype(np.int64))], ["lang", "feature", "n"])

    rows = sample.mapInArrow(run, "lang string, feature int, n bigint").groupBy("lang", "feature").agg(F.sum("n").alias("n")).toPandas()
    langs = sorted(rows["lang"].unique())
    table = np.full((BUCKETS, len(langs)), smoothing)
    for k, x in enumerate(langs):
        own = rows[rows["lang"] == x]
        np.add.at(table[:, k], own["feature"].to_numpy(), own["n"].to_numpy())
    return langs, np.log(table / table.sum(0, keepdims=True)).astype(np.float32)


def word_scores(data: np.ndarray, s: np.ndarray, e: np.ndarray, model: tuple[list[str], np.ndarray], floor: float) -> tuple[list[str], np.ndarray]:
    """Languages and, by word, scores against the best language of the word; the script decides which can be."""
    langs, table = model
    f, foff = features(data, s, e)
    total = np.add.reduceat(table[f], foff[:-1], 0) if len(s) else np.zeros((0, len(langs)), np.float32)
    total = np.maximum(total - total.max(1, keepdims=True), floor) if len(langs) else total
    script = np.maximum.reduceat(scripts_of_bytes(data), s) if len(s) else np.zeros(0, np.uint8)
    # reduceat runs to the next word's start; what lies between words is no letter.
    total[script == 0] = 0
    extra = [SCRIPTS[k - 2][0] for k in np.unique(script[script > 1])]
    names = [*langs, *(x for x in dict.fromkeys(extra) if x not in langs)]
    out = np.full((len(s), len(names)), 2 * floor, np.float32)
    latin = script <= 1
    out[latin, : len(langs)] = total[latin]
    out[script == 0] = 0
    for k in np.unique(script[script > 1]):
        out[script == k, names.index(SCRIPTS[k - 2][0])] = 0
    return names, out


def viterbi(score: np.ndarray, woff: np.ndarray, penalty: float) -> np.ndarray:
    """The labelling of the words of each text with the best sum of scores less penalties for changes.

    At a tie a text stays in its language, and the earlier language of the list is taken.
    """
    n_lang = score.shape[1]
    size = np.diff(woff)
    order = np.argsort(-size, kind="stable")
    ordered, begin = size[order], woff[:-1][order]
    back = np.zeros((len(score), n_lang), np.int8 if n_lang < 128 else np.int32)
    out = np.zeros(len(score), np.int64)
    live = int(np.searchsorted(-ordered, 0))
    if not live or not n_lang:
        return out
    value = score[begin[:live]].copy()
    final = np.zeros((len(order), n_lang), np.float32)
    own = np.arange(n_lang)[None, :]
    alive = np.searchsorted(-ordered, -np.arange(1, ordered[0] + 1), "right")
    for t in range(1, int(ordered[0])):
        n = int(alive[t])
        if n < len(value):
            final[n : len(value)] = value[n:]
            value = value[:n]
        best = value.argmax(1)
        jump = value[np.arange(n), best][:, None] - penalty
        stay = value >= jump
        at = begin[:n] + t
        back[at] = np.where(stay, own, best[:, None])
        value = np.where(stay, value, jump) + score[at]
    final[: len(value)] = value
    label = final[:live].argmax(1)
    for t in range(int(ordered[0]) - 1, -1, -1):
        n = int(alive[t])
        at = begin[:n] + t
        out[at] = label[:n]
        if t:
            label[:n] = back[at, label[:n]]
    return out


def label_spans(docs: DataFrame, model: tuple[list[str], np.ndarray], *, penalty: float = 12.0, floor: float = -8.0) -> DataFrame:
    """Spans of one language: (doc_id, span, start_char, end_char, n_words, lang), in order, over whole texts.

    A text without a word (null and empty ones too) has one row with lang 'und' and no words. Words without
    letters go with their neighbours. A null doc_id stays null; repeated rows give repeated spans. Other
    columns are not read. No shuffle.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches, limit=4 << 20):  # a step of the Viterbi pass costs the same for few texts and for many
            data, off = K.flat(part.column("text"))
            s, e, woff = K.spans(K.word_mask(data), off)
            names, score = word_scores(data, s, e, model, floor)
            label = viterbi(score, woff, penalty) if names else np.zeros(len(s), np.int64)
            doc = np.searchsorted(woff, np.arange(len(s)), "right") - 1
            cut = K.broken(doc, label)
            a, b = cut[:-1], cut[1:]
            chars = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
            none = np.flatnonzero(np.diff(woff) == 0)
            if len(s):
                d, lang = doc[a], np.array([*names, UNDETERMINED], object)[label[a] if names else np.full(len(a), -1)]
                start, end = chars[s[a]] - chars[off[d]], chars[e[b - 1]] - chars[off[d]]
                span = np.arange(len(a)) - np.searchsorted(d, d)
            else:
                d = start = end = span = a = b = np.zeros(0, np.int64)
                lang = np.zeros(0, object)
            zero = np.zeros(len(none), np.int64)
            d = np.concatenate((d, none))
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").take(pa.array(d)), *(pa.array(np.concatenate((x, zero)).astype(np.int32)) for x in (span, start, end, b - a)), pa.array(np.concatenate((lang, np.full(len(none), UNDETERMINED, object))), pa.string())],
                ["doc_id", "span", "start_char", "end_char", "n_words", "lang"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, span int, start_char int, end_char int, n_words int, lang string")


def op10_language_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language spans of all documents."""
    docs = K.table(spark, sf_dir, "documents")
    return label_spans(docs, train(docs))
