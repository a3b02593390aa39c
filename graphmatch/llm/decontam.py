"""Benchmark decontamination by latent semantic retrieval.

Passages are windows of consecutive segments of the documents. TF-IDF weights come from counts over
all passages. The matrix has a column for each term of the benchmark and for each term that keeps
company with it: words that occur mostly in passages like an item, as synonyms in its paraphrases do;
rows are normed over all their terms. A randomised singular value decomposition of this matrix,
with the benchmark's own passages as further rows, gives the latent space; passages whose cosine with
an item is high are compared with it by their longest common subsequence, for the whole item
and for its answer.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from copy import copy

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import text as K

NORM_BITS = 16
SEGMENT = 16
MAX_TERMS = 200_000
LEAST, DENSE = 0.3, 0.01
LIKE = 0.35
KEPT, MOST, OVER, OWN_MASS = 0.4, 0.9, 64, 0.1


class Benchmark:
    """The items as word hashes, and the vocabulary (ascending hashes) of all of them."""

    def widened(self, words: np.ndarray) -> Benchmark:
        """The same items over a vocabulary with further words."""
        out = copy(self)
        out.vocabulary = np.union1d(self.vocabulary, words)
        return out

    def __init__(self, rows: list[tuple[int, str]]):
        self.ids = [r[0] for r in rows]
        column = pa.array([r[1] for r in rows], pa.string())
        h, woff = K.word_hashes(column)
        self.words = [h[a:b] for a, b in zip(woff[:-1], woff[1:], strict=True)]
        self.vocabulary = np.unique(h)
        self.answers = [len(w) - answer_words(r[1], len(w)) for r, w in zip(rows, self.words, strict=True)]


def answer_words(text: str, n: int) -> int:
    """How many words at the end of an item are its answer: its last sentence, and a third of the item at least."""
    last = [x for x in re.split(r"[.!?\n]+", text) if re.search(r"\w", x)]
    return min(n, max(-(-n // 3), len(re.findall(r"\w+", last[-1])) if last else 0))


def segments(woff: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Segments of SEGMENT words, the last of a text shorter: offsets of the words, and the text of each."""
    n = np.diff(woff)
    count = -(-n // SEGMENT)
    doc = np.repeat(np.arange(len(n)), count)
    k = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
    return np.append(woff[doc] + k * SEGMENT, woff[-1]), doc


def segment_of(soff: np.ndarray, i: np.ndarray) -> np.ndarray:
    """The segments that the words i lie in."""
    return np.repeat(np.arange(len(soff) - 1), np.diff(soff))[i]


def term_filter(vocabulary: np.ndarray) -> np.ndarray:
    """By the first 20 bits of a hash 1 more than the number of the first term that begins with them; 0 where none does."""
    t = np.zeros(1 << 20, np.int32)
    t[(vocabulary[::-1] >> K.U64(44)).astype(np.int64)] = np.arange(len(vocabulary), 0, -1)
    return t


def benchmark_terms(h: np.ndarray, vocabulary: np.ndarray, seen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of the words that are in the vocabulary, and their numbers there."""
    j = seen[(h >> K.U64(44)).view(np.int64)]
    i = np.flatnonzero(j)
    j = j[i].astype(np.int64) - 1
    own = h[i]
    # Terms that begin alike follow each other.
    left = np.flatnonzero(vocabulary[j] < own)
    while len(left):
        j[left] = np.minimum(j[left] + 1, len(vocabulary) - 1)
        left = left[(vocabulary[j[left]] < own[left]) & (j[left] < len(vocabulary) - 1)]
    ok = vocabulary[j] == own if len(vocabulary) else np.zeros(0, bool)
    return i[ok], j[ok]


def statistics(docs: DataFrame, bench: Benchmark) -> tuple[np.ndarray, np.ndarray, int]:
    """Over all segments: frequencies of the benchmark's terms, of 2**NORM_BITS buckets of all terms, and the number of segments."""
    vocabulary = bench.vocabulary

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = term_filter(vocabulary)
        terms, buckets, n = np.zeros(len(vocabulary), np.int64), np.zeros(1 << NORM_BITS, np.int64), 0
        for part in K.slices(batches):
            h, woff = K.word_hashes(part.column("text"))
            soff, _ = segments(woff)
            i, j = benchmark_terms(h, vocabulary, seen)
            seg = segment_of(soff, i)
            terms += np.bincount(np.unique(seg * len(vocabulary) + j) % len(vocabulary), minlength=len(vocabulary))
            buckets += np.bincount((h >> K.U64(64 - NORM_BITS)).astype(np.int64), minlength=1 << NORM_BITS)
            n += len(soff) - 1
        yield pa.RecordBatch.from_arrays([pa.array([terms.tobytes()], pa.binary()), pa.array([buckets.tobytes()], pa.binary()), pa.array([n])], ["terms", "buckets", "n"])

    total = [np.zeros(len(vocabulary), np.int64), np.zeros(1 << NORM_BITS, np.int64), 0]
    for r in tree_sum(docs.select("text").mapInArrow(count, "terms binary, buckets binary, n bigint"), {"terms": np.int64, "buckets": np.int64}, "bigint"):
        total[0] += np.frombuffer(r["terms"], np.int64)
        total[1] += np.frombuffer(r["buckets"], np.int64)
        total[2] += r["n"]
    return total[0], total[1], total[2]


FAN = 8


def tree_sum(parts: DataFrame, arrays: dict[str, type], n_type: str) -> list:
    """One row with the sums of the partial arrays and of n; none for no parts.

    Sums go up a tree: from as many tasks as the session has shuffle partitions to an eighth of them at each level, so that no
    task adds up more than its share and the driver gets one row.
    """
    names = [*arrays, "n"]

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict = {}
        for b in batches:
            for k in range(b.num_rows):
                for a, kind in arrays.items():
                    v = np.frombuffer(b.column(a)[k].as_buffer(), kind)
                    if a in total:
                        total[a] += v
                    else:
                        total[a] = v.copy()
                total["n"] = total.get("n", 0) + b.column("n")[k].as_py()
        if total:
            yield pa.RecordBatch.from_arrays([*(pa.array([total[a].tobytes()], pa.binary()) for a in arrays), pa.array([total["n"]])], names)

    schema = ", ".join(f"{a} binary" for a in arrays) + f", n {n_type}"
    level = int(parts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while level > 1:
        parts = parts.repartition(level).mapInArrow(add, schema)
        level = -(-level // FAN)
    return parts.repartition(1).mapInArrow(add, schema).collect()


class Weights:
    """IDF by benchmark term and by bucket; terms in more than max_share of the segments have none."""

    def __init__(self, terms: np.ndarray, buckets: np.ndarray, n: int, max_share: float):
        self.n, self.max_share = n, max_share
        self.idf = np.log1p(n / np.maximum(terms, 1)).astype(np.float32)
        self.idf[terms > max_share * n] = 0
        b = np.log1p(n / np.maximum(buckets, 1)).astype(np.float32)
        b[buckets > max_share * n] = 0
        self.norm2 = b * b


def company(docs: DataFrame, bench: Benchmark, weights: Weights, *, alike: float = 0.25, least: int = 5, share: float = 0.2, extra: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """Terms outside of the benchmark in segments whose cosine with an item reaches `alike`: hashes, ascending, and in how many such segments.

    Over all segments; terms of fewer than `least` such segments are left out, and those with less than `share` of their occurrences,
    in the slices of texts where they are in such segments, inside them. Of more than `extra` terms, which is a
    dimension of the model, those with the most are taken.
    """
    rows_b = item_rows(bench, weights.idf)
    term, item = np.nonzero(rows_b.T)
    off, value = np.searchsorted(term, np.arange(len(bench.vocabulary) + 1)), rows_b.T[term, item].astype(np.float64)
    vocabulary, idf, norm2 = bench.vocabulary, weights.idf, weights.norm2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = term_filter(vocabulary)
        held, counts, around = [np.zeros(0, K.U64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for part in K.slices(batches):
            h, woff = K.word_hashes(part.column("text"))
            soff, _ = segments(woff)
            if len(soff) < 2:
                continue
            i, j = benchmark_terms(h, vocabulary, seen)
            key, dot = products_with(i, j, soff, off, item, value, idf)
            seg = key % max(1, len(soff) - 1)
            mass = segment_mass(h, soff, norm2)
            near = np.unique(seg[dot >= alike * np.sqrt(np.maximum(mass[seg], 1e-9))])
            if not len(near):
                continue
            size = soff[near + 1] - soff[near]
            at = np.repeat(soff[near] - np.cumsum(size) + size, size) + np.arange(size.sum())
            owner = np.repeat(np.arange(len(near)), size)
            other = norm2[(h[at] >> K.U64(64 - NORM_BITS)).astype(np.int64)] > 0
            other[np.isin(at, i)] = False
            w, o = h[at[other]], owner[other]
            if not len(w):
                continue
            order = np.lexsort((w, o))
            words, n = np.unique(w[order][K.broken(o[order], w[order])[:-1]], return_counts=True)
            # How often the words occur in these texts at all.
            place = np.minimum(np.searchsorted(words, h), len(words) - 1)
            held.append(words)
            counts.append(n)
            around.append(np.bincount(place[words[place] == h], minlength=len(words)))
        words, place = np.unique(np.concatenate(held), return_inverse=True)
        n = np.bincount(place, np.concatenate(counts), minlength=len(words)).astype(np.int64)
        often = np.bincount(place, np.concatenate(around), minlength=len(words)).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(K.signed(words)), pa.array(n), pa.array(often)], ["word", "n", "often"])

    counts = docs.select("text").mapInArrow(run, "word bigint, n bigint, often bigint").groupBy("word").agg(F.sum("n").alias("n"), F.sum("often").alias("often")).where((F.col("n") >= least) & (F.col("n") >= share * F.col("often")))
    found = counts.orderBy(F.desc("n"), "word").limit(extra).collect()
    words = np.array([r["word"] for r in found], np.int64).view(K.U64)
    order = np.argsort(words)
    return words[order], np.array([r["n"] for r in found], np.int64)[order]


def products_with(i: np.ndarray, j: np.ndarray, soff: np.ndarray, near_off: np.ndarray, near_item: np.ndarray, near_value: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Inner products of the segments with the items, where they are not zero: item * segments + segment, and the value."""
    count = near_off[j + 1] - near_off[j]
    at = np.repeat(near_off[j] - np.cumsum(count) + count, count) + np.arange(count.sum())
    seg = np.repeat(segment_of(soff, i), count)
    return summed(near_item[at] * (len(soff) - 1) + seg, np.repeat(idf[j].astype(np.float64), count) * near_value[at])


def sketch(docs: DataFrame, bench: Benchmark, weights: Weights, rank: int | None, seed: int = 7, extra: tuple | None = None, share: float = 0.2) -> np.ndarray:
    """The leading right singular vectors (terms by rank) of the passage matrix.

    One pass gives Y = (A'A + B'B) W for a random W of OVER more columns than the items or the rank, from which they follow. The benchmark's own rows B have OWN_MASS times the mass of the corpus's rows. extra (which terms are from outside of the
    benchmark, and in how many segments like an item they are) have their frequencies counted in the same pass: those of which
    less than share is in such segments are dropped, and the others get their weights after it.
    """
    vocabulary, idf, norm2 = bench.vocabulary, weights.idf, weights.norm2
    width = min((rank or len(bench.ids)) + OVER, len(vocabulary))
    omega = np.random.default_rng(seed).standard_normal((len(vocabulary), width)).astype(np.float32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = term_filter(vocabulary)
        keys, sums, mass = [np.zeros(0, np.int64)], [np.zeros(0)], 0.0
        often = np.zeros(len(vocabulary), np.int64)
        held = 0
        for part in K.slices(batches):
            h, woff = K.word_hashes(part.column("text"))
            soff, _ = segments(woff)
            row, col, val = matrix(h, soff, vocabulary, seen, idf, norm2)
            mass += float((val * val).sum())
            often += np.bincount(col, minlength=len(vocabulary))
            k, v = products(row, col, val, len(vocabulary))
            keys.append(k)
            sums.append(v)
            held += len(k)
            if held > 4_000_000:
                keys, sums = ([x] for x in summed(np.concatenate(keys), np.concatenate(sums)))
                held = len(keys[0])
        k, v = summed(np.concatenate(keys), np.concatenate(sums))
        y = np.zeros((len(vocabulary), width), np.float32)
        i, j = k // len(vocabulary), k % len(vocabulary)
        # Blocks of rows that are dense enough are multiplied as matrices, others entry by entry.
        size = max(1, (1 << 24) // len(vocabulary))
        for r in range(0, len(vocabulary), size):
            lo, hi = np.searchsorted(i, (r, r + size))
            n_rows = min(size, len(vocabulary) - r)
            if hi - lo > DENSE * n_rows * len(vocabulary):
                block = np.zeros((n_rows, len(vocabulary)), np.float32)
                block[i[lo:hi] - r, j[lo:hi]] = v[lo:hi]
                y[r : r + n_rows] += block @ omega
                continue
            for at in range(lo, hi, 65536):
                to = min(at + 65536, hi)
                c = K.broken(i[at:to])
                y[i[at:to][c[:-1]]] += np.add.reduceat(omega[j[at:to]] * v[at:to, None].astype(np.float32), c[:-1], 0)
        yield pa.RecordBatch.from_arrays([pa.array([y.tobytes()], pa.binary()), pa.array([often.tobytes()], pa.binary()), pa.array([mass])], ["y", "often", "n"])

    y, mass, often = np.zeros((len(vocabulary), width), np.float64), 0.0, np.zeros(len(vocabulary), np.int64)
    rows = docs.select("text").mapInArrow(run, "y binary, often binary, n double")
    for r in tree_sum(rows, {"y": np.float32, "often": np.int64}, "double"):
        y += np.frombuffer(r["y"], np.float32).reshape(y.shape)
        often += np.frombuffer(r["often"], np.int64)
        mass += r["n"]
    if extra is not None and len(extra[0]):
        at, alike = extra
        good = (alike >= share * np.maximum(often[at], 1)) & (often[at] <= weights.max_share * weights.n)
        weights.idf[at] = np.where(good, np.log1p(weights.n / np.maximum(often[at], 1)), 0)
        y[at] *= weights.idf[at][:, None]
        idf = weights.idf
        # Columns that get their weights only now were multiplied by what stands for a test matrix without them.
        omega[at] = np.where(good[:, None], omega[at] / np.maximum(weights.idf[at], 1e-9)[:, None], 0)
    b = item_rows(bench, idf).astype(np.float64)
    own = float((b * b).sum())
    y += (OWN_MASS * max(mass, 1.0) / max(own, 1e-9)) * (b.T @ (b @ omega))
    return leading(y, omega.astype(np.float64), b, rank)


def leading(y: np.ndarray, omega: np.ndarray, b: np.ndarray, rank: int | None) -> np.ndarray:
    """The leading singular vectors from Y = G W, without another pass over the passages (G is about Y (W'Y)^-1 Y').

    Without a given rank it is the least that keeps KEPT of the squared length of MOST of the items; small ranks bring words that keep
    the same company together, and the items that would be lost are added to the basis.
    """
    c = omega.T @ y
    value, vector = np.linalg.eigh((c + c.T) / 2)
    some = value > 1e-7 * max(float(value.max(initial=0)), 1e-30)
    u, _, _ = np.linalg.svd(y @ (vector[:, some] / np.sqrt(value[some])), full_matrices=False)
    some = np.flatnonzero((b != 0).any(1))
    part = np.cumsum((b[some] @ u) ** 2, 1)
    if rank is None:
        share = (part >= KEPT).mean(0) if len(some) else np.ones(u.shape[1])
        rank = int(np.argmax(share >= MOST)) + 1 if (share >= MOST).any() else u.shape[1]
    u = u[:, :rank]
    # What is left of the items that lost more becomes a direction of its own.
    lost = b[some[part[:, min(rank, part.shape[1]) - 1] < KEPT]] if len(some) else b[:0]
    rest = lost - (lost @ u) @ u.T
    if len(rest):
        own, _ = np.linalg.qr(rest.T)
        u = np.concatenate((u, own), 1)
    return np.ascontiguousarray(u).astype(np.float32)


def products(row: np.ndarray, col: np.ndarray, val: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The entries (i * n + j, sum) of A'A of some rows of the matrix, from the pairs of entries in a row."""
    cut = K.broken(row)
    size = np.diff(cut)
    reps = np.repeat(size, size)
    left = np.repeat(np.arange(len(row)), reps)
    first = np.repeat(np.repeat(cut[:-1], size), reps)
    right = first + np.arange(len(left)) - np.repeat(np.cumsum(reps) - reps, reps)
    return summed(col[left] * n + col[right], (val[left] * val[right]).astype(np.float64))


def summed(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, with the sums of their values."""
    if not len(keys):
        return keys, values
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    cut = K.broken(keys)[:-1]
    return keys[cut], np.add.reduceat(values[order], cut)


def matrix(h: np.ndarray, soff: np.ndarray, vocabulary: np.ndarray, seen: np.ndarray, idf: np.ndarray, norm2: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries (segment, term, value) of the TF-IDF matrix, rows in order, each row of unit norm over all its terms."""
    i, j = benchmark_terms(h, vocabulary, seen)
    ok = idf[j] > 0
    i, j = i[ok], j[ok]
    row = segment_of(soff, i)
    norms = np.sqrt(segment_mass(h, soff, norm2))
    return row, j, idf[j] / np.maximum(norms[row], 1e-6)


def segment_mass(h: np.ndarray, soff: np.ndarray, norm2: np.ndarray) -> np.ndarray:
    """The squared TF-IDF norm of each segment over all its terms."""
    if len(soff) < 2:
        return np.zeros(0, np.float32)
    return np.add.reduceat(norm2[(h >> K.U64(64 - NORM_BITS)).astype(np.int64)], soff[:-1])


def item_rows(bench: Benchmark, idf: np.ndarray) -> np.ndarray:
    """The benchmark's TF-IDF rows, of unit norm; an item of common words only keeps a zero row."""
    b = np.zeros((len(bench.ids), len(bench.vocabulary)), np.float32)
    for k, w in enumerate(bench.words):
        np.add.at(b[k], np.searchsorted(bench.vocabulary, w), 1)
    b *= idf
    return b / np.maximum(np.sqrt((b * b).sum(1, keepdims=True)), 1e-9)


def lcs(a: list[int], b: list[int]) -> int:
    """Length of the longest common subsequence, by bit-parallel rows."""
    where: dict[int, int] = {}
    for i, x in enumerate(a):
        where[x] = where.get(x, 0) | (1 << i)
    full = (1 << len(a)) - 1
    v = full
    for x in b:
        m = where.get(x)
        if m:
            u = v & m
            v = ((v + u) | (v - u)) & full
    return len(a) - v.bit_count()


def compare(span: np.ndarray, item: np.ndarray, answer: int) -> tuple[float, float]:
    """Shares of the item's words, and of its answer's words, that the span has in order."""
    a, b = item.tolist(), span.tolist()
    return lcs(a, b) / len(a), lcs(a[answer:], b) / max(1, len(a) - answer)


def leaks(docs: DataFrame, items: DataFrame, *, rank: int | None = None, cosine: float = 0.3, containment: float = 0.35, overlap: float = 0.6, answer: float = 0.5, max_share: float = 0.01, paraphrase: float = 0.45) -> DataFrame:
    """Documents with a benchmark item in them: (doc_id, item_id, start_word, overlap, answer_overlap, cosine).

    A passage is a candidate of an item when their cosine in the latent space reaches the threshold, and it and its
    neighbours, as many as the item is long, have the share containment of what a whole copy of the item has there; the words around it must then hold the share overlap of the item in order, and the share answer of its answer; where the cosine reaches `paraphrase`,
    LIKE of either is enough. One row a
    document and item, with its best passage. rank, if not given, is the least that keeps the share KEPT of MOST of the items. Null and
    empty texts, and items without words, give nothing; repeated rows give repeated results; a null doc_id
    stays null; ties go to the earlier passage. The benchmark has to fit the driver: beyond MAX_TERMS distinct words it is
    refused, and has to be given in parts. Four reads of the texts, none of them shuffled.
    """
    finder = Finder(docs, items, rank, cosine, containment, overlap, answer, max_share, paraphrase)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            found = finder.search(part.column("text"))
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").take(pa.array([x[0] for x in found], pa.int64())), *(pa.array([x[k] for x in found], t) for k, t in ((1, pa.int64()), (2, pa.int32()), (3, pa.float64()), (4, pa.float64()), (5, pa.float64())))],
                ["doc_id", "item_id", "start_word", "overlap", "answer_overlap", "cosine"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, item_id bigint, start_word int, overlap double, answer_overlap double, cosine double")


class Finder:
    """The fitted latent space with the items in it."""

    def __init__(self, docs: DataFrame, items: DataFrame, rank: int | None, cosine: float, containment: float, overlap: float, answer: float, max_share: float, paraphrase: float = 0.45):
        rows = [(r["item_id"], r["text"]) for r in items.select("item_id", "text").where("text is not null").distinct().orderBy("item_id", "text").limit(MAX_TERMS + 1).collect()]
        rows = [r for r in rows if re.search(r"[^\W_]", r[1])]
        self.bench = Benchmark(rows)
        if len(rows) > MAX_TERMS or len(self.bench.vocabulary) > MAX_TERMS:
            raise ValueError(f"the benchmark has more than {MAX_TERMS} items or distinct words; search it in parts")
        self.cosine, self.containment, self.overlap, self.answer, self.paraphrase = cosine, containment, overlap, answer, paraphrase
        self.ready, self.seen = bool(rows), None
        if not self.ready:
            return
        terms, buckets, n = statistics(docs, self.bench)
        self.weights = Weights(terms, buckets, n, max_share)
        words, alike = company(docs, self.bench, self.weights)
        old, self.bench = self.bench, self.bench.widened(words)
        idf = np.ones(len(self.bench.vocabulary), np.float32)
        idf[np.searchsorted(self.bench.vocabulary, old.vocabulary)] = self.weights.idf
        self.weights.idf = idf
        self.basis = sketch(docs, self.bench, self.weights, rank, extra=(np.searchsorted(self.bench.vocabulary, words), alike))
        rows_b = item_rows(self.bench, self.weights.idf)
        latent = rows_b @ self.basis
        latent /= np.maximum(np.sqrt((latent * latent).sum(1, keepdims=True)), 1e-9)
        # A term's inner product with each item in the latent space; what is under LEAST of the item's own terms' is noise.
        near = self.basis @ latent.T
        own = np.array([np.sqrt((near[np.searchsorted(self.bench.vocabulary, w), k] ** 2).mean()) for k, w in enumerate(self.bench.words)])
        term, item = np.nonzero((np.abs(near) >= LEAST * own) & (near != 0))
        self.near_off = np.searchsorted(term, np.arange(len(self.bench.vocabulary) + 1))
        self.near_item, self.near_value = item, near[term, item].astype(np.float64)
        # What a whole copy of each item has.
        self.whole = np.array([(near[np.searchsorted(self.bench.vocabulary, w), k] * self.weights.idf[np.searchsorted(self.bench.vocabulary, w)]).sum() for k, w in enumerate(self.bench.words)])
        self.lengths = np.array([-(-len(w) // SEGMENT) for w in self.bench.words])
        # Items of common words only have no direction; they are compared wherever their words lie close.
        self.plain = [k for k, v in enumerate(np.abs(latent).sum(1)) if not v]

    def search(self, texts: pa.Array) -> list[tuple]:
        """(text number, item_id, first word, overlap, answer overlap, cosine) of the leaks in the texts."""
        if not self.ready:
            return []
        vocabulary, idf = self.bench.vocabulary, self.weights.idf
        h, woff = K.word_hashes(texts)
        soff, sdoc = segments(woff)
        if len(soff) < 2:
            return []
        if self.seen is None:  # once a task; it is not sent
            self.seen = term_filter(vocabulary)
        i, j = benchmark_terms(h, vocabulary, self.seen)
        mass = segment_mass(h, soff, self.weights.norm2)
        best: dict[tuple[int, int], tuple] = {}
        # Inner products of the segments with the items, where they are not zero.
        key, dot = products_with(i, j, soff, self.near_off, self.near_item, self.near_value, idf)
        item, seg = key // max(1, len(sdoc)), key % max(1, len(sdoc))
        total, part = np.cumsum(np.append(0, mass)), np.cumsum(np.append(0, dot))
        first, end = np.searchsorted(sdoc, np.arange(len(woff) - 1)), np.searchsorted(sdoc, np.arange(len(woff) - 1), "right")
        # A copy of an item lies in as many segments as the item has, and one more. Only passages that have enough of it are looked at further.
        long, own = self.lengths[item], np.arange(len(key))
        lo, hi = np.maximum(seg - 1, first[sdoc[seg]]), np.minimum(seg + np.maximum(6, long + 1), end[sdoc[seg]])
        own -= (lo < seg) & (np.concatenate(([-2], key[:-1])) == key - 1)
        some = np.flatnonzero(part[np.searchsorted(key, item * len(sdoc) + hi)] - part[own] >= self.containment * self.whole[item])
        key_of, item, seg, long = key[some], item[some], seg[some], long[some]
        cos, wide = np.full(len(some), -1.0), np.ones(len(some), np.int64)
        for width in (1, 2, 4):
            to = np.minimum(seg + width, end[sdoc[seg]])
            c = (part[np.searchsorted(key, key_of - seg + to)] - part[some]) / np.sqrt(np.maximum(total[to] - total[seg], 1e-9))
            wide = np.where(c > cos, to - seg, wide)
            cos = np.maximum(cos, c)
        # Of a longer item a short passage has too small a part for the cosine: passages go up to the item's length.
        rest = np.flatnonzero(long > 4)
        width = 8
        while len(rest):
            s, k = seg[rest], item[rest]
            to = np.minimum(s + np.minimum(width, long[rest] + 1), end[sdoc[s]])
            c = (part[np.searchsorted(key, k * len(sdoc) + to)] - part[np.searchsorted(key, k * len(sdoc) + s)]) / np.sqrt(np.maximum(total[to] - total[s], 1e-9))
            more = c > cos[rest]
            wide[rest[more]], cos[rest[more]] = (to - s)[more], c[more]
            rest = rest[long[rest] + 1 > width]
            width *= 2
        for r in np.flatnonzero(cos >= self.cosine):
            self.check(best, h, woff, sdoc, soff, int(seg[r]), int(wide[r]), int(item[r]), float(cos[r]))
        for k in self.plain:
            self.check_plain(best, h, woff, sdoc, soff, k)
        return [(d, self.bench.ids[k], *v[1]) for (d, k), v in sorted(best.items()) if v[1]]

    def check(self, best: dict, h: np.ndarray, woff: np.ndarray, sdoc: np.ndarray, soff: np.ndarray, s: int, width: int, k: int, cos: float) -> None:
        d = int(sdoc[s])
        item = self.bench.words[k]
        n = len(item)
        lo, hi = max(int(woff[d]), int(soff[s]) - n), min(int(woff[d + 1]), int(soff[s + width]) + n)
        done = best.setdefault((d, k), (set(), None))
        if (lo, hi, cos >= self.paraphrase) in done[0]:
            return
        done[0].add((lo, hi, cos >= self.paraphrase))
        if done[1] and done[1][1] == 1:  # nothing later is better
            return
        span = h[lo:hi]
        # The order of words can't raise the overlap above the share of words that occur at all.
        # A paraphrase has fewer of the words themselves, but its other words keep them company.
        alike = cos >= self.paraphrase
        need, need_answer = (min(self.overlap, LIKE), min(self.answer, LIKE)) if alike else (self.overlap, self.answer)
        held = set(span.tolist())
        if sum(x in held for x in item.tolist()) / n < need:
            return
        over, ans = compare(span, item, self.bench.answers[k])
        if over >= need and ans >= need_answer and (done[1] is None or over > done[1][1]):
            best[d, k] = (done[0], (lo - int(woff[d]), round(over, 6), round(ans, 6), round(cos, 6)))

    def check_plain(self, best: dict, h: np.ndarray, woff: np.ndarray, sdoc: np.ndarray, soff: np.ndarray, k: int) -> None:
        """An item of common words only: every place where the needed share of its words lies within its length is compared."""
        item = self.bench.words[k]
        need = int(np.ceil(self.overlap * len(item)))
        hit = np.isin(h, item)
        count = np.cumsum(np.append(0, hit))
        segs = np.arange(len(sdoc))
        lo, hi = np.maximum(woff[sdoc], soff[segs] - len(item)), np.minimum(woff[sdoc + 1], soff[segs + 1] + len(item))
        for s in np.flatnonzero(count[hi] - count[lo] >= need):
            self.check(best, h, woff, sdoc, soff, int(s), 1, k, 0.0)


def without_leaks(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The documents less those with a benchmark item in them; columns as they came, no shuffle of texts.

    Null and empty texts stay. Each row is judged by its own text: repeated rows, rows that share a doc_id and rows with a null
    doc_id stay or go by it; there are no ties. Without items all stay, and an empty table stays empty.
    """
    o = {"rank": None, "cosine": 0.3, "containment": 0.35, "overlap": 0.6, "answer": 0.5, "max_share": 0.01, "paraphrase": 0.45} | options
    finder = Finder(docs, items, **o)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            stay = np.ones(part.num_rows, bool)
            stay[[x[0] for x in finder.search(part.column("text"))]] = False
            yield part.filter(pa.array(stay))

    return docs.mapInArrow(run, docs.schema)


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with benchmark items in them."""
    return leaks(K.table(spark, sf_dir, "documents"), K.table(spark, sf_dir, "benchmark"))
