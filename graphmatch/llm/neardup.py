"""Near-duplicates by improved consistent weighted sampling.

Texts are multisets of hashed word pairs, weighted by TF-IDF. Samples agree with the probability
of the weighted Jaccard similarity; bands of samples bring candidates together; each text of a band's bucket is compared exactly with the
bucket's first text whose sketch is like its own, so that work grows with the texts and not with
their pairs; those that turn out unlike it are compared among themselves in rounds; groups are the connected components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphmatch.llm import text as K

DF_BITS, POOL_BITS = 18, 16
BLOCKS = 64


def shingles(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct word pairs of each text (the word itself where there is but one): hash, count, offsets by text. Hashes ascend."""
    h, woff = K.word_hashes(column)
    g, doc, _ = K.grams(h, woff, 2)
    one = np.flatnonzero(np.diff(woff) == 1)
    if len(one):
        g, doc = np.concatenate((g, h[woff[one]])), np.concatenate((doc, one))
    # 32 bits of the hash below the text's number: one sort orders both.
    key = (doc.astype(K.U64) << K.U64(32)) | (g >> K.U64(32))
    key.sort()
    cut = K.broken(key)
    key = key[cut[:-1]] if len(key) else key
    return (key & K.U64(0xFFFFFFFF)).astype(np.uint32), np.diff(cut).astype(np.int64), np.searchsorted(key >> K.U64(32), np.arange(len(woff)))


def document_frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """In how many texts each of 2**DF_BITS buckets of shingles occurs, over all texts, and how many texts there are."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros(1 << DF_BITS, np.int64), 0
        for part in K.slices(batches):
            f, _, _ = shingles(part.column("text"))
            total += np.bincount(f >> np.uint32(32 - DF_BITS), minlength=1 << DF_BITS)
            n += part.num_rows
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(BLOCKS, dtype=np.int32)), pa.array([x.tobytes() for x in total.reshape(BLOCKS, -1).astype(np.int64)], pa.binary()), pa.array(np.full(BLOCKS, n))], ["block", "counts", "n"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, list] = {}
        for b in batches:
            for block, counts, n in zip(*(b.column(c).to_pylist() for c in ("block", "counts", "n")), strict=True):
                have = total.setdefault(block, [np.zeros((1 << DF_BITS) // BLOCKS, np.int64), 0])
                have[0] += np.frombuffer(counts, np.int64)
                have[1] += n
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([x[0].tobytes() for x in total.values()], pa.binary()), pa.array([x[1] for x in total.values()], pa.int64())], ["block", "counts", "n"])

    schema = "block int, counts binary, n bigint"
    rows = docs.select("text").mapInArrow(count, schema).repartition("block").mapInArrow(add, schema).collect()  # BLOCKS rows
    df = np.zeros((BLOCKS, (1 << DF_BITS) // BLOCKS), np.int64)
    for r in rows:
        df[r["block"]] = np.frombuffer(r["counts"], np.int64)
    return df.ravel(), max((r["n"] for r in rows), default=0)


def idf_of(df: np.ndarray, n: int) -> np.ndarray:
    """Weights of the buckets: the square root of the logarithm, so that in a large group of copies the edits, which are rare, don't outweigh what is shared."""
    return np.sqrt(np.log1p(n / np.maximum(df, 1))).astype(np.float32)


def pool(samples: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The random draws of the sampling by half of a shingle's hash and sample: r and beta, and log c, made from fixed seeds.

    The low half of the hash picks r and beta, the high half c, so that only shingles of one hash share all three.
    """
    store = K.kept()
    if ("pool", samples) not in store:
        n = (1 << POOL_BITS) * samples
        u = [(K.mix(np.arange(n, dtype=K.U64) + K.U64((k + 1) << 40)) >> K.U64(40)).astype(np.float32) for k in range(5)]
        u = [(x + np.float32(0.5)) / np.float32(1 << 24) for x in u]
        shape = (1 << POOL_BITS, samples)
        store["pool", samples] = ((-np.log(u[0] * u[1])).reshape(shape), np.log(-np.log(u[2] * u[3])).reshape(shape), u[4].reshape(shape))
    return store["pool", samples]


def signatures(f: np.ndarray, weight: np.ndarray, foff: np.ndarray, samples: int, block: int = 8192) -> np.ndarray:
    """The smallest log a of each text and sample; equal values mean the same shingle at the same level of weight."""
    r, logc, beta = pool(samples)
    n = len(foff) - 1
    out = np.full((n, samples), np.inf, np.float32)
    logw = np.log(weight).astype(np.float32)
    full = np.flatnonzero(np.diff(foff))
    at = 0
    while at < len(full):
        to = max(at + 1, int(np.searchsorted(foff[full], foff[full[at]] + block, "right")) - 1)
        to = min(to, len(full))
        own = full[at:to]
        lo, hi = foff[own[0]], foff[own[-1] + 1]
        p, q = f[lo:hi] & np.uint32((1 << POOL_BITS) - 1), f[lo:hi] >> np.uint32(32 - POOL_BITS)
        rr, bb = r[p], beta[p]
        t = logw[lo:hi, None] / rr
        t += bb
        np.floor(t, out=t)
        t -= bb
        t += 1
        t *= rr
        np.subtract(logc[q], t, out=t)
        out[own] = np.minimum.reduceat(t, foff[own] - lo, 0)
        at = to
    return out


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    v = np.ascontiguousarray(sig).view(np.uint32).reshape(len(sig), bands, rows)
    key = np.tile(np.arange(bands, dtype=K.U64), (len(sig), 1))
    for k in range(rows):
        key = K.mix(key * K.U64(0x9E3779B97F4A7C15) + v[:, :, k])
    return key


def sketches(sig: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two bits of each of the first 64 samples, as two 64-bit planes."""
    v = (np.ascontiguousarray(sig[:, :64]).view(np.uint32).astype(K.U64) * K.U64(0x9E3779B97F4A7C15)) >> K.U64(62)
    place = K.U64(1) << np.arange(v.shape[1], dtype=K.U64)
    return ((v & K.U64(1)) * place).sum(1, dtype=K.U64), ((v >> K.U64(1)) * place).sum(1, dtype=K.U64)


def agreement(a0: np.ndarray, a1: np.ndarray, b0: np.ndarray, b1: np.ndarray) -> np.ndarray:
    """In how many of 64 samples the sketches agree."""
    return 64 - np.bitwise_count((a0 ^ b0) | (a1 ^ b1)).astype(np.int64)


def least_agreement(samples: int, threshold: float) -> int:
    """Three standard deviations below the agreement that the threshold leads one to expect."""
    n = min(samples, 64)
    p = threshold + (1 - threshold) / 4
    return int(n * p - 3 * np.sqrt(n * p * (1 - p))) + 64 - n


PAIRS = "band bigint, a bigint, b bigint, s0 bigint, s1 bigint"


def candidate_pairs(docs: DataFrame, idf: np.ndarray, bands: int, rows: int, threshold: float) -> DataFrame:
    """Pairs (band, a, b, s0, s1), a < b, of each text with a leader of a bucket that they share; s0 and s1 are the sketch of b.

    In the order of doc_id a bucket's texts join the first leader whose sketch agrees with theirs, or become leaders.
    """
    least = least_agreement(bands * rows, threshold)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches, limit=1 << 20):
            f, n, foff = shingles(part.column("text"))
            sig = signatures(f, n * idf[f >> np.uint32(32 - DF_BITS)], foff, bands * rows)
            some = np.flatnonzero((np.diff(foff) > 0) & np.asarray(part.column("doc_id").is_valid()))
            key = band_keys(sig[some], bands, rows)
            planes = (pa.array(np.repeat(K.signed(x), bands)) for x in sketches(sig[some]))
            yield pa.RecordBatch.from_arrays([pa.array(K.signed(key.ravel())), part.column("doc_id").take(pa.array(np.repeat(some, bands))), *planes], ["band", "doc_id", "s0", "s1"])

    def lead(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # Of the last band of a batch: its first text, and further leaders.
        band, first, others = None, None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            key, doc = batch.column("band").to_numpy(), batch.column("doc_id").to_numpy()
            s0, s1 = (batch.column(c).to_numpy().view(K.U64) for c in ("s0", "s1"))
            cut = K.broken(key)
            hd, h0, h1 = doc[cut[:-1]].copy(), s0[cut[:-1]].copy(), s1[cut[:-1]].copy()
            if band == key[0]:
                hd[0], h0[0], h1[0] = first
            else:
                others = []
            run = np.repeat(np.arange(len(hd)), np.diff(cut))
            ok = agreement(s0, s1, h0[run], h1[run]) >= least
            pair = np.flatnonzero(ok & (hd[run] != doc))
            out_a, out_b = [hd[run[pair]]], [pair]
            rest = np.flatnonzero(~ok)
            rest_cut = K.broken(run[rest])
            for x, y in zip(rest_cut[:-1], rest_cut[1:], strict=True):
                leaders = others if run[rest[x]] == 0 and band == key[0] else []
                a, b = join_leaders(leaders, doc[rest[x:y]], s0[rest[x:y]], s1[rest[x:y]], least)
                out_a.append(a)
                out_b.append(rest[x:y][b])
                if run[rest[x]] == len(hd) - 1:
                    others = leaders
            if not (len(rest) and run[rest[-1]] == len(hd) - 1) and not (len(hd) == 1 and band == key[0]):
                others = []
            band, first = key[-1], (hd[-1], h0[-1], h1[-1])
            at = np.concatenate(out_b)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (key[at], np.concatenate(out_a), doc[at], K.signed(s0[at]), K.signed(s1[at]))], ["band", "a", "b", "s0", "s1"])

    keys = docs.select("doc_id", "text").mapInArrow(sign, "band bigint, doc_id bigint, s0 bigint, s1 bigint")
    return keys.repartition("band").sortWithinPartitions("band", "doc_id").mapInArrow(lead, PAIRS)


def join_leaders(leaders: list[tuple], doc: np.ndarray, s0: np.ndarray, s1: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """The first leader that agrees with each text, and the text's place; the others are added to the leaders."""
    a, b = [], []
    left = np.arange(len(doc))
    for d, x, y in leaders:
        ok = agreement(s0[left], s1[left], x, y) >= least
        a += [d] * int(ok.sum())
        b += left[ok].tolist()
        left = left[~ok]
    while len(left):
        d, x, y = doc[left[0]], s0[left[0]], s1[left[0]]
        leaders.append((d, x, y))
        ok = agreement(s0[left], s1[left], x, y) >= least
        same = ok & (doc[left] != d)
        a += [d] * int(same.sum())
        b += left[same].tolist()
        left = left[~ok]
    return np.array(a, np.int64), np.array(b, np.int64)


def next_pairs(failed: DataFrame, width: int, least: int) -> DataFrame:
    """Of the texts that are unlike their leaders, by band, the first `width` lead now: pairs of all that follow with each whose sketch agrees.

    A text that agrees with none has a row with a null a, and so stays for the next round.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in K.whole_groups(batches, ["band"]):
            band, doc = t.column("band").to_numpy(), t.column("b").to_numpy()
            s0, s1 = (t.column(c).to_numpy().view(K.U64) for c in ("s0", "s1"))
            a, b, none = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            cut = K.broken(band)
            for lo, hi in zip(cut[:-1], cut[1:], strict=True):
                rest = np.arange(min(lo + width, hi), hi)
                any_of = np.zeros(len(rest), bool)
                for i in range(lo, min(lo + width, hi)):
                    after = np.arange(i + 1, hi)
                    ok = agreement(s0[after], s1[after], s0[i], s1[i]) >= least
                    a.append(np.full(int(ok.sum()), doc[i]))
                    b.append(after[ok])
                    any_of |= ok[len(after) - len(rest) :]
                none.append(rest[~any_of])
            alone = np.concatenate(none)
            at = np.concatenate((np.concatenate(b), alone))
            lead = pa.concat_arrays([pa.array(np.concatenate(a)), pa.nulls(len(alone), pa.int64())])
            yield pa.RecordBatch.from_arrays([pa.array(band[at]), lead, *(pa.array(x) for x in (doc[at], K.signed(s0[at]), K.signed(s1[at])))], ["band", "a", "b", "s0", "s1"])

    return failed.repartition("band").sortWithinPartitions("band", "b").mapInArrow(run, PAIRS)


LEADERS = 8


def verified_candidates(docs: DataFrame, idf: np.ndarray, bands: int, rows: int, threshold: float) -> DataFrame:
    """All pairs (a, b, similarity) of texts with a leader that is like them.

    Texts that turn out unlike the leader of their bucket are compared among themselves, with LEADERS times as many leaders a
    bucket each round, until each is like a leader or is one. Their shingles are kept from the first comparison.
    """
    least = least_agreement(bands * rows, threshold)
    now = K.checkpoint(candidate_pairs(docs, idf, bands, rows, threshold))
    tried = now.select("a", "b").distinct()
    seen = K.checkpoint(verified(sent(docs, tried), idf, threshold))
    found = seen.where("vector is null").select("a", "b", "similarity")
    vectors = seen.where("vector is not null").groupBy(F.col("b").alias("doc_id")).agg(F.first("vector").alias("vector"))
    led, width = None, LEADERS
    while True:
        like = now.join(found.select("a", "b", F.lit(True).alias("like")), ["a", "b"], "left")
        failed = like.groupBy("band", "b").agg(F.max(F.coalesce("like", F.lit(False))).alias("like"), F.first("s0").alias("s0"), F.first("s1").alias("s1")).where("not like").select("band", "b", "s0", "s1")
        if led is not None:  # a leader has been compared with all of its bucket
            failed = failed.join(led, ["band", "b"], "left_anti")
        failed = K.checkpoint(failed)
        if failed.isEmpty():
            return found
        led = failed.withColumn("nth", F.row_number().over(Window.partitionBy("band").orderBy("b"))).where(F.col("nth") <= width).select("band", "b")
        now = K.checkpoint(next_pairs(failed, width, least))
        new = K.checkpoint(now.where("a is not null").select("a", "b").distinct().join(tried, ["a", "b"], "left_anti"))
        more = verified(placed(new).join(vectors, "doc_id").select(F.col("hub").alias("a"), "part", F.col("doc_id").alias("b"), "vector"), idf, threshold)
        found = K.checkpoint(found.unionByName(more.where("vector is null").select("a", "b", "similarity")))
        tried = K.checkpoint(tried.unionByName(new))
        width *= LEADERS


def packed(f: np.ndarray, n: np.ndarray) -> bytes:
    """Shingles' hashes in order, byte by byte from the highest, and their counts, if not all 1, as 16 or 32 bits."""
    planes = np.ascontiguousarray(f.astype(">u4").view(np.uint8).reshape(-1, 4).T)
    counts = b"" if not (n > 1).any() else n.astype(np.uint16 if n.max() < 1 << 16 else np.uint32).tobytes()
    return np.uint32(len(f)).tobytes() + planes.tobytes() + counts


def unpacked(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    m = int(np.frombuffer(data, np.uint32, 1)[0])
    planes = np.frombuffer(data, np.uint8, 4 * m, 4).reshape(4, m)
    kind = {0: None, 2 * m: np.uint16, 4 * m: np.uint32}[len(data) - 4 - 4 * m] if m else None
    n = np.frombuffer(data, kind, m, 4 + 4 * m) if kind else np.ones(m, np.uint16)
    return np.ascontiguousarray(planes.T).view(">u4").ravel().astype(np.uint32), n


GROUP = 1000


def placed(pairs: DataFrame) -> DataFrame:
    """(doc_id, hub, part): which documents' shingles go where; those of b, and those of a once for each GROUP of its partners, go to a."""
    parts = pairs.groupBy("a").agg(F.ceil(F.count("*") / GROUP).alias("parts"))
    each = pairs.join(parts, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("parts")).cast("int").alias("part"))
    return each.select(F.col("b").alias("doc_id"), F.col("a").alias("hub"), "part").unionByName(each.select(F.col("a").alias("doc_id"), F.col("a").alias("hub"), "part").distinct())


def sent(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """(a, part, b, vector): the shingles of the pairs' documents, where placed puts them; texts are shuffled once, by doc_id."""
    texts = docs.where("doc_id is not null").select("doc_id", F.lit(None).cast("bigint").alias("hub"), F.lit(None).cast("int").alias("part"), "text")
    both = texts.unionByName(placed(pairs).withColumn("text", F.lit(None).cast("string"))).repartition("doc_id").sortWithinPartitions("doc_id", F.col("hub").asc_nulls_first(), "text")
    empty = packed(np.zeros(0, np.uint32), np.zeros(0, np.int64))

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, vector = None, None
        for b in batches:
            for part in K.slices(iter([b])):
                ids, hubs = part.column("doc_id").to_numpy(), part.column("hub")
                ask = np.asarray(hubs.is_valid())
                own = np.flatnonzero(~ask)
                # Texts that nobody asks for here are passed over; the last may be asked for in the next part.
                if len(own):
                    nxt = np.minimum(own + 1, len(ids) - 1)
                    own = own[(ask[nxt] & (ids[nxt] == ids[own])) | (own == len(ids) - 1)]
                f, n, foff = shingles(part.column("text").take(pa.array(own)))
                have = {int(ids[i]): packed(f[foff[k] : foff[k + 1]], n[foff[k] : foff[k + 1]]) for k, i in enumerate(own)}
                if held is not None and held not in have:
                    have[held] = vector
                asks = np.flatnonzero(ask)
                if len(asks):
                    rows = part.take(pa.array(asks))
                    yield pa.RecordBatch.from_arrays([rows.column("hub"), rows.column("part"), rows.column("doc_id"), pa.array([have.get(int(i), empty) for i in ids[asks]], pa.binary())], ["a", "part", "b", "vector"])
                last = int(ids[-1])
                held, vector = (last, have[last]) if last in have else (None, None)

    return both.mapInArrow(send, "a bigint, part int, b bigint, vector binary")


def verified(vectors: DataFrame, idf: np.ndarray, threshold: float) -> DataFrame:
    """(a, b, similarity, vector): the weighted Jaccard similarity of the pairs whose shingles were sent; the shingles of b go along where it is below the threshold."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hub, hf, hw = None, None, None
        for batch in batches:
            rows = []
            for a, part, b, vector in zip(*(batch.column(c).to_pylist() for c in ("a", "part", "b", "vector")), strict=True):
                f, n = unpacked(vector)
                w = n * idf[f >> np.uint32(32 - DF_BITS)].astype(np.float64)
                if a == b:
                    hub, hf, hw = (a, part), f, w
                elif (a, part) == hub:
                    x = similarity(hf, hw, f, w)
                    rows.append((a, b, x, None if x >= threshold else vector))
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.float64(), pa.binary()))], ["a", "b", "similarity", "vector"])

    return vectors.repartition("a", "part").sortWithinPartitions("a", "part", "b").mapInArrow(compare, "a bigint, b bigint, similarity double, vector binary")


def similarity(f: np.ndarray, w: np.ndarray, g: np.ndarray, v: np.ndarray) -> float:
    """Weighted Jaccard similarity of two ascending sparse vectors."""
    if not len(f) or not len(g):
        return 0.0
    i = np.minimum(np.searchsorted(f, g), len(f) - 1)
    hit = f[i] == g
    least = np.minimum(w[i[hit]], v[hit]).sum()
    return float(least / (w.sum() + v.sum() - least))


def components(edges: DataFrame) -> DataFrame:
    """(doc_id, group_id): the smallest doc_id that each node of the edges (a, b) reaches, by large-star and small-star steps."""
    now = K.checkpoint(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    mark = None
    while True:
        sides = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = sides.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = sides.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("x"), "m").unionByName(low.select(F.col("u").alias("x"), "m")).where("x <> m").select(F.col("x").alias("u"), F.col("m").alias("v")).distinct()
        now = K.checkpoint(small)
        new = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if new == mark:
            return now.select(F.col("u").alias("doc_id"), F.col("v").alias("group_id"))
        mark = new


def near_duplicates(docs: DataFrame, *, bands: int = 24, rows: int = 4, threshold: float = 0.6) -> DataFrame:
    """Documents of which a copy stays: (doc_id, group_id, similarity), group_id the smallest doc_id of the group.

    similarity is the largest that was found for the document. Null and empty texts, and rows with a null doc_id,
    are in no group. Rows that share a doc_id are one document; where their texts differ, each text brings candidates and the
    largest in the order of strings is compared. Of equally similar leaders the one with the smallest doc_id is met first.
    Other columns are not read. An empty table gives no rows.
    """
    df, n = document_frequencies(docs)
    idf = idf_of(df, n)
    found = verified_candidates(docs, idf, bands, rows, threshold)
    best = found.select(F.col("a").alias("doc_id"), "similarity").unionByName(found.select(F.col("b").alias("doc_id"), "similarity")).groupBy("doc_id").agg(F.max("similarity").alias("similarity"))
    return components(found.select("a", "b")).join(best, "doc_id").select("doc_id", "group_id", F.round("similarity", 6).alias("similarity"))


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """The documents less those of which a near copy with a smaller doc_id stays; columns as they came.

    Rows with a null doc_id, and null and empty texts, stay. Rows that share a doc_id stay or go together: repeated rows
    all stay where their document does. An empty table stays empty.
    """
    (key,) = K.free_names(docs, "gone")
    gone = near_duplicates(docs, **options).select(F.col("doc_id").alias(key))
    return docs.join(gone, docs["doc_id"] == gone[key], "left_anti")


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near copies among all documents."""
    return near_duplicates(K.table(spark, sf_dir, "documents"))
