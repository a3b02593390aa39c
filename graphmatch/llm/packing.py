"""Best-fit packing with certified bounds.

Documents are packed in partitions by best-fit decreasing. Dual feasible functions bound from
below the bins that a partition needs; a partition that meets its bound is certified optimal. The
bins that are not full in the other partitions give up their documents, which change places
between partitions and are packed again, until all are certified or a round saves no bin.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import text as K

CAPACITY = 2048
PART = 50_000
SCHEMA = "round int, part bigint, bin bigint, doc_id bigint, piece int, size int, used int, certified boolean"


def lower_bound(sizes: np.ndarray, capacity: int) -> int:
    """The largest of several dual-feasible-function bounds on the bins that the sizes need.

    The total; the step functions u_k, which round (k + 1) x / C down and keep multiples; and, for thresholds t, the
    function that takes sizes above C - t as whole, drops those under t and keeps the others, and its count of large pieces.
    """
    x = sizes[sizes > 0].astype(np.int64)
    if not len(x):
        return 0
    count = np.bincount(x, minlength=capacity + 1)
    v = np.arange(capacity + 1)
    best = -(-int((count * v).sum()) // capacity)
    for k in range(1, 51):
        exact = ((k + 1) * v) % capacity == 0
        # u_k times k * C, so that all is in whole numbers.
        u = np.where(exact, v * k, ((k + 1) * v) // capacity * capacity)
        best = max(best, -(-int((count * u).sum()) // (k * capacity)))
    number, total = np.cumsum(count), np.cumsum(count * v)
    t = np.arange(0, capacity // 2 + 1)
    large = number[-1] - number[capacity - t]
    middle = total[capacity - t] - np.where(t > 0, total[np.maximum(t - 1, 0)], 0)
    best = max(best, int((large - (-middle // capacity)).max()))
    return best


def best_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """The bin of each size, in best-fit-decreasing order, and the fill of each bin; ties go by position."""
    order = np.argsort(-sizes, kind="stable")
    where = np.empty(len(sizes), np.int64)
    free: list[list[int]] = [[] for _ in range(capacity + 1)]
    some = 0  # bit r: a bin with r left exists
    used: list[int] = []
    for i, x in zip(order.tolist(), sizes[order].tolist(), strict=True):
        fit = some >> x
        if fit:
            r = x + (fit & -fit).bit_length() - 1
            b = free[r].pop()
            if not free[r]:
                some &= ~(1 << r)
        else:
            b, r = len(used), capacity
            used.append(0)
        used[b] += x
        where[i] = b
        left = r - x
        if left:
            free[left].append(b)
            some |= 1 << left
    return where, np.array(used, np.int64)


def pack_part(t: pa.Table, capacity: int, number: int) -> pa.RecordBatch:
    """One partition packed; certified says whether its bins are as few as the bound asks."""
    ids = t.column("doc_id").combine_chunks()
    doc, piece, size = np.asarray(ids.fill_null(-1)), t.column("piece").to_numpy(), t.column("size").to_numpy()
    order = np.lexsort((piece, doc, np.asarray(ids.is_null())))
    piece, size, doc = piece[order], size[order], ids.take(pa.array(order))
    where, used = best_fit(size, capacity)
    certified = len(used) <= lower_bound(size, capacity)
    n = len(doc)
    return pa.RecordBatch.from_arrays(
        [pa.array(np.full(n, number, np.int32)), t.column("part").combine_chunks(), pa.array(where), doc, pa.array(piece.astype(np.int32)), pa.array(size.astype(np.int32)), pa.array(used[where].astype(np.int32)), pa.array(np.full(n, certified))],
        ["round", "part", "bin", "doc_id", "piece", "size", "used", "certified"],
    )


def pack_parts(pieces: DataFrame, capacity: int, number: int) -> DataFrame:
    """Packs each partition (column part) by itself."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in K.whole_groups(batches, ["part"]):
            cut = K.broken(t.column("part").to_numpy())
            for a, b in zip(cut[:-1], cut[1:], strict=True):
                yield pack_part(t.slice(a, b - a), capacity, number)

    return pieces.repartition("part").sortWithinPartitions("part").mapInArrow(run, SCHEMA)


def pack(docs: DataFrame, *, capacity: int = CAPACITY, part: int = PART, rounds: int = 4) -> DataFrame:
    """Bins of all documents: (bin_id, doc_id, piece, start_word, size, used, certified).

    size and start_word count words; a text longer than a bin is in several pieces, each a row. Null, empty and blank
    texts have no words and give one row with size 0 and a null bin. Repeated rows are packed as often as they occur;
    a null doc_id is packed like others. bin_id is unique; certified says that the partition it was packed in has as
    few bins as its lower bound. Only sizes are shuffled, not texts.
    """
    sized = docs.select("doc_id", word_count("text").alias("n"))
    cut = (
        sized.select("doc_id", "n", F.explode(F.sequence(F.lit(0), F.greatest(F.lit(0), F.floor((F.col("n") - 1) / capacity)).cast("int"))).alias("piece"))
        .select("doc_id", "piece", F.least(F.lit(capacity), F.col("n") - F.col("piece") * capacity).cast("int").alias("size"))
    )
    cut = K.checkpoint(cut)  # sizes only; the texts are read once
    real = cut.where("size > 0")
    n_parts = max(1, -(-real.count() // part))
    packed = K.checkpoint(pack_parts(real.withColumn("part", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(n_parts)).cast("bigint")), capacity, 0))
    done = packed.where(f"certified or used = {capacity}")
    open_bins = packed.where(f"not certified and used < {capacity}")
    for number in range(1, rounds):
        bins, pieces = open_bins.agg(F.countDistinct("part", "bin"), F.count("*")).first()
        if bins < 2:
            break
        n_parts = max(1, -(-pieces // part))
        moved = open_bins.select("doc_id", "piece", "size", F.pmod(F.xxhash64("doc_id", "piece", F.lit(number)), F.lit(n_parts)).cast("bigint").alias("part"))
        again = K.checkpoint(pack_parts(moved, capacity, number))
        now = again.select("part", "bin").distinct().count()
        if now >= bins:
            break
        done = done.unionByName(again.where(f"certified or used = {capacity}"))
        open_bins = again.where(f"not certified and used < {capacity}")
        if n_parts == 1:
            break
    done = done.unionByName(open_bins)
    bin_id = F.col("round").cast("bigint") * (1 << 58) + F.col("part") * (1 << 20) + F.col("bin")
    rows = done.select(bin_id.alias("bin_id"), "doc_id", "piece", (F.col("piece") * capacity).cast("int").alias("start_word"), "size", "used", "certified")
    return rows.unionByName(cut.where("size <= 0").select(F.lit(None).cast("bigint").alias("bin_id"), "doc_id", "piece", F.lit(0).alias("start_word"), F.lit(0).alias("size"), F.lit(0).alias("used"), F.lit(True).alias("certified")))


def word_count(column: str) -> F.Column:
    """Runs of characters other than blanks, tabs and line ends; 0 for null."""
    runs = F.regexp_count(F.coalesce(F.col(column), F.lit("")), F.lit(r"[^ \t\r\n]+"))
    return runs.cast("int")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in bins."""
    return pack(K.table(spark, sf_dir, "documents"))
