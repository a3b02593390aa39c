"""Whole-batch text kernels: words, lines and their hashes as numpy passes over Arrow buffers.

A batch of texts is one byte array with offsets, so that the cost of a pass is a few
nanoseconds a byte and no Python object exists per word. All hashes are 64-bit and depend
on content alone; they are the same on every executor.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

U64 = np.uint64
SLICE_BYTES = 1 << 19


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The named table of a dataset folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix)."""
    h = h.astype(U64, copy=True)
    h ^= h >> U64(30)
    h *= U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def byte_codes() -> np.ndarray:
    return mix(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (n + 1, from 0) of a string column; null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32, len(column) + 1, column.offset * (8 if wide else 4)).astype(np.int64)
    if data is None or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(len(off), np.int64)
    return np.frombuffer(data, np.uint8, off[-1] - off[0], off[0]), off - off[0]


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of the batches with about limit bytes of text each (one text at least), to bound memory."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, off = flat(batch.column(column))
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
            yield batch.slice(at, to - at)
            at = to


def high(data: np.ndarray, least: int) -> np.ndarray:
    """Places, but the last, of bytes of this value or more."""
    return np.flatnonzero(data[:-1] >= least) if len(data) > 1 else np.zeros(0, np.int64)


def fold(data: np.ndarray) -> np.ndarray:
    """Lower case without a change of length: ASCII, Latin-1, Greek and Cyrillic capitals."""
    t = np.arange(256, dtype=np.uint8)
    t[65:91] += 32
    out = t[data]
    at = high(data, 0xC3)
    if not len(at):
        return out
    lead, tail = data[at], data[at + 1]
    i = at[(lead == 0xC3) & (tail >= 0x80) & (tail <= 0x9E) & (tail != 0x97)]
    out[i + 1] += 0x20
    for first, base, low, top, end in ((0xCE, 0xCF, 0x91, 0x9F, 0xA9), (0xD0, 0xD1, 0x90, 0x9F, 0xAF)):
        own = lead == first
        if own.any():
            i = at[own & (tail >= low) & (tail <= top)]
            out[i + 1] += 0x20
            i = at[own & (tail > top) & (tail <= end)]
            out[i] = base
            out[i + 1] -= 0x20
    return out


def word_mask(data: np.ndarray) -> np.ndarray:
    """Bytes that belong to words: ASCII letters and digits, and non-ASCII letters.

    Latin-1 signs, general punctuation and CJK punctuation are separators.
    """
    t = np.zeros(256, bool)
    t[48:58] = t[65:91] = t[97:123] = t[128:] = True
    m = t[data]
    at = high(data, 0xC2)
    if len(at):
        lead, tail = data[at], data[at + 1]
        i = at[(lead == 0xC2) & (tail < 0xC0)]
        m[i] = m[i + 1] = False
        i = at[((lead == 0xE2) | (lead == 0xE3)) & (tail == 0x80)]
        for k in range(3):
            m[np.minimum(i + k, len(m) - 1)] = False
    return m


def spans(mask: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and, per text, offsets into them, of the runs of the mask; no run crosses a text's end."""
    n = len(mask)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    start = mask.copy()
    start[1:] &= ~mask[:-1] | edge[1:n]
    end = mask.copy()
    end[:-1] &= ~mask[1:] | edge[1:n]
    s = np.flatnonzero(start)
    return s, np.flatnonzero(end) + 1, np.searchsorted(s, off)


BASE = 0x9E3779B97F4A7C15


def kept() -> dict:
    """What a process keeps between tasks; it stays out of the pickled functions."""
    return sys.__dict__.setdefault("_text_kernels", {})


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse, modulo 2**64."""
    store = kept()
    if len(store.get("powers", ((),))[0]) < n:
        inverse = pow(BASE, -1, 1 << 64)
        size = max(n, SLICE_BYTES + (1 << 18))
        store["powers"] = tuple(np.cumprod(np.concatenate((np.ones(1, U64), np.full(size, b, U64)))) for b in (BASE, inverse))
    return store["powers"]


LONG_SPAN = 64


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span of the bytes: eight bytes a step, and for spans over LONG_SPAN a polynomial."""
    if not len(starts):
        return np.zeros(0, U64)
    n = ends - starts
    h = n.astype(U64) * U64(BASE)
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = data
    eight = np.ndarray(len(data) + 1, "<u8", padded, strides=(1,))
    keep = np.array([(1 << (8 * k)) - 1 for k in range(9)], U64)
    live = np.flatnonzero((n > 0) & (n <= LONG_SPAN)) if (n <= 0).any() or n.max() > LONG_SPAN else np.arange(len(n))
    done = 0
    while len(live):
        left = n[live] - done
        v = eight[starts[live] + done] & keep[np.minimum(left, 8)]
        v += h[live]
        v *= U64(0xBF58476D1CE4E5B9)
        v ^= v >> U64(32)
        h[live] = v * U64(0x94D049BB133111EB)
        done += 8
        live = live[left > 8]
    big = np.flatnonzero(n > LONG_SPAN)
    if len(big):
        up, down = powers(len(data) + 1)
        total = np.zeros(len(data) + 1, U64)
        np.cumsum(byte_codes()[data] * up[: len(data)], out=total[1:])
        h[big] += (total[ends[big]] - total[starts[big]]) * down[starts[big]]
    return mix(h)


def word_hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the folded words of all texts, and the offsets of the texts into them."""
    data, off = flat(column)
    s, e, woff = spans(word_mask(data), off)
    return span_hashes(fold(data), s, e), woff


def grams(h: np.ndarray, woff: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of k consecutive words, the index of the text of each, and its word position in the text."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    g = h[:n].copy()
    for j in range(1, k):
        g *= U64(0x2545F4914F6CDD1D)
        g += h[j : n + j]
    doc = np.repeat(np.arange(len(woff) - 1), np.diff(woff))[:n]
    pos = np.arange(n) - woff[doc]
    ok = np.arange(n) + k <= woff[doc + 1]
    return mix(g[ok]), doc[ok], pos[ok]


def window_minima(v: np.ndarray, group: np.ndarray, w: int) -> np.ndarray:
    """Indices of the rightmost minimum of each window of w values in a group, each once.

    A group with fewer values than w has one window with all of them.
    """
    n = len(v)
    if not n:
        return np.zeros(0, np.int64)
    best = np.arange(n)
    for j in range(1, w):
        cand = np.minimum(np.arange(n) + j, n - 1)
        take = (group[cand] == group) & (v[cand] <= v[best]) & (cand - np.arange(n) == j)
        best = np.where(take, cand, best)
    first = np.ones(n, bool)
    first[1:] = group[1:] != group[:-1]
    sizes = np.diff(np.append(np.flatnonzero(first), n))
    left = np.repeat(np.flatnonzero(first) + sizes, sizes) - np.arange(n)
    whole = (left >= w) | first
    return np.unique(best[whole])


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def whole_groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables that end where a group ends; the input is sorted by the keys."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        cut = n
        same = None
        for k in keys:
            c = batch.column(k)
            eq = np.asarray(pc.fill_null(pc.equal(c, c[n - 1]), False)) if c[n - 1].is_valid else np.asarray(c.is_null())
            same = eq if same is None else same & eq
        rest = np.flatnonzero(~same)
        cut = int(rest[-1]) + 1 if len(rest) else 0
        if not cut and held and any(not _same(held[-1].column(k)[-1], batch.column(k)[0]) for k in keys):
            yield pa.Table.from_batches(held)
            held = []
        if cut:
            yield pa.Table.from_batches([*held, batch.slice(0, cut)])
            held = []
        held.append(batch.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def _same(a: pa.Scalar, b: pa.Scalar) -> bool:
    return a.equals(b)


def broken(*columns: np.ndarray) -> np.ndarray:
    """Offsets of the runs of equal rows (n + 1 of them)."""
    n = len(columns[0])
    if not n:
        return np.zeros(1, np.int64)
    new = np.zeros(n, bool)
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return np.concatenate(([0], np.flatnonzero(new), [n]))


def shared_folder(spark: SparkSession) -> None:
    """Sees that checkpoints have a folder: the one the cluster names, else one of our own for local sessions, as in tests."""
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        return
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="checkpoints-")
    spark.sparkContext.setCheckpointDir(folder)


def checkpoint(df: DataFrame) -> DataFrame:
    """The rows, written to the shared folder, with their lineage cut."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def free_names(df: DataFrame, *names: str) -> list[str]:
    """The names, with underscores put before them until no column of the table has one of them."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        out.append(name)
    return out
