"""Line deduplication by winnowing over line hashes.

Lines are trimmed; blank ones are left out of the sequence. Of each window of min_run lines the
smallest hash is a fingerprint, so that every run of min_run lines that two texts share has a
fingerprint at the same offset in both. Fingerprints come together by hash with the lines
around them, matches are extended both ways, and what repeats an earlier run is deleted.
Runs of fewer lines count from LONG words on; each is its own fingerprint.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import text as K

MIN_RUN, LONG = 3, 50


def lines(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Trimmed lines that are not blank: starts, ends, offsets by text, and the number of the raw line in its text."""
    newline = data == 10
    s, e, loff = line_bounds(newline, off)
    solid = np.flatnonzero((data != 32) & (data != 9) & (data != 13) & ~newline)
    i, j = np.searchsorted(solid, s), np.searchsorted(solid, e) - 1
    keep = i <= j
    doc = np.repeat(np.arange(len(off) - 1), np.diff(loff))
    number = np.arange(len(s)) - loff[doc]
    kept = np.flatnonzero(keep)
    return solid[i[kept]], solid[j[kept]] + 1, np.searchsorted(kept, loff), number[kept]


def line_bounds(newline: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all raw lines (a text has one more than newlines) and their offsets by text."""
    at = np.flatnonzero(newline)
    n = len(off) - 1
    first = np.searchsorted(at, off)
    loff = first + np.arange(n + 1)
    s, e = np.empty(loff[-1], np.int64), np.empty(loff[-1], np.int64)
    s[loff[:-1]] = off[:-1]
    e[loff[1:] - 1] = off[1:]
    doc = np.searchsorted(off, at, "right") - 1
    e[np.arange(len(at)) + doc] = at
    s[np.arange(len(at)) + doc + 1] = at + 1
    return s, e, loff


def word_counts(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """Words between blanks of each trimmed line."""
    solid = (data != 32) & (data != 9) & (data != 13) & (data != 10)
    start = solid.copy()
    start[1:] &= ~solid[:-1]
    at = np.flatnonzero(start)
    return np.searchsorted(at, e) - np.searchsorted(at, s, "right") + 1


def fingerprints(docs: DataFrame, min_run: int, long: int) -> DataFrame:
    """(fp, doc_id, pos, n, around): a fingerprint, its line, and the hashes of the min_run - 1 lines on either side (0: none).

    n is 0, or the lines of a run of fewer than min_run lines with `long` words or more, which is a fingerprint as a whole.
    """
    side = min_run - 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            data, off = K.flat(part.column("text"))
            s, e, loff, _ = lines(data, off)
            h = K.span_hashes(data, s, e)
            h[h == 0] = 1
            doc = np.repeat(np.arange(len(off) - 1), np.diff(loff))
            known = np.asarray(part.column("doc_id").is_valid())[doc] if len(doc) else np.zeros(0, bool)
            count = word_counts(data, s, e)
            pick = K.window_minima(h, doc, min_run)
            pick = pick[(np.diff(loff)[doc[pick]] >= min_run) & known[pick]] if len(pick) else pick
            fps, at, sizes = [h[pick]], [pick], [np.zeros(len(pick), np.int32)]
            key, words = np.zeros(len(h), K.U64), np.zeros(len(h), np.int64)
            for n in range(1, min_run):
                # Runs of n lines: those of n - 1 lines and the next.
                m = max(0, len(h) - n + 1)
                key[:m] = K.mix(key[:m] * K.U64(31) + h[n - 1 :])
                words[:m] += count[n - 1 :]
                run_at = np.flatnonzero((words[:m] >= long) & known[:m] & (doc[:m] == doc[n - 1 :])) if m else np.zeros(0, np.int64)
                fps.append(K.mix(key[run_at] + K.U64(n)))
                at.append(run_at)
                sizes.append(np.full(len(run_at), n, np.int32))
            fp, pos, size = np.concatenate(fps), np.concatenate(at), np.concatenate(sizes)
            around = np.zeros((len(pick), 2 * side), K.U64)
            for k, d in enumerate([*range(-side, 0), *range(1, side + 1)]):
                to = pick + d
                ok = (to >= 0) & (to < len(h))
                ok[ok] = doc[to[ok]] == doc[pick[ok]]
                around[ok, k] = h[to[ok]]
            ends = np.append(np.arange(len(pick) + 1) * 2 * side, np.full(len(fp) - len(pick), around.size)).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(K.signed(around.ravel())))
            yield pa.RecordBatch.from_arrays([pa.array(K.signed(fp)), part.column("doc_id").take(pa.array(doc[pos])), pa.array((pos - loff[doc[pos]]).astype(np.int32)), pa.array(size), lists], ["fp", "doc_id", "pos", "n", "around"])

    return docs.select("doc_id", "text").mapInArrow(run, "fp bigint, doc_id bigint, pos int, n int, around array<bigint>")


def runs_of(batch: pa.RecordBatch, min_run: int) -> tuple[np.ndarray, ...]:
    """The runs that the fingerprints lie in: key, fingerprint, document, first line and number of lines of each.

    All ways to lay min_run lines over a fingerprint are taken, which is to extend each match left and right as far as it can count.
    """
    side = min_run - 1
    fp, doc, pos, n = batch.column("fp").to_numpy(), batch.column("doc_id").to_numpy(), batch.column("pos").to_numpy().astype(np.int64), batch.column("n").to_numpy()
    few = np.flatnonzero(n > 0)
    at = np.flatnonzero(n == 0)
    around = batch.column("around").flatten().to_numpy().reshape(len(at), 2 * side)
    full = np.concatenate((around[:, :side], fp[at, None], around[:, side:]), 1).view(K.U64)
    keys, rows, starts = [fp[few].view(K.U64)], [few], [pos[few]]
    for a in range(min_run):
        win = full[:, a : a + min_run]
        ok = np.flatnonzero((win != 0).all(1))
        key = np.full(len(ok), a + min_run, K.U64)
        for k in range(min_run):
            key = K.mix(key * K.U64(31) + win[ok, k])
        keys.append(key)
        rows.append(at[ok])
        starts.append(pos[at[ok]] - side + a)
    row = np.concatenate(rows)
    return np.concatenate(keys), fp[row], doc[row], np.concatenate(starts), np.where(n[row] > 0, n[row], min_run)


def repeated_runs(docs: DataFrame, *, min_run: int = MIN_RUN, long: int = LONG) -> DataFrame:
    """Later repeated runs: (doc_id, start_line, end_line, n_lines), lines counted from 0 among those that are not blank.

    A run is repeated when each min_run lines in a row of it, or each fewer lines with `long` words or more (between blanks), occur at
    an earlier (doc_id, line), in the same text too; runs that touch or overlap are one. Null and empty texts have no
    lines; rows with a null doc_id take no part. Rows that share a doc_id count as one document: a repeated row is not
    later than itself. Other columns are not read. An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # Rows come by fingerprint, document and line. Of the fingerprint that a batch ends in, each run's first place is held.
        held = (np.zeros(0, K.U64), np.zeros(0, np.int64), np.zeros(0, np.int64))
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            key, fp, doc, start, size = runs_of(batch, min_run)
            if last is not None and last != batch.column("fp")[0].as_py():
                held = tuple(x[:0] for x in held)
            old = len(held[0])
            key, doc_all, start_all = (np.concatenate(x) for x in zip(held, (key, doc, start), strict=True))
            order = np.lexsort((start_all, doc_all, np.arange(len(key)) >= old, key))
            cut = K.broken(key[order])
            first = order[np.repeat(cut[:-1], np.diff(cut))]
            later = (order >= old) & ((doc_all[order] != doc_all[first]) | (start_all[order] != start_all[first]))
            out = order[later]
            yield pa.RecordBatch.from_arrays([pa.array(doc_all[out]), pa.array(start_all[out].astype(np.int32)), pa.array(size[out - old].astype(np.int32))], ["doc_id", "start", "n"])
            last = batch.column("fp")[batch.num_rows - 1].as_py()
            heads = order[cut[:-1]] if len(key) else order
            of_last = np.concatenate((np.full(old, batch.column("fp")[0].as_py() == last), fp == last))
            keep = heads[of_last[heads]]
            held = (key[keep], doc_all[keep], start_all[keep])

    starts = fingerprints(docs, min_run, long).repartition("fp").sortWithinPartitions("fp", "doc_id", "pos").mapInArrow(run, "doc_id bigint, start int, n int")

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in K.whole_groups(batches, ["doc_id"]):
            doc, s = t.column("doc_id").to_numpy(), t.column("start").to_numpy().astype(np.int64)
            end = s + t.column("n").to_numpy()
            # The farthest end so far in the document: documents are laid one after the other.
            shift = np.repeat(np.arange(len(K.broken(doc)) - 1), np.diff(K.broken(doc))) * (int(end.max(initial=0)) + 1)
            far = np.maximum.accumulate(end + shift) - shift
            new = np.ones(len(s), bool)
            new[1:] = (doc[1:] != doc[:-1]) | (s[1:] > far[:-1])
            first = np.flatnonzero(new)
            final = far[np.append(first[1:], len(s)) - 1]
            yield pa.RecordBatch.from_arrays([pa.array(doc[first]), *(pa.array(x.astype(np.int32)) for x in (s[first], final - 1, final - s[first]))], ["doc_id", "start_line", "end_line", "n_lines"])

    return starts.repartition("doc_id").sortWithinPartitions("doc_id", "start").mapInArrow(join, "doc_id bigint, start_line int, end_line int, n_lines int")


def without_lines(texts: pa.Array, starts: list[list[int] | None], ends: list[list[int] | None]) -> pa.Array:
    """The texts without the given runs of lines; a text that keeps no line but blank ones is null."""
    data, off = K.flat(texts)
    _, _, loff, number = lines(data, off)
    out: list[str | None] = texts.to_pylist()
    for i, (a, b) in enumerate(zip(starts, ends, strict=True)):
        if a:
            gone, n = set(), loff[i + 1] - loff[i]
            for x, y in zip(a, b, strict=True):
                gone.update(number[loff[i] + x : loff[i] + min(y + 1, n)].tolist())
            rest = [x for k, x in enumerate(out[i].split("\n")) if k not in gone]
            out[i] = "\n".join(rest) if any(x.strip(" \t\r\n") for x in rest) else None
    return pa.array(out, texts.type)


def dedup_lines(docs: DataFrame, *, min_run: int = MIN_RUN, long: int = LONG) -> DataFrame:
    """The documents without their later repeated runs of lines; n_chars, where it is a column, follows the text.

    Documents of which nothing is left go; null and empty texts, and rows with a null doc_id, stay as they are.
    The runs are few against the texts; they are joined by doc_id.
    """
    runs = repeated_runs(docs, min_run=min_run, long=long)
    key, first, last = K.free_names(docs, "run_doc", "run_start", "run_end")
    by_doc = runs.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("start_line", "end_line"))).alias("r")).select(F.col("doc_id").alias(key), F.col("r.start_line").alias(first), F.col("r.end_line").alias(last))
    joined = docs.join(by_doc, docs["doc_id"] == by_doc[key], "left").drop(key)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            starts, ends = part.column(first).to_pylist(), part.column(last).to_pylist()
            new = without_lines(part.column("text"), starts, ends)
            touched = np.array([bool(x) for x in starts])
            stay = ~touched | np.asarray(new.is_valid())
            columns = []
            for c in names:
                v = part.column(c)
                if c == "text":
                    v = new
                elif c == "n_chars" and touched.any():
                    counts = pc.utf8_length(new).cast(v.type)
                    v = pc.if_else(pa.array(touched), counts, v)
                columns.append(v)
            yield pa.RecordBatch.from_arrays(columns, names).filter(pa.array(stay))

    return joined.mapInArrow(run, docs.schema)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Later repeated runs of lines in all documents."""
    return repeated_runs(K.table(spark, sf_dir, "documents"))


#: Lines that are not blank, numbered, with the two that follow.
SQL_WINDOWS = """
lines AS (SELECT doc_id, trim(x, ' ' || chr(9) || chr(13)) AS line, k
          FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x, generate_subscripts(string_split(text, chr(10)), 1) AS k FROM {docs} WHERE doc_id IS NOT NULL)
          WHERE trim(x, ' ' || chr(9) || chr(13)) <> ''),
numbered AS (SELECT doc_id, line, len(regexp_extract_all(line, '[^ \\t\\r]+')) AS words, row_number() OVER (PARTITION BY doc_id ORDER BY k) - 1 AS pos FROM lines),
windows AS (SELECT doc_id, pos, words, line AS a, lead(line, 1) OVER w AS b, lead(words, 1) OVER w AS words_b, lead(line, 2) OVER w AS c FROM numbered WINDOW w AS (PARTITION BY doc_id ORDER BY pos)),
later AS (SELECT doc_id, pos, 3 AS n FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY a, b, c ORDER BY doc_id, pos) AS nth FROM windows WHERE c IS NOT NULL) WHERE nth > 1
          UNION ALL SELECT doc_id, pos, 2 FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY a, b ORDER BY doc_id, pos) AS nth FROM windows WHERE words + words_b >= 50) WHERE nth > 1
          UNION ALL SELECT doc_id, pos, 1 FROM (SELECT doc_id, pos, row_number() OVER (PARTITION BY a ORDER BY doc_id, pos) AS nth FROM windows WHERE words >= 50) WHERE nth > 1)
"""
OP3_SQL = "WITH " + SQL_WINDOWS.format(docs="documents") + """,
islands AS (SELECT doc_id, pos, n, sum(CASE WHEN pos <= far THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY pos, n ROWS UNBOUNDED PRECEDING) AS g
            FROM (SELECT doc_id, pos, n, coalesce(max(pos + n) OVER (PARTITION BY doc_id ORDER BY pos, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -100) AS far FROM later))
SELECT doc_id, CAST(min(pos) AS INTEGER) AS start_line, CAST(max(pos + n) - 1 AS INTEGER) AS end_line, CAST(max(pos + n) - min(pos) AS INTEGER) AS n_lines FROM islands GROUP BY doc_id, g
"""
