"""Chat formatting by columnar byte assembly.

Turns of a conversation come together in order; the formatted bytes of a whole batch are
laid out by cumulative lengths and copied by scatter indices into one buffer.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import text as K

OPEN, MIDDLE, CLOSE = b"<|im_start|>", b"\n", b"<|im_end|>\n"


def scatter(out: np.ndarray, at: np.ndarray, data: np.ndarray, off: np.ndarray) -> None:
    """Copies segment i of the data to out[at[i]:]."""
    size = np.diff(off)
    if len(data):
        out[np.arange(len(data)) + np.repeat(at - off[:-1], size)] = data


def assemble(role: pa.Array, text: pa.Array, first: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """Formatted conversations; first has the offsets of the conversations in the turns (n + 1)."""
    (rd, ro), (td, to) = K.flat(role), K.flat(text)
    fixed = [np.frombuffer(x, np.uint8) for x in (OPEN, MIDDLE, CLOSE)]
    n = len(ro) - 1
    lengths = np.stack([np.full(n, len(OPEN)), np.diff(ro), np.full(n, len(MIDDLE)), np.diff(to), np.full(n, len(CLOSE))], 1).ravel()
    at = np.concatenate(([0], np.cumsum(lengths)))
    out = np.empty(at[-1], np.uint8)
    starts = at[:-1].reshape(n, 5)
    for k, piece in zip((0, 2, 4), fixed, strict=True):
        out[starts[:, k, None] + np.arange(len(piece))] = piece
    scatter(out, starts[:, 1], rd, ro)
    scatter(out, starts[:, 3], td, to)
    offsets = np.append(starts[:, 0], at[-1])[first]
    # The counts of bytes that start a character give lengths in characters.
    heads = np.concatenate(([0], np.cumsum((out & 0xC0) != 0x80)))
    array = pa.Array.from_buffers(pa.large_string(), len(first) - 1, [None, pa.py_buffer(offsets.astype(np.int64).tobytes()), pa.py_buffer(out)])
    return array, heads[offsets[1:]] - heads[offsets[:-1]]


def format_chats(turns: DataFrame) -> DataFrame:
    """One row a conversation: (conv_id, n_turns, n_chars, text), turns in the order of (turn, role, text).

    A null role or text is written as empty; turns with a null conv_id form one conversation; a null turn
    comes first; repeated rows are repeated in the text. An empty table gives no rows. Other columns are not read.
    One shuffle, of the turns by conversation; a conversation is held in memory whole.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in K.whole_groups(batches, ["conv_id"]):
            conv = t.column("conv_id").combine_chunks()
            key = np.asarray(conv.fill_null(-1))
            cut = K.broken(key, np.asarray(conv.is_null()))
            text, chars = assemble(t.column("role").combine_chunks(), t.column("text").combine_chunks(), cut)
            yield pa.RecordBatch.from_arrays([conv.take(pa.array(cut[:-1])), pa.array(np.diff(cut).astype(np.int64)), pa.array(chars.astype(np.int64)), text.cast(pa.string())], ["conv_id", "n_turns", "n_chars", "text"])

    ordered = turns.select("conv_id", "turn", "role", "text").repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "role", "text").mapInArrow(run, "conv_id bigint, n_turns bigint, n_chars bigint, text string")


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, formatted."""
    return format_chats(K.table(spark, sf_dir, "conversations"))


OP9_SQL = """
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns, CAST(length(string_agg(piece, '' ORDER BY turn, role, body)) AS BIGINT) AS n_chars,
       string_agg(piece, '' ORDER BY turn, role, body) AS text
FROM (SELECT conv_id, turn, role, text AS body,
             '<|im_start|>' || coalesce(role, '') || chr(10) || coalesce(text, '') || '<|im_end|>' || chr(10) AS piece FROM conversations)
GROUP BY conv_id
"""
