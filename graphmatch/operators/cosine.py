"""All pairs of vectors with a cosine from a threshold on, in blocks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK, ROWS = 8192, 512


def dots(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Products of rows with rows, summed in the order of the dimensions as SQL does it."""
    out = np.zeros(len(x))
    for d in range(x.shape[1]):
        out += x[:, d] * y[:, d]
    return out


def cosine_pairs(vectors: DataFrame, least: float, block: int = BLOCK) -> DataFrame:
    """(query_id, node_id, cosine): all pairs of rows (vec_id, embedding) with query_id < node_id whose cosine is not below least.

    Rows fall into blocks by their id, and each pair of blocks is a group: blocks grow in number with the table, and what a
    task holds does not. A product of matrices tells which pairs can count; these are computed again, dimension by dimension.
    A cosine that is NaN, as with a vector of zeros, counts as larger than all others. Rows with a null id, vector or
    element have no pairs; nor have vectors of different lengths.
    """
    valid = vectors.select(F.col("vec_id").cast("bigint").alias("id"), F.col("embedding").alias("v")).where("id is not null and v is not null and not exists(v, x -> x is null)")
    blocks = max(1, -(-valid.count() // block))
    own = valid.select(F.size("v").alias("dim"), F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("own"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"), "id", F.col("v").cast("array<double>").alias("v"))
    cells = own.select("dim", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "v")

    def run(frame: pd.DataFrame) -> Iterator[pd.DataFrame]:
        frame = frame.sort_values(["own", "id"], kind="stable")
        side, ids = frame["own"].to_numpy(), frame["id"].to_numpy()
        v = np.stack(frame["v"].to_numpy()) if frame["dim"].iloc[0] else np.zeros((len(ids), 0))
        one = frame["i"].iloc[0] == frame["j"].iloc[0]
        second = 0 if one else int(np.searchsorted(side, side[0], "right"))
        if not one and side[0] != frame["i"].iloc[0]:
            return
        with np.errstate(all="ignore"):
            square = dots(v, v)
            near = v / np.sqrt(square)[:, None]
            for at in range(0, len(ids) if one else second, ROWS):
                to = min(at + ROWS, len(ids) if one else second)
                first = at if one else second
                a, b = np.nonzero(~(near[at:to] @ near[first:].T < least - 1e-9))
                a, b = a + at, b + first
                # In a cell of one block rows are in the order of their ids.
                ok = ids[a] < ids[b] if one else ids[a] != ids[b]
                a, b = a[ok], b[ok]
                c = dots(v[a], v[b]) / np.sqrt(square[a] * square[b])
                ok = ~(c < least)
                a, b, c = ids[a[ok]], ids[b[ok]], c[ok]
                yield pd.DataFrame({"query_id": np.minimum(a, b), "node_id": np.maximum(a, b), "cosine": c})

    found = cells.groupBy("dim", "i", "j").applyInPandas(lambda frame: pd.concat([*run(frame), empty()]), "query_id bigint, node_id bigint, cosine double")
    # A NaN comes back as a null.
    return found.withColumn("cosine", F.coalesce("cosine", F.lit(float("nan"))))


def empty() -> pd.DataFrame:
    return pd.DataFrame({"query_id": np.zeros(0, np.int64), "node_id": np.zeros(0, np.int64), "cosine": np.zeros(0)})
