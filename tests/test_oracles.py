"""Registered queries against their SQL on the smallest scale; search and study queries by a part of them."""

import glob
import math
import os
import random

import duckdb
import pytest

from graphmatch.plans import search_queries, study_queries, table_queries
from graphmatch.streaming import stream_queries

SF = "/root/testdata/sf0.001"
NAMES = [*table_queries.ORACLES, *stream_queries.ORACLES, *[n for n in study_queries.ORACLES if n.startswith(("metric", "base_single", "base_card", "coverage", "fold", "template_A0", "template_B01"))], *[n for n in search_queries.ORACLES if n.startswith(("tf_", "idx_", "plug_", "topk_chain", "topk_tri", "sketch"))]]


@pytest.fixture(scope="module")
def tables():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


def plain(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 6)
    return x


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, tables, name):
    module = next(m for m in (search_queries, study_queries, table_queries, stream_queries) if name in m.ORACLES)
    df = module.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    cur = tables.execute(module.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    want = sorted(repr([plain(r[names.index(c)]) for c in cols]) for r in cur.fetchall())
    assert got == want


def test_similar_docs_equal_brute_force_over_all_lengths(spark):
    rng = random.Random(4)
    vocabulary = [f"w{i}" for i in range(300)]
    texts = ["", "", " ", "one", "One", "one two", None, "a b c", "a b c d e f", "alone here"]
    for n in (3, 10, 60, 200, 400, 2000):
        base = [rng.choice(vocabulary[: max(6, n)]) for _ in range(n)]
        for share in (0, 0.2, 0.4, 0.6):
            texts.append(" ".join(rng.choice(vocabulary) if rng.random() < share else w for w in base))
    sets = [(i, set(x.lower().split(" "))) for i, x in enumerate(texts) if x is not None]
    want = {(i, j, round(len(s & u) / len(s | u), 6)) for i, s in sets for j, u in sets if i < j and 2 * len(s & u) >= len(s | u)}
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = [tuple(r) for r in table_queries.similar_docs(docs).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert any(len(texts[i]) >= 300 for i, _, _ in want)
