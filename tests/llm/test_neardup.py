import random

import numpy as np
import pyarrow as pa

from graphmatch.llm import neardup
from tests.llm.helpers import docs_of, empty, odd, words


def corpus(rng, n=120, copies=3):
    rows, group = [], {}
    for g in range(n):
        base = words(rng, rng.randint(40, 300))
        for c in range(copies if g % 2 else 1):
            w = list(base)
            for _ in range(int(0.05 * len(w)) if c else 0):
                w[rng.randrange(len(w))] = words(rng, 1)[0]
            group[len(rows)] = g
            rows.append((len(rows), " ".join(w)))
    return rows, group


def brute(rows, threshold):
    f, n, off = neardup.shingles(pa.array([t for _, t in rows]))
    df = np.bincount(f >> np.uint32(32 - neardup.DF_BITS), minlength=1 << neardup.DF_BITS)
    idf = neardup.idf_of(df, len(rows))
    w = n * idf[f >> np.uint32(32 - neardup.DF_BITS)]
    out = set()
    for i in range(len(rows)):
        for j in range(i):
            a, b = slice(off[j], off[j + 1]), slice(off[i], off[i + 1])
            if neardup.similarity(f[a], w[a], f[b], w[b]) >= threshold:
                out.add((rows[j][0], rows[i][0]))
    return out


def groups_of(pairs, ids):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in pairs:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids if find(i) != i}


def test_groups_against_brute_force(spark):
    rows, group = corpus(random.Random(4))
    want = groups_of(brute(rows, 0.6), [i for i, _ in rows])
    got = {r["doc_id"]: r["group_id"] for r in neardup.near_duplicates(docs_of(spark, rows)).collect()}
    assert len([i for i in want if got.get(i) == want[i]]) >= 0.98 * len(want)
    assert all(group[i] == group[g] for i, g in got.items())
    kept = {r["doc_id"] for r in neardup.one_of_each(docs_of(spark, rows)).collect()}
    assert kept == {i for i, _ in rows} - set(got)


def test_a_group_of_many_copies(spark):
    rng = random.Random(9)
    base = words(rng, 60)
    rows = []
    for i in range(1500):
        w = list(base)
        w[i % 60] = f"edit{i}"
        rows.append((i, " ".join(w)))
    got = {r["doc_id"]: r["group_id"] for r in neardup.near_duplicates(docs_of(spark, rows)).collect()}
    assert got == {i: 0 for i in range(1, 1500)}


def test_samples_agree_as_weighted_jaccard_says():
    rng = np.random.default_rng(0)
    f = np.sort(rng.choice(1 << 32, 400, replace=False)).astype(np.uint32)
    w = rng.uniform(1, 9, 400)
    a, b = np.arange(0, 300), np.arange(100, 400)
    sig = neardup.signatures(np.concatenate((f[a], f[b])), np.concatenate((w[a], w[b])), np.array([0, 300, 600]), 512)
    true = neardup.similarity(f[a], w[a], f[b], w[b])
    assert abs((sig[0] == sig[1]).mean() - true) < 0.07


def test_packed_vectors_come_back():
    f = np.array([255, 256, 512 << 8, 0xFFFFFF00], np.uint32)
    for n in (np.array([1, 1, 1, 1]), np.array([1, 3, 2, 65535]), np.array([1, 70000, 2, 1])):
        g, m = neardup.unpacked(neardup.packed(f, n))
        assert (g == f).all() and (m == n).all()
    assert len(neardup.unpacked(neardup.packed(f[:0], n[:0]))[0]) == 0


def test_components_of_a_long_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (101, 99)], "a bigint, b bigint")
    got = {r["doc_id"]: r["group_id"] for r in neardup.components(edges).collect()}
    assert got == {i: 0 for i in range(1, 41)} | {100: 99, 101: 99}


def test_leaders_across_batches():
    a, b = neardup.join_leaders(leaders := [], np.array([1, 2, 3, 4]), *(np.array(x, np.uint64) for x in ([0, 2**64 - 1, 1, 2**64 - 2], [0, 0, 0, 0])), 40)
    assert set(zip(a.tolist(), b.tolist())) == {(1, 2), (2, 3)} and [x[0] for x in leaders] == [1, 2]


def test_odd_rows(spark):
    docs = odd(spark)
    assert neardup.one_of_each(docs).count() == docs.count()
    assert neardup.one_of_each(docs).columns == docs.columns
    assert neardup.near_duplicates(empty(spark)).count() == 0


def test_long_unrelated_texts_do_not_look_alike():
    rng = np.random.default_rng(3)
    f = [np.unique(rng.integers(0, 1 << 32, 150_000).astype(np.uint32)) for _ in range(4)]
    f[3] = np.unique(np.concatenate((f[0][: len(f[0]) // 2], f[3][: len(f[3]) // 2])))
    sig = neardup.signatures(np.concatenate(f), np.ones(sum(map(len, f))), np.cumsum([0, *map(len, f)]), 96)
    assert (sig[0] == sig[1]).mean() < 0.03 and (sig[1] == sig[2]).mean() < 0.03
    true = neardup.similarity(f[0], np.ones(len(f[0])), f[3], np.ones(len(f[3])))
    assert abs((sig[0] == sig[3]).mean() - true) < 0.15


def test_texts_unlike_their_leader_are_compared_among_themselves(spark):
    rng = random.Random(31)
    base = words(rng, 200)
    rows = []
    # Copies in pairs; a pair is about half like the others, whose first text leads the buckets.
    for g in range(40):
        own = base[:138] + words(rng, 62)
        for c in range(2):
            w = list(own)
            w[150 + c] = f"edit{g}"
            rows.append((len(rows), " ".join(w)))
    want = brute(rows, 0.6)
    got = {r["doc_id"]: r["group_id"] for r in neardup.near_duplicates(docs_of(spark, rows)).collect()}
    truth = groups_of(want, [i for i, _ in rows])
    assert got == truth and len(got) >= 40


def test_rows_that_share_a_number(spark):
    rng = random.Random(32)
    a, b = words(rng, 60), words(rng, 60)
    rows = [(1, " ".join(a)), (2, " ".join(min(a, b))), (2, " ".join(max(a, b))), (3, " ".join(max(a, b))), (4, None), (4, "")]
    got = {r["doc_id"]: r["group_id"] for r in neardup.near_duplicates(docs_of(spark, rows)).collect()}
    assert got[3] == min(got[3], 2) and set(got) <= {2, 3}
    kept = [r["doc_id"] for r in neardup.one_of_each(docs_of(spark, rows)).collect()]
    assert kept.count(4) == 2
