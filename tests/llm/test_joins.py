import random
import re

import duckdb
import numpy as np
import pyarrow as pa

import corpus_pipeline
from graphmatch.llm import chain, decontam, neardup, packing, toxicity, vafile, winnow
from tests.llm.helpers import SCHEMA, docs_of, empty, odd, words


# Line deduplication


def brute_runs(rows, t=3, long=50):
    seen, gone = set(), {}
    for d, text in sorted((d, x) for d, x in rows if d is not None and x is not None):
        lines = [x.strip(" \t\r") for x in text.split("\n")]
        lines = [x for x in lines if x]
        for n in range(1, t + 1):
            for i in range(len(lines) - n + 1):
                key = tuple(lines[i : i + n])
                if n < t and len(re.findall(r"[^ \t\r]+", " ".join(key))) < long:
                    continue
                if key in seen:
                    gone.setdefault(d, set()).update(range(i, i + n))
                seen.add(key)
    return gone


def test_line_runs_against_brute_force(spark):
    rng = random.Random(2)
    pool = [" ".join(words(rng, 4)) for _ in range(40)]
    rows = []
    for d in range(150):
        text = []
        for _ in range(rng.randint(0, 6)):
            a = rng.randrange(36)
            text += pool[a : a + rng.randint(1, 5)] if rng.random() < 0.4 else [" ".join(words(rng, 4)), ""]
        rows.append((d, "\n".join(f"  {x}\r" if rng.random() < 0.1 else x for x in text)))
    want = brute_runs(rows)
    got = {}
    for r in winnow.repeated_runs(docs_of(spark, rows)).collect():
        got.setdefault(r["doc_id"], set()).update(range(r["start_line"], r["end_line"] + 1))
    assert got == want
    left = {r["doc_id"]: r["text"] for r in winnow.dedup_lines(docs_of(spark, rows)).collect()}
    for d, text in rows:
        solid = [x for x in text.split("\n") if x.strip(" \t\r")]
        rest = [x for i, x in enumerate(solid) if i not in want.get(d, ())]
        if want.get(d) and not rest:
            assert d not in left
        else:
            assert [x for x in left[d].split("\n") if x.strip(" \t\r")] == rest


def test_long_lines_count_alone_and_in_pairs(spark):
    rng = random.Random(4)
    pool = [" ".join(words(rng, rng.choice((2, 24, 26, 49, 50, 70)))) for _ in range(30)]
    rows = [(d, "\n".join(rng.choice(pool) if rng.random() < 0.7 else " ".join(words(rng, 5)) for _ in range(rng.randint(1, 5)))) for d in range(200)]
    rows += [(900, rows[0][1] + "\n" + rows[0][1])]
    want = brute_runs(rows)
    got = {}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    for r in winnow.repeated_runs(docs_of(spark, rows)).collect():
        got.setdefault(r["doc_id"], set()).update(range(r["start_line"], r["end_line"] + 1))
    spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == want and len(want) > 50
    line = pool[[len(x.split()) for x in pool].index(70)]
    assert [(r["doc_id"], r["text"]) for r in winnow.dedup_lines(docs_of(spark, [(1, line), (2, line), (3, f"own\n{line}")])).orderBy("doc_id").collect()] == [(1, line), (3, "own")]


def test_line_dedup_keeps_odd_rows(spark):
    docs = odd(spark)
    out = winnow.dedup_lines(docs)
    assert sorted(map(repr, out.collect())) == sorted(map(repr, docs.collect())) and out.columns == docs.columns
    assert winnow.dedup_lines(empty(spark)).count() == 0
    same = docs_of(spark, [(1, "a\nb\nc\nd"), (1, "a\nb\nc\nd"), (2, "a\nb\nc\nd\ne")])
    assert sorted((r["doc_id"], r["text"], r["n_chars"]) for r in winnow.dedup_lines(same).collect()) == [(1, "a\nb\nc\nd", 7), (1, "a\nb\nc\nd", 7), (2, "e", 1)]


# Fuzzy passages


def test_passages_of_over_fifty_words_are_found(spark):
    rng = random.Random(7)
    rows, planted = [], []
    shared = [words(rng, rng.randint(51, 90)) for _ in range(25)]
    for d in range(120):
        w = words(rng, rng.randint(20, 200))
        if d % 2:
            k = rng.randrange(25)
            p = list(shared[k])
            for _ in range(d % 3):
                p[rng.randrange(len(p))] = words(rng, 1)[0]
            i = rng.randrange(len(w))
            planted.append((k, d, i, i + len(p)))
            w[i:i] = p
        rows.append((d, " ".join(w)))
    got = chain.passages(docs_of(spark, rows)).collect()
    home = {d: k for k, d, _, _ in planted}
    assert all(home.get(r["doc_a"], -1) == home.get(r["doc_b"], -2) for r in got)
    covered = {r["doc_a"]: (r["start_a"], r["end_a"]) for r in got} | {r["doc_b"]: (r["start_b"], r["end_b"]) for r in got}
    many = {k for k in home.values() if sum(x == k for x in home.values()) > 1}
    want = [(d, i, j) for k, d, i, j in planted if k in many]
    hit = [d for d, i, j in want if d in covered and min(j, covered[d][1]) - max(i, covered[d][0]) >= 0.8 * (j - i)]
    assert len(hit) >= 0.95 * len(want)


def test_a_passage_of_many_texts(spark):
    rng = random.Random(8)
    p = words(rng, 60)
    rows = [(d, " ".join(words(rng, 20) + p + words(rng, 20))) for d in range(700)]
    got = chain.passages(docs_of(spark, rows)).collect()
    assert {x for r in got for x in (r["doc_a"], r["doc_b"])} == set(range(700))
    # All texts are different, and every pair of them has the passage.
    assert len({(r["doc_a"], r["doc_b"]) for r in got}) == len(got) == 700 * 699 // 2


def test_passages_of_all_pairs_and_copies(spark):
    rng = random.Random(23)
    line, header = words(rng, 20), words(rng, 25)
    p, q = words(rng, 45), words(rng, 45)
    rows = [(d, words(rng, 30) + p + words(rng, 30)) for d in range(12)]
    # Of these many texts with a line each three have a passage that goes on beside it, with every sixth word another.
    rows += [(100 + d, words(rng, 50) + line + words(rng, 50)) for d in range(60)]
    for d in range(3):
        rows.append((200 + d, words(rng, 30) + line + [x if i % 6 else words(rng, 1)[0] for i, x in enumerate(q[:36])] + words(rng, 30)))
    # The second place of the header in one text is that of the other's only one.
    rows += [(300, header + words(rng, 60) + header + q[:30] + words(rng, 20)), (301, words(rng, 15) + header + q[:30] + words(rng, 60) + header)]
    texts = [(d, " ".join(w)) for d, w in rows]
    copies = [(90, texts[0][1].upper()), (91, texts[0][1] + "."), (92, texts[70][1])]
    want = {(a, b) for a in range(12) for b in range(a + 1, 12)} | {(200, 201), (200, 202), (201, 202), (300, 301)}
    for sample, many in ((16, 4), (1, 3), (1, 1)):
        got = chain.passages(docs_of(spark, texts + copies), sample=sample, many=many).collect()
        pairs = {(r["doc_a"], r["doc_b"]) for r in got if not r["copy"]}
        assert want <= pairs and not {x for y in pairs for x in y} & {90, 91, 100}
        assert all(r["matched"] >= 40 and r["identity"] >= 0.75 for r in got)
        assert sorted(tuple(r)[:8] for r in got if r["copy"]) == [(0, 0, 105, 90, 0, 105, 105, 1.0), (0, 0, 105, 91, 0, 105, 105, 1.0), (92, 0, 120, texts[70][0], 0, 120, 120, 1.0)]
        assert [(r["start_a"], r["end_a"], r["start_b"], r["end_b"]) for r in got if (r["doc_a"], r["doc_b"]) == (300, 301)] == [(85, 140, 15, 70)]


def has_passage(a, b, min_words=40, identity=0.75, side=64):
    """Around some place of five equal words, as many words taken of both on a side."""
    places = {}
    for x in range(len(a) - 4):
        places.setdefault(a[x : x + 5].tobytes(), []).append(x)
    step = np.arange(side + 1)
    for y in range(len(b) - 4):
        for x in places.get(b[y : y + 5].tobytes(), []):
            left = np.array([chain.matched(a[max(x - n, 0) : x], b[max(y - n, 0) : y]) for n in step])
            right = np.array([chain.matched(a[x : x + n], b[y : y + n]) for n in step])
            n = left[:, None] + right[None]
            if ((n >= min_words) & (n >= identity * (step[:, None] + step[None]))).any():
                return True
    return False


def test_links_are_the_pairs_of_passages(spark):
    rng = random.Random(31)
    p, line, other = words(rng, 60), words(rng, 35), words(rng, 12)
    rows = [(d, words(rng, 20) + [x if rng.random() > 0.04 * (d % 6) else words(rng, 1)[0] for x in p] + words(rng, 20)) for d in range(50)]
    # Texts that repeat a line too short to be a passage make very many chains; in some a line or two goes on alike.
    for d in range(24):
        w = [y for i in range(15) for y in line + (other[: rng.randint(0, 12)] if i % 5 == d % 5 else words(rng, rng.randint(20, 30)))]
        rows.append((100 + d, w))
    texts = [(d, " ".join(w)) for d, w in rows]
    copies = [(200, texts[3][1].upper()), (201, texts[3][1] + "."), (203, " ".join(words(rng, 50))), (205, " ".join(words(rng, 39)))]
    copies += [(204, copies[2][1]), (206, copies[3][1]), (207, " ".join(words(rng, 80))), (None, texts[0][1]), (208, None)]
    docs = docs_of(spark, texts + copies)
    h, woff = chain.K.word_hashes(pa.array([x for _, x in texts]))
    by_key = dict(zip(chain.text_keys(h, woff).tolist(), (d for d, _ in texts), strict=True))
    of = {d: (h[woff[i] : woff[i + 1]] >> np.uint64(32)).astype(np.uint32) for i, (d, _) in enumerate(texts)}
    for sample, many in ((16, 4), (1, 1)):
        found = chain.passages(docs, sample=sample, many=many).collect()
        pairs = {(r["doc_a"], r["doc_b"]) for r in found if not r["copy"]}
        assert 500 < len(pairs) < 50 * 49 // 2 + 24 * 23 // 2
        assert {x for y in pairs for x in y} <= set(by_key.values())
        linked = {tuple(sorted((by_key[r["a"]], by_key[r["b"]]))) for r in chain.linked_texts(docs, sample=sample, many=many).collect()}
        # What passages() ends too early to see is a passage all the same.
        assert pairs <= linked and len(linked) < 50 * 49 // 2 + 24 * 23 // 2 and all(has_passage(of[a], of[b]) for a, b in sorted(linked - pairs)[:2])
        count = {d: sum(d in x for x in linked) for d in {y for x in linked for y in x}}
        first = {200: 3, 201: 3, 204: 203}
        want = {(d, d, 2 if d == 3 else 0, n) for d, n in count.items()} | {(200, 3, 2, count[3]), (201, 3, 2, count[3]), (203, 203, 1, 0), (204, 203, 1, 0)}
        assert {(r["doc_a"], r["doc_b"]) for r in found if r["copy"]} == {(b, a) for a, b in first.items()}
        got = [tuple(r) for r in chain.links(docs, sample=sample, many=many).collect()]
        assert len(got) == len(set(got)) and set(got) == want
    assert chain.links(odd(spark)).count() == chain.links(empty(spark)).count() == 0


def test_the_query_has_a_row_for_each_document(spark, tmp_path):
    rng = random.Random(8)
    p = words(rng, 60)
    rows = [(d, " ".join(words(rng, 20) + p + words(rng, 20))) for d in range(300)]
    docs_of(spark, [*rows, (300, rows[7][1])]).write.parquet(str(tmp_path / "documents.parquet"))
    # 44,850 pairs of different texts have the passage.
    got = sorted(tuple(r) for r in chain.op1_fuzzy_passages(spark, str(tmp_path)).collect())
    assert got == [(d, 7 if d == 300 else d, int(d in (7, 300)), 299) for d in range(301)]


def test_extensions_against_brute_force():
    rng = np.random.default_rng(4)
    own, others = rng.integers(2, 6, (60, 20)).astype(np.uint32), rng.integers(2, 6, (60, 20)).astype(np.uint32)
    others[:40, :14] = own[:40, :14]
    others[:20, 7] = 9
    own[::3, 15:], others[::4, 12:] = 0, 1
    for worth, got in zip((0.6, 0.75), chain.extensions(own, others, (0.6, 0.75)), strict=True):
        for a, b, row in zip(own, others, got.tolist(), strict=True):
            ways = [(-round(2 * chain.matched(a[:i], b[:j]) - worth * (i + j), 6), i, j) for i in range(21) for j in range(21)]
            top = min(ways)
            assert tuple(row[:2]) == top[1:] and row[2] == chain.matched(a[: row[0]], b[: row[1]])
    for identity in (0.75, 0.8):
        best, length, n = chain.dense(own, others, identity)
        for i, (a, b) in enumerate(zip(own, others, strict=True)):
            assert abs(best[i] - max(2 * chain.matched(a, b[:j]) - identity * j for j in range(21))) < 1e-4
            assert length[i] == max(j for j in range(21) if chain.matched(a[:j], b[:j]) >= identity * j)
            assert n[i] == chain.matched(a[: length[i]], b[: length[i]])


def test_words_that_go_on_against_brute_force():
    rng = np.random.default_rng(3)
    own, others = rng.integers(0, 7, (3, 64)), rng.integers(0, 7, (40, 64))
    own[0, 50:] = others[1, 30:] = 0
    who = rng.integers(0, 3, 40)
    got = chain.going_on(own, 7, who, others.T.copy(), 0.75)
    one = chain.going_on(own[:1], 7, None, others.T.copy(), 0.75)
    for i in range(40):
        for a, value in ((own[who[i]], got[i]), (own[0], one[i])):
            a = a[a > 0].astype(np.uint32)
            best = max(2 * chain.matched(a, others[i][:n][others[i][:n] > 0].astype(np.uint32)) - 0.75 * n for n in range(1, 65))
            assert max(best, 0) - 1e-3 <= value <= max(best, 0) + 3 * 0.75 + 1e-3


def test_words_around_a_line_of_many_texts(monkeypatch):
    rng = np.random.default_rng(4)
    n, line, passage = 600, rng.integers(5000, 9000, 15), rng.integers(5000, 9000, 60)
    # A quarter of the words are of a few that are everywhere; a dozen texts share more than the line.
    code = np.where(rng.random((n, 128)) < 0.25, rng.integers(1, 12, (n, 128)), rng.integers(12, 5000, (n, 128)))
    code[:, 64:79] = line
    for r in range(0, n, 50):
        code[r, 64:124] = np.where(rng.random(60) < 0.85, passage, code[r, 64:124])
    code[5, 90:] = code[6, :20] = 0
    key, run_of, block = np.arange(n), np.where(np.arange(n) % 3 == 0, 7, 0), np.arange(n) // 250
    key[9] = key[8]
    compared = []
    plain = chain.going_on
    monkeypatch.setattr(chain, "going_on", lambda own, size, who, others, identity: compared.append(others.shape[1]) or plain(own, size, who, others, identity))
    monkeypatch.setattr(chain, "COMPARED", 1 << 13)
    for rows in (np.arange(n), np.flatnonzero(block < 2)):
        second = len(rows) if len(rows) == n else int((block[rows] == 0).sum())
        c, k, p = code[rows], key[rows], run_of[rows]
        i, j = np.triu_indices(len(rows), 1)
        ok = (k[i] != k[j]) & ((p[i] != p[j]) | (p[i] == 0)) & ((second == len(rows)) | ((i < second) & (j >= second)))
        i, j = i[ok], j[ok]
        score = plain(c[:, 64:], 9000, i, c[:, 64:].T.copy()[:, j], 0.75) + plain(c[:, :64], 9000, i, c[:, :64].T.copy()[:, j], 0.75)
        want = set(zip(i[score >= 40 - 1e-3].tolist(), j[score >= 40 - 1e-3].tolist(), strict=True))
        compared.clear()
        found = [x for a, b in chain.alike_enough(c, p, k, second, 40, 0.75) for x in zip(a.tolist(), b.tolist(), strict=True)]
        assert len(found) == len(set(found)) and set(found) == want and len(want) > 10
        # Either side is a call; of all pairs few are compared word by word.
        assert sum(compared) < 0.1 * 2 * len(i)


def test_equal_words_through_places():
    rng = np.random.default_rng(9)
    n, rows = rng.integers(2, 9, 128), 90
    code = np.where(rng.random((rows, 128)) < rng.choice([0.0, 0.01, 0.05], (rows, 1)), 9, n)
    code[7, 90:] = code[8, 20:64] = 0
    text, run_of, half = np.arange(rows) // 2, np.where(rng.random(rows) < 0.7, 3, rng.integers(0, 3, rows)), 44
    words = np.concatenate((code[:, :64][:, ::-1], code[:, 64:]), 1)
    for second in (rows, half):
        got, want = chain.equal_words(code, run_of, text, second, 40), np.zeros((45, 45), bool)
        for i in range(rows):
            for j in range(i + 1, rows):
                if text[i] != text[j] and (run_of[i] != run_of[j] or run_of[i] == 0) and (second == rows or i < half <= j):
                    if any((words[i, a : a + 40] == words[j, a : a + 40]).all() and (words[i, a : a + 40] > 0).all() for a in range(24, 65, 8)):
                        want[text[i], text[j]] = want[text[j], text[i]] = True
        assert (got == want).all() and 100 < want.sum() < 1500


def test_a_run_of_one_word_in_many_texts(spark, monkeypatch):
    rng = random.Random(12)
    # Each run has from six to twenty places of its seed, one in eight words; the runs of the last ten are too short for a passage.
    rows = [(d, " ".join(words(rng, 20) + ["yes"] * (rng.randint(50, 160) if d < 40 else rng.randint(12, 25)) + words(rng, 20))) for d in range(50)]
    docs = docs_of(spark, rows)
    places = sum(1 + (len(x.split()) - 45) // 8 for _, x in rows)
    monkeypatch.setattr(chain, "BLOCK", 200)
    often, blocks = chain.frequent(docs, 5, 3, 1, 10)
    assert len(often) == 1 and blocks[0] > 1 and abs(blocks[0] - places / 200) < 2
    for n in (blocks, np.ones(1, np.int64)):
        got = chain.viable(chain.surroundings(docs, 5, 3, often, n), 40, 0.75).where("sure").collect()
        # A row for each pair, and not one for each two places.
        assert len(got) == len({(r["a"], r["b"]) for r in got}) == 40 * 39 // 2
    assert {tuple(r) for r in chain.links(docs, sample=1, many=10).collect()} == {(d, d, 0, 39) for d in range(40)}


def test_bounds_of_what_is_beside_a_chain():
    rng = np.random.default_rng(6)
    own = rng.integers(2, 12, (80, 48)).astype(np.uint32)
    others = np.where(rng.random((80, 48)) < rng.random((80, 1)), own, rng.integers(2, 12, (80, 48))).astype(np.uint32)
    every, both = chain.in_common(own, others)
    assert (chain.present(own, others, 0.75) >= np.maximum((2.0 * every - 0.75 * np.arange(1, 49)[:, None]).max(0), 0) - 1e-3).all()
    middle, wide = rng.integers(6, 40, 80), rng.integers(6, 40, 80) + 4
    middle = np.minimum(middle, wide)
    got = chain.extensible(every, every[:, ::-1], middle, wide, 40, 0.75)
    for r in range(80):
        f, g = [0, *every[:, r].tolist()], [0, *every[:, 79 - r].tolist()]
        assert got[r] == any(middle[r] + f[a] + g[b] >= max(40, 0.75 * (wide[r] + a + b)) for a in range(49) for b in range(49))
    assert 5 < got.sum() < 75


def brute_chain(segments, gap):
    segments, best = sorted(segments), []
    for i, (x, y, n) in enumerate(segments):
        best.append(max([n, *(best[j] + n - gap * (x - a - m + y - b - m) for j, (a, b, m) in enumerate(segments[:i]) if a + m <= x and b + m <= y)]))
    return max(best)


def test_chains_are_the_best():
    rng = random.Random(1)
    for _ in range(200):
        segs = list({(rng.randrange(60), rng.randrange(60), rng.randint(3, 9)) for _ in range(rng.randint(1, 9))})
        assert abs(chain.chain(segs, 0.1)[0][4] - brute_chain(segs, 0.1)) < 1e-9


def test_longest_common_subsequence():
    rng = random.Random(1)
    for _ in range(200):
        a, b = ([rng.randrange(5) for _ in range(rng.randint(1, 20))] for _ in range(2))
        t = np.zeros((len(a) + 1, len(b) + 1), int)
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1, j + 1] = t[i, j] + 1 if x == y else max(t[i, j + 1], t[i + 1, j])
        assert decontam.lcs(a, b) == t[-1, -1]
        assert 0 <= chain.matched(np.array(a, np.uint32), np.array(b, np.uint32)) <= t[-1, -1]
        assert chain.matched(np.array(a, np.uint32), np.array(b, np.uint32)) == t[-1, -1]


def edited(rng, p, rate, vocabulary):
    """The words with a share of them replaced, left out or followed by another."""
    out = []
    for x in p:
        r = rng.random()
        out += [rng.choice(vocabulary)] if r < 0.7 * rate else [] if r < 0.85 * rate else [x, rng.choice(vocabulary)] if r < rate else [x]
    return out


def common_words(a, b):
    return chain.matched(*(np.array([hash(x) & 0xFFFFFFFF for x in v], np.uint32) for v in (a, b)))


def best_local(a, b, worth):
    """The words in common and the length of the local alignment with the most 2 * matches - worth * words, by plain dynamic programming."""
    row, best = [(0.0, 0, 0, 0)] * (len(b) + 1), (0.0, 0, 0, 0)
    for x in a:
        new = [(0.0, 0, 0, 0)]
        for j, y in enumerate(b):
            way = [(0.0, 0, 0, 0), (row[j + 1][0] - worth, row[j + 1][1], row[j + 1][2] + 1, row[j + 1][3]), (new[j][0] - worth, new[j][1], new[j][2], new[j][3] + 1)]
            if x == y:
                way.append((row[j][0] + 2 - 2 * worth, row[j][1] + 1, row[j][2] + 1, row[j][3] + 1))
            new.append(max(way))
        row = new
        best = max(best, max(row))
    return best[1], max(best[2], best[3])


def test_passages_against_brute_force(spark):
    rng = random.Random(17)
    vocabulary = words(rng, 2000)
    pick = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    shared = [pick(rng.randint(50, 70)) for _ in range(14)]
    rows = []
    for d in range(44):
        w = pick(rng.randint(10, 70))
        if d < 36:
            i = rng.randrange(len(w))
            w[i:i] = edited(rng, shared[d % 14], rng.choice((0, 0.05, 0.1, 0.15)), vocabulary)
        rows.append((d, w))
    rows.append((44, edited(rng, rows[43][1], 0.05, vocabulary)))
    docs = docs_of(spark, [(d, " ".join(w)) for d, w in rows])
    got = chain.passages(docs).collect()
    for r in got:
        a, b = rows[r["doc_a"]][1][r["start_a"] : r["end_a"]], rows[r["doc_b"]][1][r["start_b"] : r["end_b"]]
        assert 40 <= r["matched"] <= common_words(a, b) and abs(r["identity"] - r["matched"] / max(len(a), len(b))) < 1e-6 and r["identity"] >= 0.75
    want = set()
    for i, a in rows:
        for j, b in rows[i + 1 :]:
            n, size = best_local(a, b, 0.75) if len(set(a) & set(b)) >= 30 else (0, 1)
            if n >= 40 and n >= 0.75 * size:
                want.add((i, j))
    # A group is linked through first and previous texts: every pair of brute force is in one component.
    root = list(range(45))
    for r in got:
        x, y = root[r["doc_a"]], root[r["doc_b"]]
        root = [min(x, y) if v in (x, y) else v for v in root]
    # What is reported satisfies the definition (above); the best alignment by the sum is not the only one that does.
    assert len([1 for i, j in want if root[i] == root[j]]) >= 0.97 * len(want) and len(want) > 20


def test_recall_of_edited_passages(spark):
    rng = random.Random(5)
    vocabulary = words(rng, 3000)
    pick = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    rows, cases = [], {}
    for n in (60, 100):
        for rate in (0.05, 0.1, 0.15, 0.2, 0.25):
            for _ in range(60):
                p = pick(n)
                q = edited(rng, p, rate, vocabulary)
                m = common_words(p, q)
                if m >= 40 and m >= 0.75 * max(n, len(q)):
                    cases[len(rows)] = (n, rate)
                    rows += [(len(rows), " ".join(pick(30) + p + pick(30))), (len(rows) + 1, " ".join(pick(50) + q + pick(10)))]
    got = {(r["doc_a"], r["doc_b"]) for r in chain.passages(docs_of(spark, rows)).collect()}
    assert got <= {(d, d + 1) for d in cases}
    for case in set(cases.values()):
        own = [d for d in cases if cases[d] == case]
        assert np.mean([(d, d + 1) in got for d in own]) >= 0.9, case


def test_repeats_within_a_text_and_rows_by_document(spark):
    rng = random.Random(19)
    p, q = words(rng, 60), words(rng, 60)
    rows = [(1, " ".join(words(rng, 30) + p + words(rng, 30) + p)), (2, " ".join(words(rng, 10) + q)), (3, " ".join(q + words(rng, 20))), (3, " ".join(q + words(rng, 20)) + " zz")]
    got = [tuple(r)[:6] for r in chain.passages(docs_of(spark, rows)).collect()]
    assert got == [(2, 10, 70, 3, 0, 60)]
    assert sorted(tuple(r)[:6] for r in chain.passages(docs_of(spark, rows), within=True).collect()) == [(1, 30, 90, 1, 120, 180), (2, 10, 70, 3, 0, 60)]
    both = chain.by_document(chain.passages(docs_of(spark, rows)))
    assert sorted(tuple(r)[:6] for r in both.collect()) == [(2, 10, 70, 3, 0, 60), (3, 0, 60, 2, 10, 70)] and both.dtypes[0] == ("doc_id", "bigint")


def test_passages_odd_rows(spark):
    assert chain.passages(odd(spark)).count() == 0
    assert chain.passages(empty(spark)).count() == 0


# Exact top-k


def test_nearest_against_brute_force(spark):
    rng = np.random.default_rng(3)
    v = rng.standard_normal((400, 16)).astype(np.float32)
    v[50] = v[51] = v[52]
    v[60] = 0
    rows = [(int(i), [float(x) for x in v[i]], "z") for i in range(len(v))]
    rows += [rows[5], (None, rows[0][1], "z"), (901, None, "z"), (902, [], "z"), (903, [1.0, 2.0], "z"), (904, [float("nan")] * 16, "z"), (905, [None] * 16, "z")]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, low string")
    for block in (64, 8192):
        got = {}
        for r in vafile.nearest(df, k=7, block=block).collect():
            got.setdefault(r["query_id"], {})[r["rank"]] = (r["neighbour_id"], r["distance"])
        assert set(got) == set(range(400))
        d = np.sqrt(((v[:, None, :].astype(np.float64) - v[None]) ** 2).sum(2))
        for i in range(400):
            order = sorted((x, j) for j, x in enumerate(d[i]) if j != i)[:7]
            assert [got[i][k + 1][0] for k in range(7)] == [j for _, j in order]
            assert np.allclose([got[i][k + 1][1] for k in range(7)], [x for x, _ in order], atol=1e-6)
    assert vafile.nearest(df.where("vec_id < 3"), k=7).count() == 6
    assert vafile.nearest(df.where("false")).count() == 0


def test_nearest_of_some_among_all(spark, tmp_path):
    rng = np.random.default_rng(9)
    v = rng.standard_normal((1210, 8)).astype(np.float32)
    v[51] = v[50]
    df = spark.createDataFrame([(int(i), [float(x) for x in v[i]]) for i in range(len(v))], "vec_id bigint, embedding array<float>")
    whole = vafile.nearest(df, k=7).where("query_id % 50 = 0").collect()
    for block in (8, 100, 8192):
        assert sorted(vafile.nearest(df, k=7, block=block, every=50).collect()) == sorted(whole)
    assert {r["query_id"] for r in whole} == set(range(0, 1210, 50)) and any(r["neighbour_id"] % 50 for r in whole)
    assert vafile.nearest(df.where("vec_id % 50 > 0"), k=7, every=50).count() == 0
    df.write.parquet(str(tmp_path / "embeddings.parquet"))
    got = sorted(tuple(r) for r in vafile.op2_exact_topk(spark, str(tmp_path)).collect())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    want = sorted(con.execute(vafile.OP2_SQL).fetchall())
    assert [x[:3] for x in got] == [x[:3] for x in want] and np.allclose([x[3] for x in got], [x[3] for x in want], atol=1e-6)


# Decontamination


def test_leaks_and_paraphrases_are_found(spark):
    rng = random.Random(6)
    items = [(k, " ".join(words(rng, rng.randint(15, 60))) + ".") for k in range(30)] + [(90, None), (91, "..."), (92, items_dup := "x"), (92, items_dup)]
    rows, want = [], set()
    for d in range(400):
        w = words(rng, rng.randint(10, 300))
        if d % 4 == 0:
            k = rng.randrange(30)
            p = items[k][1].split()
            if d % 8 == 0:
                for _ in range(max(1, len(p) // 8)):
                    p[rng.randrange(len(p))] = words(rng, 1)[0]
                p.insert(len(p) // 2, "inserted")
            i = rng.randrange(len(w))
            w[i:i] = [x.upper() if d % 3 else x for x in p]
            want.add((d, k))
        rows.append((d, " ".join(w)))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(docs_of(spark, rows), bench).collect()}
    assert got <= want and len(got) >= 0.97 * len(want)
    left = {r["doc_id"] for r in decontam.without_leaks(docs_of(spark, rows), bench).collect()}
    assert left == set(range(400)) - {d for d, _ in got}


def test_leaks_of_long_items_are_found(spark):
    rng = random.Random(8)
    sizes = [20, 100, 200, 320, 500, 1000, 2000]
    items = [(k, " ".join(words(rng, n))) for k, n in enumerate(sizes)]
    rows, want = [(d, " ".join(words(rng, rng.randint(10, 600)))) for d in range(300)], set()
    for k, n in enumerate(sizes):
        for edited in (False, True):
            p = items[k][1].split()
            if edited:
                for i in rng.sample(range(n), n // 8):
                    p[i] = words(rng, 1)[0]
            d = len(rows)
            rows.append((d, " ".join(words(rng, 37) + p + words(rng, 150))))
            want.add((d, k))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontam.leaks(docs_of(spark, rows), bench).collect()} == want
    assert decontam.without_leaks(docs_of(spark, rows), bench).count() == 300


def test_paraphrases_by_synonyms_are_found(spark):
    rng = random.Random(41)
    filler = words(rng, 4000)
    items, synonym = [], {}
    for k in range(20):
        p = [f"it{k}w{i}" for i in range(24)]
        synonym |= {w: f"syn{w}" for w in p}
        items.append((k, " ".join(p)))
    rows, near, far = [], set(), set()
    pick = lambda n: [rng.choice(filler) for _ in range(n)]

    def half(k, share):
        p = items[k][1].split()
        swap = set(rng.sample(range(24), round(share * 24)))
        return [synonym[w] if i in swap else w for i, w in enumerate(p)]

    for d in range(600):
        w = pick(rng.randint(60, 160))
        if d < 400:  # texts on the subjects of the items, in either word, in any order
            p = half(d % 20, 0.5)
            rng.shuffle(p)
            w[30:30] = p
        elif d < 460:
            w[20:20] = half(d % 20, 0.5)
            near.add((d, d % 20))
        elif d < 480:  # without the words that keep company: half of an item among unknown words
            w[20:20] = [x if i % 2 else f"odd{d}x{i}" for i, x in enumerate(items[d % 20][1].split())]
            far.add((d, d % 20))
        rows.append((d, " ".join(w)))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(docs_of(spark, rows), bench).collect()}
    assert len(got & near) >= 0.9 * len(near), len(got & near)
    assert not got & far and len(got - near) <= 0.05 * 540, sorted(got - near)[:5]
    # By words alone half of an item is not enough.
    assert not {(r["doc_id"], r["item_id"]) for r in decontam.leaks(docs_of(spark, rows), bench, paraphrase=2.0).collect()} & near


def test_benchmark_terms_that_begin_alike():
    rng = np.random.default_rng(2)
    pool = np.unique(rng.integers(0, 1 << 64, 900, np.uint64) | rng.integers(0, 2, 900, np.uint64) << np.uint64(63))
    pool = np.unique(np.concatenate((pool, pool[:300] + np.uint64(1), pool[:300] + np.uint64(5), np.array([0, (1 << 64) - 1], np.uint64))))
    h = rng.choice(pool, 5000)
    for vocabulary in (pool[::2], pool[1::3], pool[:1], pool[-1:]):
        i, j = decontam.benchmark_terms(h, vocabulary, decontam.term_filter(vocabulary))
        assert i.tolist() == np.flatnonzero(np.isin(h, vocabulary)).tolist() and (vocabulary[j] == h[i]).all()


def test_few_places_are_searched_for_leaks(spark, monkeypatch):
    rng = random.Random(12)
    few, items = words(rng, 40), [(k, words(rng, 30)) for k in range(8)]
    rows = [(d, [rng.choice(few) if rng.random() < 0.5 else rng.choice(items[d % 8][1]) if rng.random() < 0.3 else words(rng, 1)[0] for _ in range(300)]) for d in range(80)]
    rows += [(100 + k, words(rng, 40) + w + words(rng, 40)) for k, w in items]
    items = [(k, w + few[:10]) for k, w in items]
    texts = [" ".join(w) for _, w in rows]
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in items], "item_id bigint, text string")
    finder = decontam.Finder(docs_of(spark, [(d, x) for (d, _), x in zip(rows, texts, strict=True)]), bench, None, 0.3, 0.35, 0.6, 0.5, 0.01)
    sought, plain = [], np.searchsorted
    monkeypatch.setattr(np, "searchsorted", lambda a, v, *more, **options: sought.append(np.size(v)) or plain(a, v, *more, **options))
    found = finder.search(pa.array(texts))
    assert {(80 + k, k) for k in range(8)} <= {x[:2] for x in found}
    # Once for each product of a segment and an item, and for what has enough of the item; not for each word that is a term.
    assert sum(sought) < 0.25 * sum(len(w) for _, w in rows), (sum(sought), sum(len(w) for _, w in rows))


def test_leaks_in_the_documents(spark):
    from graphmatch.llm import text as K

    sf = "/root/testdata/sf0.01"
    docs, bench = K.table(spark, sf, "documents"), K.table(spark, sf, "benchmark")
    squeeze = lambda t: " ".join(t.split())
    text = {r["doc_id"]: squeeze(r["text"]) for r in docs.collect()}
    want = {(d, r["item_id"]) for r in bench.collect() for d, t in text.items() if squeeze(r["text"]) in t}
    got = {(r["doc_id"], r["item_id"]) for r in decontam.leaks(docs, bench).collect()}
    assert want <= got and len(got) <= 1.2 * len(want) + 2


def test_leaks_odd_rows(spark):
    bench = spark.createDataFrame([(1, "some words of an item here")], "item_id bigint, text string")
    assert decontam.without_leaks(odd(spark), bench).count() == odd(spark).count()
    assert decontam.leaks(empty(spark), bench).count() == 0
    assert decontam.without_leaks(odd(spark), bench.where("false")).count() == odd(spark).count()


# Packing


def test_bounds_and_best_fit():
    rng = np.random.default_rng(5)
    for _ in range(60):
        c = int(rng.integers(10, 60))
        x = rng.integers(1, c + 1, rng.integers(1, 40))
        where, used = packing.best_fit(x, c)
        assert (np.bincount(where, x, len(used)).astype(int) == used).all() and used.max() <= c
        assert -(-x.sum() // c) <= packing.lower_bound(x, c) <= len(used)
    assert packing.lower_bound(np.array([6, 6, 6]), 10) == 3
    assert packing.lower_bound(np.array([4] * 5), 10) == 3
    assert packing.lower_bound(np.zeros(0, np.int64), 10) == 0
    # Brute-force optimum on small cases.
    def least(x, c):
        x = sorted(x, reverse=True)
        best = [len(x)]

        def go(i, bins):
            if len(bins) >= best[0]:
                return
            if i == len(x):
                best[0] = len(bins)
                return
            for b in range(len(bins)):
                if bins[b] + x[i] <= c:
                    bins[b] += x[i]
                    go(i + 1, bins)
                    bins[b] -= x[i]
            go(i + 1, [*bins, x[i]])

        go(0, [])
        return best[0]

    for _ in range(40):
        x = rng.integers(1, 20, 7)
        assert packing.lower_bound(x, 20) <= least(x.tolist(), 20)


def test_packing_holds_every_word(spark):
    rng = random.Random(3)
    rows = [(d, " ".join(["w"] * rng.choice((0, 1, 30, 90, 100, 101, 450)))) for d in range(800)] + [(None, "a b c"), (5000, None), (5001, " \n "), (5002, "x y"), (5002, "x y")]
    got = packing.pack(docs_of(spark, rows), capacity=100, part=150).collect()
    bins, words_of = {}, {}
    for r in got:
        if r["bin_id"] is None:
            assert r["size"] == 0
        else:
            bins.setdefault(r["bin_id"], []).append(r)
            words_of[r["doc_id"]] = words_of.get(r["doc_id"], 0) + r["size"]
    assert all(sum(r["size"] for r in b) == b[0]["used"] <= 100 for b in bins.values())
    want = {}
    for d, t in rows:
        if t and t.split():
            want[d] = want.get(d, 0) + len(t.split())
    assert words_of == want
    assert {r["doc_id"] for r in got if r["bin_id"] is None} == {d for d, t in rows if not (t or "").split()}
    total = sum(want.values())
    assert len(bins) <= -(-total // 100) * 1.05 + 1
    assert packing.pack(empty(spark)).count() == 0
    assert packing.pack(odd(spark)).where("bin_id is null").count() == 5


# The pipeline


def test_pipeline_against_brute_force(spark, tmp_path):
    rng = random.Random(12)
    rows = []
    for d in range(160):
        rows.append((d, "\n".join(" ".join(words(rng, 9)) for _ in range(rng.randint(4, 9)))))
    bench = [(0, " ".join(words(rng, 30))), (1, " ".join(words(rng, 20)))]
    rows[10] = (10, rows[10][1] + "\nyou stupid worthless idiot")
    rows[20] = (20, rows[20][1] + "\n" + "\n".join(rows[3][1].split("\n")[:3]))
    w = rows[4][1].replace("\n", " ").split(" ")
    w[7] = "changed"
    rows[30] = (30, " ".join(w))
    rows[40] = (40, rows[5][1])
    rows[50] = (50, rows[50][1] + " " + bench[0][1])
    rows += [(200, None), (201, ""), (None, "kept text of no number")]
    docs_of(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(bench, "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    left = {r["doc_id"] for r in got}
    assert left == {d for d, _ in rows} - {10, 30, 40, 50}
    size = {}
    for r in got:
        size[r["doc_id"]] = size.get(r["doc_id"], 0) + r["size"]
    assert size[20] == len(rows[20][1].split()) - len("\n".join(rows[3][1].split("\n")[:3]).split())
    assert all(size[d] == len((t or "").split()) for d, t in rows if d in left and d != 20)


def test_stages_keep_the_columns(spark, tmp_path):
    docs = docs_of(spark, [(1, "a b c"), (2, None)])
    spark.createDataFrame([(1, "some item")], "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, str(tmp_path)).columns == [c.split()[0] for c in SCHEMA.split(", ")]
    assert neardup.one_of_each(docs).count() == toxicity.without_toxic(docs).count() == 2
    assert pa is not None
