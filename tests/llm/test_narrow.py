import random
import re

import numpy as np
import pyarrow as pa
import pytest

from graphmatch.llm import chat, langid, pii, toxicity
from graphmatch.llm import text as K
from tests.llm.helpers import docs_of, empty, odd, words


def damerau(a, b):
    d = {(i, -1): i + 1 for i in range(-1, len(a))} | {(-1, j): j + 1 for j in range(-1, len(b))}
    for i in range(len(a)):
        for j in range(len(b)):
            d[i, j] = min(d[i - 1, j] + 1, d[i, j - 1] + 1, d[i - 1, j - 1] + (a[i] != b[j]))
            if i and j and a[i] == b[j - 1] and a[i - 1] == b[j]:
                d[i, j] = min(d[i, j], d[i - 2, j - 2] + 1)
    return d[len(a) - 1, len(b) - 1]


def test_words_of_a_batch_are_those_of_a_regex():
    texts = ["Ab, cd.\nef", None, "", "é“x”y", "a1 b2", "ÀÉ Ü", "x" * 50]
    data, off = K.flat(pa.array(texts))
    s, e, woff = K.spans(K.word_mask(data), off)
    low = K.fold(data)
    got = [[low[a:b].tobytes().decode() for a, b in zip(s[x:y], e[x:y])] for x, y in zip(woff[:-1], woff[1:])]
    assert got == [re.findall(r"[^\W_]+", (t or "").lower()) for t in texts]
    h, _ = K.word_hashes(pa.array(["Same word same WORD other"]))
    assert h[0] == h[2] and h[1] == h[3] and len(set(h.tolist())) == 3


def test_window_minima_cover_each_window():
    rng = np.random.default_rng(1)
    v, g = rng.integers(0, 9, 200).astype(np.uint64), np.repeat([0, 1, 2], [120, 3, 77])
    pick = set(K.window_minima(v, g, 5).tolist())
    for i in range(196):
        if g[i] == g[i + 4]:
            assert any(j in pick and v[j] == v[i : i + 5].min() for j in range(i, i + 5))
    assert pick & {120, 121, 122}


def test_automaton_accepts_what_edit_distance_does():
    terms = ["idiot", "stupid", "scum", "worthless"]
    machine = toxicity.automaton(terms)
    rng = random.Random(3)
    found = {}
    pool = set(terms)
    for t in terms:
        for _ in range(300):
            w = list(t)
            for _ in range(rng.randint(1, 2)):
                i = rng.randrange(1, len(w))
                k = rng.randrange(4)
                w[i : i + 1] = [[], [rng.choice("abcdiot")], [w[i], rng.choice("abcdiot")], [w[i - 1]]][k]
            pool.add("".join(w))
    for w in sorted(pool):
        s, e, woff, hit, term, edits = toxicity.matches(*K.flat(pa.array([w])), machine)
        near = [(damerau(w, t), n) for n, t in enumerate(terms) if w[:1] == t[0] and damerau(w, t) <= (1 if len(t) >= 5 else 0)]
        assert bool(len(hit)) == bool(near), w
        if near:
            assert int(edits[0]) == min(near)[0], w


def test_toxicity_separates_quotation_from_abuse(spark):
    rows = [(1, "you are an idiot"), (2, 'he said "idiot" and was wrong'), (3, "a stup1d, w0rthless thing"), (4, "the closer clown of trousers"), (5, "stuipd and pathetc people"), (6, "nothing here"), (7, 'the word "moron" is an insult'), (8, "idiom"), (10, "whre whre whre the whre"), (9, "st*pid you m0ron")]
    got = {r["doc_id"] for r in toxicity.rejected(docs_of(spark, rows)).collect()}
    assert got == {1, 3, 4, 5, 9}
    left = {r["doc_id"] for r in toxicity.without_toxic(docs_of(spark, rows)).collect()}
    assert left == {2, 6, 7, 8, 10}


def test_toxicity_counts_every_near_miss_in_its_window(spark):
    calm = " ".join(["calm"] * 3000)
    rows = [(1, "stuipd stuipd people"), (2, f"a stuipd start {calm} you stuipd pathetc people"), (3, f"stuipd {calm} stuipd"), (4, "whre whre you whre"), (5, "whre pathetc"), (6, "a stuipd start")]
    assert {r["doc_id"] for r in toxicity.rejected(docs_of(spark, rows)).collect()} == {1, 2, 5}
    assert {r["doc_id"]: r["n_misspelt"] for r in toxicity.assess(docs_of(spark, rows)).collect()} == {1: 2, 2: 3, 3: 2, 4: 3, 5: 2, 6: 1}


def test_toxicity_finds_the_labelled(spark):
    docs = K.table(spark, "/root/testdata/sf0.01", "documents")
    bad = re.compile(r"\b(?:idiot|stupid|moron|loser|trash|scum|pathetic|worthless|disgusting|clown)\b")
    brute = {r["doc_id"] for r in docs.collect() if bad.search(r["text"].lower())}
    got = {r["doc_id"] for r in toxicity.rejected(docs).collect()}
    assert len(got & brute) >= 0.98 * len(brute)
    assert len(got - brute) <= 0.02 * len(got) + 1


def held_out(docs, labels):
    """Recall and false alarms by language on odd doc_ids, of a lexicon learned from even ones."""
    even = labels.where("doc_id % 2 = 0")
    got = {r["doc_id"] for r in toxicity.rejected(docs, labels=even).collect()}
    out = {}
    for r in docs.join(labels.where("doc_id % 2 = 1"), "doc_id").collect():
        hit = out.setdefault((r["lang"], r["toxic"]), [0, 0])
        hit[0] += r["doc_id"] in got
        hit[1] += 1
    return {k: a / b for k, (a, b) in out.items()}


def test_toxicity_of_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    got = held_out(K.table(spark, sf, "documents"), K.table(spark, sf, "labels"))
    for lang in ("en", "de", "fr", "es"):
        assert got[lang, 1] >= 0.85, got
        assert got[lang, 0] <= 0.03, got


def test_a_lexicon_is_learned_by_language(spark):
    rng = random.Random(11)
    rows, labels = [], []
    for d in range(600):
        w, lang = words(rng, 120), ("xx", "yy")[d % 2]
        toxic = d % 5 == 0
        if toxic:
            for k in range(3):
                w.insert(rng.randrange(len(w)), ("wîrtz" + rng.choice(["ung", "er", "ò", "ol"])) if d % 2 else "grompft")
        if d % 40 == 7:
            w.insert(3, "wîrtz")
        rows.append((d, " ".join(w), lang, "s", 0))
        labels.append((d, int(toxic), "z"))
    labels += [(5, None, "z"), (None, 1, "z"), (9999, 1, "z"), (7, 0, "z"), (8, 3, "z")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    marks = spark.createDataFrame(labels, "doc_id bigint, toxic int, text string")
    fitted = toxicity.fit(docs, marks)
    assert sorted(fitted.names[fitted.typed :]) == ["grompft", "wîrtz*"] and fitted.weights[fitted.typed :] == [1.0, 1.0]
    got = {r["doc_id"] for r in toxicity.rejected(docs, labels=marks).collect()}
    assert got == {d for d in range(600) if d % 5 == 0}
    assert {r["doc_id"] for r in toxicity.without_toxic(docs, labels=marks).collect()} == set(range(600)) - got
    assert toxicity.fit(docs, marks.where("false")).names == toxicity.fit(docs, marks.where("toxic = 1")).names == toxicity.LEXICON
    assert toxicity.without_toxic(odd(spark), labels=marks).count() == odd(spark).count()


def test_copies_of_one_toxic_text_teach_no_terms(spark):
    rng = random.Random(12)
    base = words(rng, 80)
    rows, labels = [], []
    for d in range(300):
        w = words(rng, 80)
        if d % 3 == 0:
            w = list(base)
            w[rng.randrange(80)] = words(rng, 1)[0]
        rows.append((d, " ".join(w)))
        labels.append((d, int(d % 3 == 0)))
    fitted = toxicity.fit(docs_of(spark, rows), spark.createDataFrame(labels, "doc_id bigint, toxic int"))
    assert fitted.names == toxicity.LEXICON


def brute_score(text, terms, common, window=8, misspelt=0.8):
    """The score as its definition has it: plain words of ASCII letters, one line."""
    found = [(m.group().lower(), m.start()) for m in re.finditer(r"[A-Za-z]+", text)]
    marks = [m.span() for m in re.finditer(r'"[^"]*"', text)]
    w = [x for x, _ in found]
    hits = []
    for i, (x, at) in enumerate(found):
        near = sorted((damerau(x, t), n) for n, t in enumerate(terms) if x[0] == t[0] and damerau(x, t) <= (1 if len(t) >= 5 else 0))
        if not near or near[0][0] and (x in common or x in toxicity.ORDINARY):
            continue
        unsure = near[0][0] and any(damerau(x, o) <= 1 for o in toxicity.ORDINARY)
        quoted = any(a <= at < b for a, b in marks)
        weight = (misspelt if near[0][0] else 1.0) * (0.3 if quoted else 1) * (0.5 if any(y in toxicity.QUOTING for y in w[max(0, i - window) : i]) else 1)
        if not quoted and not unsure and any(y in toxicity.ADDRESS for y in w[max(0, i - window) : i] + w[i + 1 : i + 1 + window]):
            weight *= 1.25
        hits.append((i, weight, near[0][1] if unsure else -1))
    best = 0.0
    for i, _, _ in hits:
        inside = [h for h in hits if i - 2 * window <= h[0] <= i]
        doubt = {t: max(v for _, v, u in inside if u == t) for _, _, t in inside if t >= 0}
        best = max(best, sum(v for _, v, t in inside if t < 0) + sum(doubt.values()))
    return round(best, 6)


def test_toxicity_scores_against_brute_force(spark):
    rng = random.Random(21)
    near = ["idoit", "stuipd", "moro", "pathetc", "worthles", "whre", "lovers", "clwn", "scam", "filhty", "whre", "losser"]
    rows = []
    for d in range(500):
        w = words(rng, rng.randint(1, 60))
        for _ in range(rng.randint(0, 6)):
            pool = (toxicity.LEXICON[:40], near, ["you", "said", "word", "your"])[rng.randrange(3)]
            x = rng.choice(pool)
            w.insert(rng.randrange(len(w) + 1), f'"{x}"' if rng.random() < 0.15 else x.capitalize() if rng.random() < 0.2 else x)
        rows.append((d, " ".join(w)))
    docs = docs_of(spark, rows)
    fitted = toxicity.fit(docs)
    # A near miss is common where over half as many texts hold it as hold its term, and five at least.
    df = {}
    for _, t in rows:
        for x in set(re.findall("[a-z]+", t.lower())):
            df[x] = df.get(x, 0) + 1
    want = set()
    for x, n in df.items():
        close = sorted((damerau(x, t), k) for k, t in enumerate(toxicity.LEXICON) if x[0] == t[0] and len(t) >= 5 and damerau(x, t) == 1)
        if x not in toxicity.LEXICON and close and n >= 5 and n > 0.5 * df.get(toxicity.LEXICON[close[0][1]], 0):
            want.add(x)
    assert fitted.common == want and want
    got = {r["doc_id"]: r["score"] for r in toxicity.assess(docs).collect()}
    for d, t in rows:
        assert abs(got.get(d, 0.0) - brute_score(t, toxicity.LEXICON, want)) < 1e-6, t


def test_one_misspelt_insult_with_an_address_is_enough(spark):
    rows = [(1, "you are an idoit"), (2, "st*pid you"), (3, "your worthles"), (4, "you are an idoit. " * 20), (5, "an idoit of a thing"), (6, "you whre")]
    assert {r["doc_id"] for r in toxicity.rejected(docs_of(spark, rows)).collect()} == {1, 2, 3, 4}


@pytest.mark.parametrize("run", [toxicity.rejected, toxicity.without_toxic, pii.find, lambda d: langid.label_spans(d, langid.train(d))])
def test_odd_rows(spark, run):
    run(odd(spark)).collect()
    assert run(empty(spark)).count() == 0


def test_toxicity_keeps_odd_rows(spark):
    assert toxicity.without_toxic(odd(spark)).count() == odd(spark).count()


def test_chat_is_what_string_building_gives(spark):
    rows = [(1, 1, "user", "hé"), (1, 0, "system", ""), (2, 0, None, "x"), (2, 0, None, "x"), (None, 3, "user", None), (3, None, "a", "b"), (3, 1, "c", "d\n")]
    rows += [(i, t, "user", "w" * (i % 50)) for i in range(10, 300) for t in range(3)]
    got = {r["conv_id"]: r for r in chat.format_chats(spark.createDataFrame([(*r, "z") for r in rows], "conv_id bigint, turn bigint, role string, text string, piece string")).collect()}
    want = {}
    for c, _, role, text in sorted(rows, key=lambda r: tuple((x is not None, x) for x in r)):
        want[c] = want.get(c, "") + f"<|im_start|>{role or ''}\n{text or ''}<|im_end|>\n"
    assert {c: r["text"] for c, r in got.items()} == want
    assert all(r["n_chars"] == len(r["text"]) for r in got.values())
    assert chat.format_chats(spark.createDataFrame([], "conv_id bigint, turn bigint, role string, text string")).count() == 0


def test_viterbi_is_the_best_labelling():
    rng = np.random.default_rng(2)
    woff = np.array([0, 4, 4, 5, 10])
    score = rng.integers(-5, 1, (10, 3)).astype(np.float32)
    label = langid.viterbi(score, woff, 3.0)
    import itertools

    for a, b in zip(woff[:-1], woff[1:]):
        def value(path):
            return sum(score[a + i, k] for i, k in enumerate(path)) - 3 * sum(x != y for x, y in zip(path, path[1:]))

        if b > a:
            assert value(label[a:b].tolist()) == max(map(value, itertools.product(range(3), repeat=int(b - a))))


def test_language_of_held_out_and_mixed_texts(spark):
    docs = K.table(spark, "/root/testdata/sf0.01", "documents")
    model = langid.train(docs, sample_docs=400)
    other = K.table(spark, "/root/testdata/sf0.1", "documents").where("doc_id >= 1000 and doc_id < 2500 and n_chars > 200")
    spans = langid.label_spans(other, model).groupBy("doc_id", "lang").agg({"n_words": "sum"}).collect()
    top = {}
    for r in spans:
        top[r["doc_id"]] = max(top.get(r["doc_id"], (0, "")), (r["sum(n_words)"], r["lang"]))
    truth = {r["doc_id"]: r["lang"] for r in other.collect()}
    assert np.mean([top[d][1] == truth[d] for d in truth]) > 0.97
    texts = {r["lang"]: r["text"][:600] for r in docs.where("n_chars > 700").orderBy("doc_id").collect()}
    mixed = docs_of(spark, [(1, texts["en"] + "\n" + texts["fr"]), (2, texts["de"] + " Это русский текст. " + texts["de"])])
    got = langid.label_spans(mixed, model).orderBy("doc_id", "span").collect()
    assert [r["lang"] for r in got if r["doc_id"] == 1] == ["en", "fr"]
    assert abs([r for r in got if r["doc_id"] == 1][1]["start_char"] - 601) < 40
    assert [r["lang"] for r in got if r["doc_id"] == 2] == ["de", "ru", "de"]


def test_every_document_has_a_span(spark):
    docs = odd(spark)
    spans = langid.label_spans(docs, langid.train(K.table(spark, "/root/testdata/sf0.001", "documents")))
    assert {r["doc_id"] for r in spans.collect()} == {r["doc_id"] for r in docs.collect()}


def test_pii_model_on_held_out_sentences():
    model, compiled, rng = pii.train(), pii.patterns(), random.Random(99)
    tp = fp = fn = 0
    for _ in range(300):
        text, gold = pii.example(rng)
        got = set(model.decode(text, compiled))
        tp, fp, fn = tp + len(got & set(gold)), fp + len(got - set(gold)), fn + len(set(gold) - got)
    assert tp / (tp + fp) > 0.97 and tp / (tp + fn) > 0.97


def test_pii_decoding_is_the_best_segmentation():
    model, compiled = pii.train(), pii.patterns()
    text = "tel +1 (017) 555-7713 und.34@mail7.example.com 10.2.3.4 v1.2"
    tokens, found = pii.candidates(text, compiled)
    # By the first token that is left and the kind of the segment before.
    from functools import cache

    @cache
    def best(i, p):
        if i == len(tokens):
            return 0.0
        own = [best(j, k) + model.weights[k, f].sum() + model.follow[p, k] for a, j, f in found if a == i for k in range(1, len(pii.KINDS))]
        return max([best(i + 1, 0), *own])

    index = {(tokens[i][0], tokens[j - 1][1]): (i, j, f) for i, j, f in found}
    got, total, ended = model.decode(text, compiled), 0.0, (None, 0)
    for a, b, name in got:
        i, j, f = index[a, b]
        k = pii.KINDS.index(name)
        total += model.weights[k, f].sum() + model.follow[ended[1] if ended[0] == i else 0, k]
        ended = (j, k)
    assert abs(total - best(0, 0)) < 1e-9
    assert [(text[a:b], k) for a, b, k in got] == [("+1 (017) 555-7713", "PHONE"), ("und.34@mail7.example.com", "EMAIL"), ("10.2.3.4", "IP")]


FOREIGN = [
    ("Please reach Jane at jane.doe@contoso.co.uk before noon.", ["jane.doe@contoso.co.uk"]),
    ("My number is (415) 555-0132, leave a voicemail.", ["(415) 555-0132"]),
    ("Rufen Sie +49 30 901820 an oder schreiben Sie an info@rathaus.berlin.de!", ["+49 30 901820", "info@rathaus.berlin.de"]),
    ("The build 3.14.159 shipped on 2024-03-01 with 12,500 downloads (up 40%).", []),
    ("ssh admin@10.20.30.40 refused the connection from 192.168.1.254", ["10.20.30.40", "192.168.1.254"]),
    ("Visa card 4111 1111 1111 1111 expires 04/27.", ["4111 1111 1111 1111"]),
    ("Her SSN, 078-05-1120, was printed on the form.", ["078-05-1120"]),
    ("Überweisung an DE89 3704 0044 0532 0130 00 bis Freitag", ["DE89 3704 0044 0532 0130 00"]),
    ('export API_KEY="9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"', ["9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"]),
    ("In 1997, chapter 12 sold 300000 copies; see page 415.", []),
    ("Contact: bob_smith99@mail.example.org 203.0.113.77", ["bob_smith99@mail.example.org", "203.0.113.77"]),
    ("Score was 3:2 after 90 minutes, 45.000 spectators", []),
    ("call 212-555-0187 or 646-555-0199", ["212-555-0187", "646-555-0199"]),
    ("It costs $1,299.99 or 1.099,00 EUR", []),
    ("The ratio 16:9 and v2.0.1 are fine", []),
]


def test_pii_in_sentences_that_the_generator_did_not_write():
    model, compiled = pii.train(), pii.patterns()
    hit = wrong = asked = 0
    for text, want in FOREIGN:
        got = [text[a:b] for a, b, _ in model.decode(text, compiled)]
        hit += len(set(got) & set(want))
        wrong += len(set(got) - set(want))
        asked += len(want)
    assert hit >= 0.85 * asked and wrong <= 2, (hit, wrong, asked)


def test_pii_transitions_are_trained():
    model = pii.train()
    assert (model.follow[0] == 0).all() and (model.follow[:, 0] == 0).all()
    k = pii.KINDS.index
    # Addresses follow phone numbers at once in the training sentences; cards never do.
    assert model.follow[k("PHONE"), k("IP")] > model.follow[k("PHONE"), k("CARD")] and np.abs(model.follow).max() > 0.1


def test_pii_in_documents(spark):
    docs = K.table(spark, "/root/testdata/sf0.01", "documents")
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = pii.find(docs).collect()
    assert all(text[r["doc_id"]][r["start_char"] : r["end_char"]] == r["value"] for r in got)
    for kind, pattern in (("EMAIL", r"[\w.]+@\w+\.example\.com"), ("IP", r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d.])"), ("PHONE", r"\+1 \(\d{3}\) \d{3}-\d{4}"), ("CARD", r"(?<!\w)\d{16}(?!\w)"), ("SECRET", r"(?<=\")[0-9a-fA-F]{40}(?=\")")):
        want = {(d, m.span()) for d, t in text.items() for m in re.finditer(pattern, t)}
        assert {(r["doc_id"], (r["start_char"], r["end_char"])) for r in got if r["kind"] == kind} == want
    assert not [r for r in got if r["kind"] in ("SSN", "IBAN")]
    assert words(random.Random(1), 3)
