"""Toxicity: a lexicon trie intersected with Levenshtein automata, and scores over context windows.

The product automaton of the trie and the edit-distance-1 automata of its terms (insertion,
deletion, substitution, exchange of neighbours) is made deterministic once, on the driver.
Executors run it over all words of a batch at once, one character position a step; nearly all
words die after two or three steps. Only texts with a match reach the context scores.

The lexicon is a typed list and, for each language, terms learned from labelled documents. A near miss
that more documents hold than half of those with its term is a word of its own and doesn't count.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphmatch.llm import lexicon as L
from graphmatch.llm import text as K

LEXICON = (
    "idiot idiots idiotic stupid moron morons moronic loser losers trash scum pathetic worthless disgusting clown clowns imbecile "
    "imbeciles dumbass asshole assholes bastard bastards bitch bitches bullshit scumbag scumbags dickhead shithead retard retarded "
    "degenerate subhuman vermin parasite cretin halfwit dimwit nitwit lowlife filth filthy wanker twat cunt fuck fucking fucker "
    "motherfucker shit shitty crap jackass douchebag dumb whore slut braindead "
    "arschloch vollidiot dummkopf schlampe wichser abschaum hurensohn missgeburt "
    "connard connasse salope encule abruti "
    "gilipollas pendejo cabron hijoputa mierda imbecil"
).split()
#: Ordinary words within one edit of a term.
ORDINARY = frozenset("idiom idioms lover lovers loses lose loosen crown crowns clone filch verein vereine parasites parasitic bitcoin batch trace trashy whole where chore shore short dumps sluts shut crab twit".split())
QUOTING = frozenset("said says say saying wrote writes quote quoted quotes quoting called calling word words term terms phrase insult insults sagte schrieb zitat wort nannte dit disait mot citation insulte dijo escribió palabra cita insulto".split())
ADDRESS = frozenset("you your youre yourself u ur du dich dir dein tu te toi vous ton votre tú usted eres vosotros".split())
LEET = str.maketrans("0134578@$!", "oieastbasi")
BASES = dict(zip("àáâãäåæçèéêëìíîïðñòóôõöøùúûüýÿß", "aaaaaaaceeeeiiiidnoooooouuuuyys", strict=True))
FUZZY_LENGTH = 5
OTHER, SKIP = 27, 0


def byte_classes() -> np.ndarray:
    """Class of each folded byte: 1 to 26 letters (digits and signs that stand for one too), 27 all else."""
    t = np.full(256, OTHER, np.uint8)
    for i in range(26):
        t[97 + i] = i + 1
    for a, b in zip("0134578@$!", "oieastbasi", strict=True):
        t[ord(a)] = ord(b) - 96
    return t


def plain(term: str) -> str:
    """The term as the automaton reads it."""
    return "".join(BASES.get(c, c) for c in term.lower().translate(LEET))


def automaton(terms: list[str], fuzzy_length: int = FUZZY_LENGTH, beginnings: list[str] = (), exact: frozenset[int] = frozenset()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Transitions (state by class; state 0 is dead, 1 the start), the accepted term or -1, and its edits.

    The first letter has to be right; terms shorter than fuzzy_length, and the exact ones, have no edits. Beginnings, numbered after the terms,
    match words that go on after them, without edits.
    """
    children: list[dict[int, int]] = [{}]
    term_at, fuzzy = [-1], [False]
    tail: dict[int, int] = {}
    for n, term in enumerate(terms):
        node = 0
        for c in plain(term):
            k = ord(c) - 96
            if k not in children[node]:
                children[node][k] = len(children)
                children.append({})
                term_at.append(-1)
                fuzzy.append(False)
            node = children[node][k]
            fuzzy[node] |= len(term) >= fuzzy_length and n not in exact
        if term_at[node] < 0:
            term_at[node] = n
    for n, term in enumerate(beginnings, len(terms)):
        node = 0
        for c in plain(term):
            k = ord(c) - 96
            if k not in children[node]:
                children[node][k] = len(children)
                children.append({})
                term_at.append(-1)
                fuzzy.append(False)
            node = children[node][k]
        if node not in tail:
            tail[node] = len(children)
            children.append({})
            term_at.append(n)
            fuzzy.append(False)
    tails = set(tail.values())

    def close(items: set[tuple[int, int, int]]) -> frozenset:
        full = set(items)
        for node, e, wait in items:
            if not e and node and not wait and node not in tails:
                full |= {(c, 1, 0) for c in children[node].values() if fuzzy[c]}
        return frozenset(full)

    def step(items: frozenset, k: int) -> frozenset:
        out: set[tuple[int, int, int]] = set()
        for node, e, wait in items:
            if wait:
                if wait == k:
                    out.add((node, 1, 0))
                continue
            if node in tails:
                out.add((node, 0, 0))
                continue
            nxt = children[node].get(k)
            if nxt is not None:
                out.add((nxt, e, 0))
            if not e and node in tail:
                out.add((tail[node], 0, 0))
            if not e and node:
                if fuzzy[node]:
                    out.add((node, 1, 0))
                for x, c in children[node].items():
                    if fuzzy[c]:
                        if x != k:
                            out.add((c, 1, 0))
                        two = children[c].get(k)
                        if two is not None and x != k and fuzzy[two]:
                            out.add((two, 1, x))
        return close(out)

    start = frozenset({(0, 0, 0)})
    number, order, rows = {frozenset(): 0, start: 1}, [frozenset(), start], []
    at = 0
    while at < len(order):
        row = np.zeros(28, np.int32)
        row[SKIP] = at
        for k in range(1, 28):
            to = step(order[at], k)
            if to not in number:
                number[to] = len(order)
                order.append(to)
            row[k] = number[to]
        rows.append(row)
        at += 1
    term, edits = np.full(len(order), -1, np.int32), np.zeros(len(order), np.int8)
    for n, items in enumerate(order):
        ends = [(e, term_at[node]) for node, e, wait in items if not wait and term_at[node] >= 0 and (not e or node not in tails and len(terms[term_at[node]]) >= fuzzy_length and term_at[node] not in exact)]
        if ends:
            edits[n], term[n] = min(ends)
    return np.array(rows), term, edits


def in_word_signs(data: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """The mask with single signs between two word bytes added, as in st*pid."""
    t = np.zeros(256, bool)
    t[[ord(c) for c in "@$*!"]] = True
    i = np.flatnonzero(t[data[1:-1]]) + 1 if len(data) > 2 else np.zeros(0, np.int64)
    i = i[mask[i - 1] & mask[i + 1]]
    mask[i] = True
    return mask


def read(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, ...]:
    """Words of all texts (starts, ends, offsets by text), the folded bytes, and their classes."""
    s, e, woff = K.spans(in_word_signs(data, K.word_mask(data)), off)
    low = K.fold(data)
    cls = byte_classes()[low]
    if len(low) > 1 and low.max() >= 0xC3:
        i = np.flatnonzero(low[:-1] == 0xC3)
        base = np.full(256, OTHER, np.uint8)
        for a, b in BASES.items():
            base[a.encode()[1]] = ord(b) - 96
        cls[i], cls[i + 1] = SKIP, base[low[i + 1]]
    return s, e, woff, low, cls


def matches(data: np.ndarray, off: np.ndarray, machine: tuple) -> tuple[np.ndarray, ...]:
    """Words of all texts (starts, ends, offsets by text), and which are matches, with term and edits."""
    trans, term, edits = machine
    s, e, woff, _, cls = read(data, off)
    live = np.arange(len(s))
    state = np.ones(len(s), np.int32)
    found_word, found_state = [], []
    j = 0
    while len(live):
        state = trans[state, cls[s[live] + j]]
        j += 1
        over = e[live] == s[live] + j
        ok = over & (term[state] >= 0)
        if ok.any():
            found_word.append(live[ok])
            found_state.append(state[ok])
        go = (state != 0) & ~over
        live, state = live[go], state[go]
    w = np.concatenate(found_word) if found_word else np.zeros(0, np.int64)
    st = np.concatenate(found_state) if found_state else np.zeros(0, np.int32)
    order = np.argsort(w)
    w, st = w[order], st[order]
    return s, e, woff, w, term[st], edits[st]


@lru_cache(100_000)
def doubtful(word: str) -> bool:
    """Whether a near miss of a term is within one edit of an ordinary word too, as whre is of where."""
    word = plain(word)
    return any(one_edit(word, x) for x in ORDINARY)


def one_edit(a: str, b: str) -> bool:
    """Whether an insertion, deletion, substitution or exchange of neighbours, or nothing, makes one word the other."""
    if abs(len(a) - len(b)) > 1:
        return False
    i = next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
    a, b = a[i:], b[i:]
    return a[1:] == b[1:] or a[1:] == b or a == b[1:] or a[:2] == b[1::-1] and a[2:] == b[2:]


def quoted_spans(line: str) -> list[tuple[int, int]]:
    """Character ranges of a line inside pairs of quotation marks."""
    return [m.span() for m in re.finditer(r'"[^"\n]*"|“[^”\n]*”|„[^“”\n]*[“”]|«[^»\n]*»', line)]


class Lexicon:
    """What executors need: terms with weights, the automaton, and near misses that are words of their own."""

    def __init__(self, typed: list[str], mined: list[tuple[str, bool, float]] = (), common: frozenset[str] = frozenset()):
        known = {plain(t) for t in typed}
        whole = [(t, w) for t, o, w in mined if not o and t not in known]
        begun = [(t, w) for t, o, w in mined if o]
        self.terms = [*typed, *(t for t, _ in whole)]
        self.names = [*self.terms, *(f"{t}*" for t, _ in begun)]
        self.weights = [1.0] * len(typed) + [w for _, w in (*whole, *begun)]
        self.typed, self.common = len(typed), common
        self.spelt = {n: t for n, t in enumerate([*self.terms, *(t for t, _ in begun)]) if n >= len(typed)}
        exact = [n for n in range(len(typed), len(self.terms)) if self.weights[n] < 1]
        self.machine = automaton(self.terms, beginnings=[t for t, _ in begun], exact=frozenset(exact))


def common_near_misses(docs: DataFrame, lexicon: Lexicon, *, least: int = 5, share: float = 0.5) -> frozenset[str]:
    """Near misses, as the automaton reads them, that `least` documents hold or more and over `share` of the documents with the term.

    Counted over all documents. What comes to the driver is bounded by the words within an edit of a term.
    """
    machine = lexicon.machine

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            data, off = K.flat(part.column("text"))
            s, e, woff, w, term, edits = matches(data, off, machine)
            doc = np.searchsorted(woff, w, "right") - 1
            seen: dict[tuple[str, int, bool], set[int]] = {}
            for d, i, t, x in zip(doc.tolist(), w.tolist(), term.tolist(), edits.tolist(), strict=True):
                word = plain(data[s[i] : e[i]].tobytes().decode("utf-8", "replace")) if x else ""
                seen.setdefault((word, t, bool(x)), set()).add(d)
            rows = [(*k, len(v)) for k, v in seen.items()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], x) for k, x in enumerate((pa.string(), pa.int32(), pa.bool_(), pa.int64()))], ["word", "term", "wrong", "n"])

    found = docs.select("text").mapInArrow(run, "word string, term int, wrong boolean, n bigint").groupBy("word", "term", "wrong").agg(F.sum("n").alias("n")).where(f"n >= {least} or not wrong").collect()
    exact = {r["term"]: r["n"] for r in found if not r["wrong"]}
    return frozenset(r["word"] for r in found if r["wrong"] and r["n"] > share * exact.get(r["term"], 0))


def fit(docs: DataFrame, labels: DataFrame | None = None, lexicon: list[str] | None = None, labelled: int = L.LABELLED) -> Lexicon:
    """The lexicon for these documents: typed terms, those mined from at most `labelled` labelled documents, and the near misses that are common."""
    typed = list(lexicon or LEXICON)
    mined = L.mine(docs, labels, lambda column: read(*K.flat(column)), 26, labelled=labelled) if labels is not None else []
    first = Lexicon(typed, mined)
    return Lexicon(typed, mined, common_near_misses(docs, first))


def in_context(at: int, weight: float, place: dict[int, int], words: list[str], quoted: list[bool], window: int, addressed: bool) -> float:
    """The weight of a hit at a word number among the words near it.

    A hit in quotation marks keeps 0.3 of its weight, one after a reporting word in the window 0.5
    (one in marks that a reporting word introduces 0.15); a form of address in the window adds a quarter.
    """
    before = [words[place[i]] for i in range(at - window, at) if i in place]
    after = [words[place[i]] for i in range(at + 1, at + 1 + window) if i in place]
    marked = quoted[place[at]]
    weight *= (0.3 if marked else 1) * (0.5 if any(x in QUOTING for x in before) else 1)
    return weight * 1.25 if addressed and not marked and any(x in ADDRESS for x in before + after) else weight


def largest_sum(hits: list[tuple[int, float, int]], reach: int) -> float:
    """The largest sum of weights of hits (word number, weight, doubtful term or -1) within reach words; of a doubtful term the largest counts."""
    best, left = 0.0, 0
    for right in range(len(hits)):
        while hits[left][0] < hits[right][0] - reach:
            left += 1
        total, doubt = 0.0, {}
        for _, weight, term in hits[left : right + 1]:
            if term < 0:
                total += weight
            else:
                doubt[term] = max(doubt.get(term, 0.0), weight)
        best = max(best, total + sum(doubt.values()))
    return best


def assess(docs: DataFrame, *, labels: DataFrame | None = None, lexicon: list[str] | None = None, labelled: int = L.LABELLED, window: int = 8, reach: int = 128, misspelt: float = 0.8) -> DataFrame:
    """Scores of the texts that hold a term of the lexicon: (doc_id, score, n_terms, n_misspelt, n_quoted, terms).

    The score is the largest sum of hits within 2 * window words, or of learned terms within reach words; a misspelt hit weighs
    misspelt. labels (doc_id, toxic) adds terms learned from at most `labelled` labelled documents; without it the typed list
    counts alone. Texts that are null, empty or without a term give no row. A row with a null doc_id is scored like others.
    Repeated rows give repeated results. Only doc_id, lang and text are read, so that further columns of any name do not
    matter. An empty table gives no rows. Two reads of all texts, and no shuffle of them.
    """
    fitted = fit(docs, labels, lexicon, labelled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            kept, rows = score_texts(part.column("text"), fitted, window, reach, misspelt)
            if kept:
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").take(pa.array(kept, pa.int64())), *(pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.float64(), pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.string()))))],
                    ["doc_id", "score", "n_terms", "n_misspelt", "n_quoted", "terms"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, score double, n_terms int, n_misspelt int, n_quoted int, terms array<string>")


def score_texts(column: pa.Array, lexicon: Lexicon, window: int, reach: int, misspelt: float) -> tuple[list[int], list[tuple]]:
    """Indices of the texts with a match, and (score, terms, misspelt, quoted, the matched words)."""
    data, off = K.flat(column)
    s, e, woff, w, term, edits = matches(data, off, lexicon.machine)
    if not len(w):
        return [], []
    doc = np.searchsorted(woff, w, "right") - 1
    cut = K.broken(doc)
    kept, rows = [], []
    for a, b in zip(cut[:-1], cut[1:], strict=True):
        d = int(doc[a])
        raw = data[off[d] : off[d + 1]].tobytes()
        lo, hi = int(woff[d]), int(woff[d + 1])
        close = sorted({i for h in w[a:b] for i in range(max(lo, int(h) - window), min(hi, int(h) + window + 1))})
        place = {i: n for n, i in enumerate(close)}
        words = [raw[s[i] - off[d] : e[i] - off[d]].decode("utf-8", "replace").lower() for i in close]
        quoted = [False] * len(close)
        lines: dict[int, list[tuple[int, int]]] = {}
        found, names, n_wrong = [], [], 0
        for h, ed, tm in zip(w[a:b].tolist(), edits[a:b].tolist(), term[a:b].tolist(), strict=True):
            word = words[place[h]]
            # Learned terms count with the accents that they were learned with.
            if not ed and tm in lexicon.spelt and not word.translate(LEET).startswith(lexicon.spelt[tm]):
                continue
            if ed and (word in ORDINARY or plain(word) in lexicon.common or any(c.isdigit() for c in word) and sum(c.isalpha() for c in word) < 2):
                continue
            at = int(s[h] - off[d])
            first = raw.rfind(b"\n", 0, at) + 1
            if first not in lines:
                end = raw.find(b"\n", at)
                line = raw[first : end if end >= 0 else len(raw)]
                lines[first] = quoted_spans(line.decode("utf-8", "replace")) if any(q in line for q in (b'"', b"\xe2\x80\x9c", b"\xe2\x80\x9e", b"\xc2\xab")) else []
            if lines[first]:
                col = len(raw[first:at].decode("utf-8", "replace"))
                quoted[place[h]] = any(x <= col < y for x, y in lines[first])
            found.append((h, ed, tm))
            names.append(word)
            n_wrong += bool(ed)
        if found:
            hits = []
            for h, ed, tm in found:
                unsure = bool(ed) and doubtful(words[place[h]])
                # A doubtful near miss has no more weight for an address: two terms are needed.
                hits.append((h, in_context(h, lexicon.weights[tm] * (misspelt if ed else 1.0), place, words, quoted, window, not unsure), tm if unsure else -1))
            learned = [x for x, (_, ed, tm) in zip(hits, found, strict=True) if not ed and tm >= lexicon.typed]
            score = max(largest_sum(hits, 2 * window), largest_sum(learned, reach))
            kept.append(d)
            rows.append((round(score, 6), len(hits), n_wrong, sum(quoted[place[h]] for h, _, _ in found), names))
    return kept, rows


THRESHOLD = 1.0


def rejected(docs: DataFrame, *, threshold: float = THRESHOLD, **options) -> DataFrame:
    """The texts whose score reaches the threshold: a plain insult, a misspelt one with a form of address, or two misspelt ones close together.

    Misspellings of one term that are within an edit of an ordinary word too are not enough, however many. Options are those of assess.
    """
    return assess(docs, **options).where(f"score >= {threshold}")


def without_toxic(docs: DataFrame, *, labels: DataFrame | None = None, lexicon: list[str] | None = None, labelled: int = L.LABELLED, window: int = 8, reach: int = 128, misspelt: float = 0.8, threshold: float = THRESHOLD) -> DataFrame:
    """The documents less those whose score reaches the threshold, with the columns that came; no shuffle of texts.

    Null and empty texts stay. Each row is judged by its own text: repeated rows, rows that share a doc_id and rows with a null
    doc_id stay or go by it; no order matters, so that there are no ties. An empty table stays empty.
    """
    fitted = fit(docs, labels, lexicon, labelled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in K.slices(batches):
            kept, rows = score_texts(part.column("text"), fitted, window, reach, misspelt)
            stay = np.ones(part.num_rows, bool)
            stay[[d for d, r in zip(kept, rows, strict=True) if r[0] >= threshold]] = False
            yield part.filter(pa.array(stay))

    return docs.mapInArrow(run, docs.schema)


def labels_of(spark: SparkSession, sf_dir: str) -> DataFrame | None:
    """The labels of a dataset folder, None where it has none."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/labels.parquet")
    return K.table(spark, sf_dir, "labels") if path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path) else None


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxic documents with their scores."""
    return rejected(K.table(spark, sf_dir, "documents"), labels=labels_of(spark, sf_dir))
