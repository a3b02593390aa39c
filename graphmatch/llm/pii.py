"""Personal data and secrets by a semi-Markov conditional random field.

A text's tokens are labelled in whole segments: an entity of up to MAX_TOKENS tokens is scored by
features of its whole span, and dynamic programming chooses boundaries and types jointly. Every
entity type needs a digit or an at sign, so that only chunks with one (and chunks next to them)
are decoded: all other tokens can only be outside an entity, to and from which transitions weigh zero, and
the best labelling falls apart there. The model is trained here, by maximum likelihood with
L-BFGS on sentences that a seeded generator writes, with hard negatives.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphmatch.llm import text as K

KINDS = ["OTHER", "EMAIL", "PHONE", "IP", "CARD", "SSN", "IBAN", "SECRET"]
MAX_TOKENS = 18
CONTEXT_BYTES = 24
_TOKEN = r"[A-Za-z0-9À-ɏ]+|[^\sA-Za-z0-9À-ɏ]"
_EMAIL = r"[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}"
_IBAN = r"[A-Za-z]{2}\d{2}(?: ?[A-Za-z0-9]{4}){2,7}(?: ?[A-Za-z0-9]{1,4})?"
CUES = {
    "phone": r"\b(?:tel|phone|call|mobile|cell|fax|telefon|téléphone|teléfono|whatsapp)\b",
    "secret": r"\b(?:token|key|apikey|secret|password|passwd|bearer|api_key|auth)\b",
    "card": r"\b(?:card|visa|mastercard|amex|kreditkarte|carte|tarjeta)\b",
    "ssn": r"\b(?:ssn|social security)\b",
    "plain": r"\b(?:version|v|section|page|article|no|chapter|cc|by|isbn|release|order|id|build|issue|fig|figure|table)\b",
    "address": r"\b(?:ip|host|server|from)\b",
}


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c)
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def mod97(text: str) -> bool:
    t = text.replace(" ", "").upper()
    t = t[4:] + t[:4]
    return t.isalnum() and t.isascii() and int("".join(str(int(c, 36)) for c in t)) % 97 == 1


FEATURES = [
    "bias", "email", "email_left", "email_right", "has_at", "ip", "ip_bad", "ip_more", "d<5", "d5-6", "d7-9", "d10-11", "d12", "d13-19", "d16", "d>19", "luhn",
    "card_groups", "plain_digits", "phone_plus", "phone_paren", "phone_groups", "phone_intl", "ssn", "iban", "iban_ok", "hex32", "mixed20", "mixed", "quoted", "prefixed",
    "newline", "unbalanced", "glued_left", "glued_right", "money", "date", "decimal", "edge", "many_seps", "letters_only", *(f"cue_{c}" for c in CUES),
]
NUMBER = {f: i for i, f in enumerate(FEATURES)}


def featurise(text: str, s: int, e: int, tokens: int, compiled: dict) -> list[int]:
    """The features, of the whole span and what it lies in, that hold for text[s:e]."""
    span = text[s:e]
    left, right = text[max(0, s - CONTEXT_BYTES) : s], text[e : e + 3]
    l1, r1 = left[-1:], right[:1]
    on = ["bias"]
    n = sum(c.isdigit() for c in span)
    on.append("d<5" if n < 5 else "d5-6" if n < 7 else "d7-9" if n < 10 else "d10-11" if n < 12 else "d12" if n < 13 else "d13-19" if n < 20 else "d>19")
    if "@" in span:
        on.append("has_at")
        if compiled["email"].fullmatch(span):
            on.append("email")
            if l1 and (l1.isalnum() or l1 in "._%+-@"):
                on.append("email_left")
            if r1 and (r1.isalnum() or r1 in "@-_") or re.match(r"\.[A-Za-z0-9]", right):
                on.append("email_right")
    if compiled["ip"].fullmatch(span):
        on.append("ip" if all(int(x) < 256 for x in span.split(".")) else "ip_bad")
        if re.match(r"\.\d", right) or re.search(r"\d\.$", left):
            on.append("ip_more")
    alpha = any(c.isalpha() for c in span)
    if n and not alpha:
        digits = "".join(c for c in span if c.isdigit() and c.isascii())
        if 13 <= n <= 19 and compiled["number"].fullmatch(span):
            on += ["luhn"] if luhn(digits) else []
            on += ["d16"] if n == 16 else []
            on += ["card_groups"] if compiled["groups4"].fullmatch(span) else []
        if span.isdigit():
            on.append("plain_digits")
        if compiled["phone"].fullmatch(span):
            on += ["phone_plus"] if span[0] == "+" else []
            on += ["phone_paren"] if "(" in span else []
            on.append("phone_groups")
        elif span[0] == "+" and 8 <= n <= 15 and compiled["intl"].fullmatch(span):
            on.append("phone_intl")
        if compiled["ssn"].fullmatch(span):
            on.append("ssn")
        if compiled["date"].fullmatch(span):
            on.append("date")
        if compiled["decimal"].fullmatch(span):
            on.append("decimal")
    elif not n:
        on.append("letters_only")
    if alpha and n:
        if compiled["iban"].fullmatch(span):
            on.append("iban")
            on += ["iban_ok"] if mod97(span) else []
        if span.isalnum():
            on.append("hex32" if len(span) >= 32 and compiled["hex"].fullmatch(span) else "mixed20" if len(span) >= 20 else "mixed")
        elif compiled["secret"].fullmatch(span):
            on += ["mixed20", "prefixed"]
    if l1 in "\"'" and r1 and r1 in "\"'" and l1:
        on.append("quoted")
    if "\n" in span:
        on.append("newline")
    if span.count("(") != span.count(")"):
        on.append("unbalanced")
    if l1 and (l1.isalnum() or l1 in "@_" or (l1 in ".-+" and len(left) > 1 and left[-2].isalnum())) or l1 in "+(" and l1 and span[:1].isdigit():
        on.append("glued_left")
    if r1 and (r1.isalnum() or r1 in "@_" or (r1 in ".-" and len(right) > 1 and right[1].isalnum())):
        on.append("glued_right")
    if l1 and l1 in "$€£" or right[:1] in ("€", "%") and right:
        on.append("money")
    if not (span[0].isalnum() or span[0] in "+(") or not (span[-1].isalnum() or span[-1] == ")"):
        on.append("edge")
    if tokens > 12:
        on.append("many_seps")
    low = left.lower()
    on += [f"cue_{c}" for c in CUES if compiled[f"cue_{c}"].search(low)]
    return [NUMBER[f] for f in on]


def patterns() -> dict:
    store = K.kept()
    if "pii" not in store:
        store["pii"] = {
            "email": re.compile(_EMAIL), "ip": re.compile(r"\d{1,3}(?:\.\d{1,3}){3}"), "number": re.compile(r"\d+(?:[ -]\d+)*"), "groups4": re.compile(r"\d{4}(?:[ -]\d{4}){2,3}(?:[ -]\d{1,4})?|\d{4}[ -]\d{6}[ -]\d{5}"),
            "phone": re.compile(r"(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)|\d{2,4})[ .-]\d{3,4}[ .-]\d{3,4}"), "intl": re.compile(r"\+\d{1,3}(?:[ .-]?\(?\d{1,4}\)?){2,6}"), "ssn": re.compile(r"\d{3}-\d{2}-\d{4}"), "iban": re.compile(_IBAN),
            "date": re.compile(r"\d{4}[-/.]\d{1,2}[-/.]\d{1,2}|\d{1,2}[-/.]\d{1,2}[-/.]\d{2,4}"), "decimal": re.compile(r"\d+[.,]\d+(?:[.,]\d+)?"), "hex": re.compile(r"[0-9a-fA-F]+"), "secret": re.compile(r"[A-Za-z]{2,8}[_-](?:[A-Za-z]{2,8}[_-])?[A-Za-z0-9]{16,}"),
            "token": re.compile(_TOKEN), **{f"cue_{c}": re.compile(p) for c, p in CUES.items()},
        }
    return store["pii"]


def candidates(text: str, compiled: dict) -> tuple[list[tuple[int, int]], list[tuple[int, int, list[int]]]]:
    """Tokens of the text, and the segments of up to MAX_TOKENS of them that can be entities, with features.

    An entity has a digit or an at sign, starts with a letter, a digit, a plus or a parenthesis, ends with a letter, a digit
    or a parenthesis, and has no blank but single ones.
    """
    tokens = [m.span() for m in compiled["token"].finditer(text)]
    found = []
    marks = [any(c.isdigit() or c == "@" for c in text[a:b]) for a, b in tokens]
    for i, (s, _) in enumerate(tokens):
        if not (text[s].isalnum() or text[s] in "+("):
            continue
        has = False
        for j in range(i, min(len(tokens), i + MAX_TOKENS)):
            if j > i and tokens[j][0] > tokens[j - 1][1] + 1:
                break
            has |= marks[j]
            e = tokens[j][1]
            if has and (text[e - 1].isalnum() or text[e - 1] == ")"):
                found.append((i, j + 1, featurise(text, s, e, j + 1 - i, compiled)))
    return tokens, found


class Model:
    """Weights by kind and feature, and transitions by the kinds of an entity and of one that follows at once; an outside token, and what leads to or from it, weighs 0."""

    def __init__(self, weights: np.ndarray, follow: np.ndarray):
        self.weights, self.follow = weights, follow

    def decode(self, text: str, compiled: dict) -> list[tuple[int, int, str]]:
        """The entities (start, end, kind) of the best segmentation of the text; at a tie, fewer entities."""
        tokens, found = candidates(text, compiled)
        if not found:
            return []
        lift = np.maximum(self.follow[:, 1:].max(0), 0) + np.maximum(self.follow[1:].max(1), 0)
        ending: dict[int, list[tuple[int, int, float]]] = {}
        for i, j, f in found:
            score = self.weights[1:, f].sum(1)
            for k in np.flatnonzero(score + lift > 0).tolist():
                ending.setdefault(j, []).append((i, k + 1, float(score[k])))
        if not ending:
            return []
        follow = self.follow.tolist()
        n = len(tokens)
        # By the kind of the last segment, 0 for an outside token; only kinds that were reached are there.
        best: list[dict[int, float]] = [{0: 0.0}]
        back: list[dict[int, tuple[int, int]]] = [{}]
        for j in range(1, n + 1):
            p = min(best[j - 1], key=lambda x: (-best[j - 1][x], x))
            here, way = {0: best[j - 1][p]}, {0: (j - 1, p)}
            for i, k, s in ending.get(j, ()):
                q = min(best[i], key=lambda x: (-best[i][x] - follow[x][k], x))
                v = best[i][q] + follow[q][k] + s
                if v > here.get(k, float("-inf")):
                    here[k], way[k] = v, (i, q)
            best.append(here)
            back.append(way)
        out, j = [], n
        k = min(best[n], key=lambda x: (-best[n][x], x))
        while j > 0:
            i, q = back[j][k]
            if k:
                out.append((tokens[i][0], tokens[j - 1][1], KINDS[k]))
            j, k = i, q
        return out[::-1]


def example(rng: random.Random) -> tuple[str, list[tuple[int, int, str]]]:
    """A sentence with entities and near misses, and the entities' places."""
    def word() -> str:
        return "".join(rng.choice(("an", "er", "th", "on", "re", "la", "do", "ti", "ch", "os")) for _ in range(rng.randint(1, 4)))
    def digits(n: int) -> str:
        return "".join(rng.choice("0123456789") for _ in range(n))
    def upper(x: str) -> str:
        return x.upper() if rng.random() < 0.1 else x
    def card() -> str:
        d = digits(15)
        d = next(d + c for c in "0123456789" if luhn(d + c)) if rng.random() < 0.6 else d + digits(1)
        return rng.choice((d, d, " ".join(d[i : i + 4] for i in (0, 4, 8, 12)), "-".join(d[i : i + 4] for i in (0, 4, 8, 12))))
    def iban() -> str:
        body, country = digits(18), rng.choice(("DE", "FR", "ES", "GB"))
        check = 98 - int(body + "".join(str(int(c, 36)) for c in country) + "00") % 97
        t = f"{country}{check:02d}{body}"
        return t if rng.random() < 0.5 else " ".join(t[i : i + 4] for i in range(0, len(t), 4))
    def phone() -> str:
        a, b, c = digits(3), digits(3), digits(4)
        return rng.choice((f"+1 ({a}) {b}-{c}", f"({a}) {b}-{c}", f"+{rng.randint(1, 99)} {a} {b} {c}", f"{a}-{b}-{c}", f"+{rng.randint(10, 99)}{digits(10)}", f"{a}.{b}.{c}"))
    def secret() -> str:
        x = rng.choice(("".join(rng.choice("0123456789abcdef") for _ in range(rng.choice((32, 40, 64)))), "".join(rng.choice("abcdefghijkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789") for _ in range(rng.randint(24, 44)))))
        return rng.choice((x, x, f"{rng.choice(('sk', 'ghp', 'AKIA', 'sk_live'))}_{x}"))
    made = {
        "EMAIL": lambda: upper(f"{word()}{rng.choice(('.', '_', '', '-'))}{rng.choice((digits(2), word()))}@{word()}{rng.choice(('', digits(1)))}.{rng.choice(('com', 'org', 'example.com', 'co.uk', 'de'))}"),
        "PHONE": phone, "IP": lambda: ".".join(str(rng.randint(0, 255)) for _ in range(4)), "CARD": card, "SSN": lambda: f"{digits(3)}-{digits(2)}-{digits(4)}", "IBAN": iban, "SECRET": secret,
    }
    cue = {"EMAIL": ("mail", "write to", ""), "PHONE": ("call", "tel", ""), "IP": ("from", "host", ""), "CARD": ("card", ""), "SSN": ("ssn", ""), "IBAN": ("iban", "account"), "SECRET": ("token =", "key:", "password")}
    miss = [
        lambda: f"version {rng.randint(1, 9)}.{rng.randint(0, 9)}", lambda: f"{rng.randint(1, 9)}.{rng.randint(0, 99)}.{rng.randint(0, 99)}", lambda: f"CC BY-NC {rng.randint(1, 4)}.0", lambda: f"${digits(3)}.{digits(2)}", lambda: f"{rng.randint(1900, 2030)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}",
        lambda: digits(rng.randint(1, 8)), lambda: f"{rng.randint(300, 999)}.{digits(3)}.{digits(2)}.{digits(1)}", lambda: f"order {digits(rng.randint(6, 12))}", lambda: f"{digits(2)}:{digits(2)}", lambda: f"@{word()}", lambda: f"{word()} @ {digits(2)}",
        lambda: f"{digits(1)},{digits(3)},{digits(3)}", lambda: f"{word()}{digits(2)}", lambda: f"{digits(2)}%", lambda: f"{digits(4)} {digits(4)}", lambda: f"{digits(3)}-{digits(3)}", lambda: f"{digits(22)}", lambda: f"v{digits(1)}.{digits(1)}.{digits(1)}.{digits(2)}.{digits(1)}",
    ]
    text, out = "", []
    for _ in range(rng.randint(1, 4)):
        text += " ".join(word() for _ in range(rng.randint(1, 3))) + " "
        if rng.random() < 0.55:
            kind = rng.choice(KINDS[1:])
            text += (c + " " if (c := rng.choice(cue[kind])) else "")
            x, q = made[kind](), rng.random() < 0.4 and kind == "SECRET"
            text += '"' * q
            out.append((len(text), len(text) + len(x), kind))
            text += x + '"' * q
            if rng.random() < 0.12 and kind in ("CARD", "IP", "EMAIL", "PHONE"):
                text += " "
                x = made["IP"]() if kind != "IP" else made["EMAIL"]()
                out.append((len(text), len(text) + len(x), "IP" if kind != "IP" else "EMAIL"))
                text += x
        else:
            text += rng.choice(miss)()
        text += rng.choice((" ", ". ", ", ", "!! ", "*** ", "\n", ") "))
    return text + word(), out


def log_sum(v: np.ndarray, axis: int) -> np.ndarray:
    top = v.max(axis, keepdims=True)
    safe = np.where(np.isfinite(top), top, 0.0)
    with np.errstate(divide="ignore"):
        return (safe + np.log(np.exp(v - safe).sum(axis, keepdims=True))).squeeze(axis)


def grouped_log_sum(v: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows in the order of their owners: the owners, and the logarithm of the sum of exponentials of their rows, by column."""
    cut = K.broken(owner)[:-1]
    top = np.maximum.reduceat(v, cut, 0)
    total = np.add.reduceat(np.exp(v - np.repeat(top, np.diff(np.append(cut, len(owner))), 0)), cut, 0)
    return owner[cut], top + np.log(total)


def train(n: int = 500, seed: int = 11, l2: float = 0.02, rounds: int = 60) -> Model:
    """Maximum likelihood over n generated sentences; the bound of the training sample is n.

    The sums over all segmentations run for all sentences at once, a token a step; sentences are padded with outside tokens,
    which weigh nothing.
    """
    store = K.kept()
    if ("model", n, seed) in store:
        return store["model", n, seed]
    compiled, rng = patterns(), random.Random(seed)
    rows: list[tuple[int, int, int, int, list[int]]] = []
    width, kinds = len(FEATURES), len(KINDS) - 1
    gold_follow = np.zeros((kinds + 1, kinds))
    longest = 1
    for number in range(n):
        text, gold = example(rng)
        tokens, found = candidates(text, compiled)
        longest = max(longest, len(tokens))
        places = {(a, b): k for a, b, k in gold}
        ended: dict[int, int] = {}
        for i, j, f in found:
            k = KINDS.index(places.get((tokens[i][0], tokens[j - 1][1]), "OTHER"))
            rows.append((number, i, j, k, f))
            if k:
                ended[j] = k
        for _, i, _, k, _ in [r for r in rows[-len(found) :] if found and r[3]]:
            if i in ended:
                gold_follow[ended[i], k - 1] += 1
    owner, first, last, y = (np.array([r[c] for r in rows]) for c in range(4))
    x = np.zeros((len(rows), width))
    for at, r in enumerate(rows):
        x[at, r[4]] = 1
    gold = np.array([x[y == k + 1].sum(0) for k in range(kinds)])
    by_end = [np.flatnonzero(last == j) for j in range(longest + 1)]
    by_start = [np.flatnonzero(first == i) for i in range(longest + 1)]

    def objective(v: np.ndarray) -> tuple[float, np.ndarray]:
        w = v[: kinds * width].reshape(kinds, width)
        follow = np.vstack((np.zeros(kinds), v[kinds * width :].reshape(kinds, kinds)))
        score = x @ w.T
        forward = np.full((longest + 1, n, kinds + 1), -np.inf)
        forward[0, :, 0] = 0
        before = np.zeros((len(x), kinds))
        for j in range(1, longest + 1):
            forward[j, :, 0] = log_sum(forward[j - 1], 1)
            s = by_end[j]
            if len(s):
                before[s] = log_sum(forward[first[s], owner[s]][:, :, None] + follow[None], 1)
                at, total = grouped_log_sum(before[s] + score[s], owner[s])
                forward[j, at, 1:] = total
        logz = log_sum(forward[longest], 1)
        backward = np.zeros((longest + 1, n, kinds + 1))
        for i in range(longest - 1, -1, -1):
            backward[i] = backward[i + 1, :, :1]
            s = by_start[i]
            if len(s):
                own = score[s] + backward[last[s], owner[s], 1:]
                at, total = grouped_log_sum(log_sum(own[:, None, :] + follow[None], 2), owner[s])
                backward[i, at] = np.logaddexp(backward[i, at], total)
        after = backward[last, owner, 1:]
        share = np.exp(before + score + after - logz[owner][:, None])
        expected = share.T @ x
        came = np.exp(forward[first, owner][:, :, None] + follow[None] - before[:, None, :])
        moves = (came * share[:, None, :]).sum(0)
        value = float(logz.sum()) - float((gold * w).sum()) - float((gold_follow * follow).sum()) + l2 * float((v * v).sum()) / 2
        return value, np.concatenate(((expected - gold).ravel(), (moves - gold_follow)[1:].ravel())) + l2 * v

    v = minimise(objective, np.zeros(kinds * width + kinds * kinds), rounds)
    follow = np.zeros((kinds + 1, kinds + 1))
    follow[1:, 1:] = v[kinds * width :].reshape(kinds, kinds)
    store["model", n, seed] = Model(np.vstack((np.zeros(width), v[: kinds * width].reshape(kinds, width))), follow)
    return store["model", n, seed]


def minimise(f, x: np.ndarray, rounds: int, memory: int = 8) -> np.ndarray:
    """Limited-memory BFGS with backtracking."""
    value, g = f(x)
    steps: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(rounds):
        q, alphas = g.copy(), []
        for s, y in reversed(steps):
            a = (s @ q) / (y @ s)
            alphas.append(a)
            q -= a * y
        if steps:
            s, y = steps[-1]
            q *= (s @ y) / (y @ y)
        else:
            q /= max(1.0, np.abs(g).sum())
        for (s, y), a in zip(steps, reversed(alphas), strict=True):
            q += s * (a - (y @ q) / (y @ s))
        size = 1.0
        while True:
            new, ng = f(x - size * q)
            if new <= value - 1e-4 * size * (g @ q) or size < 1e-6:
                break
            size /= 2
        s, y = -size * q, ng - g
        if y @ s > 1e-12:
            steps = [*steps, (s, y)][-memory:]
        done = abs(value - new) < 1e-5 * max(1.0, abs(value))
        x, value, g = x + s, new, ng
        if done:
            break
    return x


def islands(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte ranges that can hold entities: chunks between white space with a digit or an at sign, and chunks that lie one blank from such; with their texts."""
    white = (data == 32) | (data == 10) | (data == 9) | (data == 13)
    s, e, coff = K.spans(~white, off)
    if not len(s):
        return s, e, np.zeros(0, np.int64)
    mark = np.zeros(256, bool)
    mark[48:58] = True
    mark[64] = True
    hit = np.flatnonzero(mark[data])
    own = np.zeros(len(s), bool)
    own[np.searchsorted(s, hit, "right") - 1] = True
    doc = np.searchsorted(coff, np.arange(len(s)), "right") - 1
    # One chunk on either side: an entity may begin or end there.
    near = own.copy()
    near[1:] |= own[:-1] & (doc[1:] == doc[:-1])
    near[:-1] |= own[1:] & (doc[1:] == doc[:-1])
    i = np.flatnonzero(near)
    if not len(i):
        return s[:0], e[:0], doc[:0]
    new = np.ones(len(i), bool)
    new[1:] = (i[1:] != i[:-1] + 1) | (doc[i[1:]] != doc[i[:-1]])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(i)) - 1
    return s[i[first]], e[i[last]], doc[i[first]]


def find(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """Entities: (doc_id, start_char, end_char, kind, value), in order, over whole texts.

    Null and empty texts have none. A null doc_id stays null, and repeated rows give repeated results. Other columns
    are not read. No shuffle.
    """
    model = model or train()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        compiled = patterns()
        for part in K.slices(batches):
            data, off = K.flat(part.column("text"))
            chars = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
            rows = []
            for s, e, d in zip(*(v.tolist() for v in islands(data, off)), strict=True):
                # Some bytes on both sides, from a character's first, for the context features; entities there are not new.
                lo, hi = max(int(off[d]), s - CONTEXT_BYTES), min(int(off[d + 1]), e + 4)
                while lo > off[d] and data[lo] & 0xC0 == 0x80:
                    lo -= 1
                while hi < off[d + 1] and data[hi] & 0xC0 == 0x80:
                    hi += 1
                text = data[lo:hi].tobytes().decode("utf-8", "replace")
                a, b, base = int(chars[s] - chars[lo]), int(chars[e] - chars[lo]), int(chars[lo] - chars[off[d]])
                rows += [(d, base + x, base + y, kind, text[x:y]) for x, y, kind in model.decode(text, compiled) if a <= x and y <= b]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").take(pa.array([r[0] for r in rows], pa.int64())), *(pa.array([r[k] for r in rows], t) for k, t in ((1, pa.int32()), (2, pa.int32()), (3, pa.string()), (4, pa.string())))],
                ["doc_id", "start_char", "end_char", "kind", "value"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, start_char int, end_char int, kind string, value string")


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data and secrets in all documents."""
    return find(K.table(spark, sf_dir, "documents"))
