"""Personal data: exact patterns, and a linear-chain conditional random field that adds spans."""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterable, Sequence
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import only, ship, trim

KINDS = ("email", "ip", "card", "phone")
LABELS = ["O"] + [f"{p}-{k}" for k in KINDS for p in "BI"]
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_DIGITS = re.compile(r"[0-9]+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_ANY = re.compile(r"[0-9@]")
_TRIGGER = re.compile(r"[0-9@]|[\[({<]\s?(?:at|dot)\s?[\])}>]", re.I)
_TOKEN = re.compile(r"[A-Za-z0-9]+|[^\sA-Za-z0-9]")
Span = tuple[int, int, str]


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _emails(text: str) -> Iterable[Span]:
    """Leftmost matches of the email pattern: from each @ back over the run of local characters, on over the domain."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at) if start < at else None
        if m:
            yield start, m.end(), "email"
            done = m.end()
        at = text.find("@", max(at + 1, done))


def _ips(text: str) -> Iterable[Span]:
    """Leftmost runs of four digit groups joined by single dots; each run of groups is cut from its left."""
    chain: list[re.Match] = []
    for m in _DIGITS.finditer(text):
        if chain and not (m.start() == chain[-1].end() + 1 and text[chain[-1].end()] == "."):
            chain = []
        chain.append(m)
        if len(chain) == 4:
            if all(len(p := x.group().lstrip("0")) <= 3 and int(p or "0") <= 255 for x in chain):
                yield chain[0].start(), chain[3].end(), "ip"
            chain = []


def base_spans(text: str | None) -> list[Span]:
    """Spans of the fixed patterns, by start and then kind as in KINDS; ends exclusive, in code points."""
    if not isinstance(text, str) or not _ANY.search(text):
        return []
    out = list(_emails(text)) if "@" in text else []
    out += _ips(text)
    for m in _CARD.finditer(text):
        d = re.sub("[ -]", "", m.group())
        if 14 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), m.end(), "card"))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= len(re.sub("[^0-9]", "", m.group())) <= 15:
                out.append((m.start(), m.end(), "phone"))
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


def labelled_table(n: int = 300, seed: int = 3) -> list[tuple[str, list[Span]]]:
    """A small labelled table of invented lines: (text, spans), n rows made by rule from slots and spellings."""
    rng = np.random.default_rng(seed)
    letters = list("abcdefghijklmnopqrstuvwxyz")

    def word(lo: int = 2, hi: int = 9) -> str:
        return "".join(rng.choice(letters, int(rng.integers(lo, hi))))

    def num(k: int) -> str:
        return "".join(map(str, rng.integers(0, 10, k)))

    def pick(*x: str) -> str:
        return x[int(rng.integers(len(x)))]

    def email() -> str:
        user, host, top = pick(word(), f"{word()}.{word()}", f"{word()}{num(2)}", f"{word()}.{num(2)}"), pick(word(), f"{word()}{num(1)}.{word()}"), pick("com", "org", "net", "de")
        a, d = (("@", "."), (" [at] ", " [dot] "), (" (at) ", " (dot) "), ("[at]", "[dot]"), ("(at)", "."), (" @ ", " . "))[int(rng.integers(6))]
        return f"{user}{a}{host}{d}{top}"

    def phone() -> str:
        a, b, c = num(3), num(3), num(4)
        return pick(f"+1 ({a}) {b}-{c}", f"+{num(2)} {a} {b}{num(2)}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"({a}) {b} {c}", f"+{num(2)}-{a}-{b}-{num(2)}")

    def ip() -> str:
        p = [str(int(x)) for x in rng.integers(1, 255, 4)]
        return pick(".".join(p), ".".join(p), "[.]".join(p), " . ".join(p))

    def card() -> str:
        g = [num(4) for _ in range(4)]
        return pick("".join(g), " ".join(g), "-".join(g), ".".join(g))

    def other() -> str:
        return pick(f"version {num(1)}.{num(2)}.{num(1)}", f"20{num(2)}-0{num(1)}-1{num(1)}", f"{num(2)}.{num(2)}", f"password={num(2)}{word()}{num(3)}", f"{num(1)},{num(3)}", f"no. {num(3)}", f'token = "{num(3)}{word()}{num(5)}"', f"{num(2)}:{num(2)}", f"CC BY {num(1)}.0", f"@{word()}", f"{num(5)}", f"{num(3)}-{num(2)}", f"({num(4)})", f"{num(9)}")

    makers = dict(zip(KINDS, (email, ip, card, phone)))
    out = []
    for _ in range(n):
        text, spans = "", []
        for _ in range(int(rng.integers(1, 4))):
            text += " ".join(word() for _ in range(int(rng.integers(0, 6)))) + " "
            kind = pick(*KINDS, "", "")
            value = makers[kind]() if kind else other()
            if kind:
                spans.append((len(text), len(text) + len(value), kind))
            text += value + pick(" ", " ", ", ", ". ", "!! ", "$$$ ", "### ", " | ", "; ")
        out.append((text + word(), spans))
    return out


def _shape(token: str) -> str:
    if not token[0].isalnum():
        return token
    runs = re.sub("[A-Z]", "A", re.sub("[a-z]", "a", re.sub("[0-9]", "0", token)))
    short = "".join(k + ("" if len(m) == 1 else "+") for m in re.findall(r"A+|a+|0+", runs) for k in m[0])
    digits = sum(c.isdigit() for c in token)
    tail = f"/{digits}" if digits == len(token) and digits <= 20 else "/o" if digits else ""
    return (token.lower() if token.lower() in ("at", "dot", "version", "com", "org", "net") else short[:8]) + tail


Token = tuple[int, int, str]
REACH = 12
PIECE = 512
_WIDEN = 64


@lru_cache(maxsize=1 << 15)
def _short_shape(token: str) -> str:
    return _shape(token)


def _feature(text: str, a: int, b: int) -> str:
    """The word shape, marked where white space comes before."""
    mark = "_" if a == 0 or text[a - 1].isspace() else ""
    return mark + (_short_shape(text[a:b]) if b - a <= 40 else _shape(text[a:b]))


def tokenise(text: str) -> list[Token]:
    """(start, end, feature) of all tokens."""
    return [(m.start(), m.end(), _feature(text, m.start(), m.end())) for m in _TOKEN.finditer(text)]


def _edges(line: str, hot: Iterable[int]) -> Iterable[tuple[int, int]]:
    """Disjoint windows of text around the triggers, each end moved on to white space if that is within _WIDEN characters.

    A window grows by a fixed number of characters and windows are joined after that, so all of them
    together are no longer than the line, with or without blanks in it.
    """
    last = None
    for h in hot:
        a, b = max(0, h - 12 * REACH), min(len(line), h + 12 * REACH)
        if last and a <= last[1]:
            a = last[0]
        else:
            if last:
                yield last
            a = next((i for i in range(a, max(0, a - _WIDEN), -1) if line[i - 1].isspace()), max(0, a - _WIDEN) if a <= _WIDEN else a)
            if last and a < last[1]:
                a = last[1]
        b = next((i for i in range(b, min(len(line), b + _WIDEN)) if line[i].isspace()), len(line) if b + _WIDEN >= len(line) else b)
        last = (a, b)
    if last:
        yield last


def sequences(text: str, reach: int = REACH) -> Iterable[list[Token]]:
    """Token runs that can hold a span: `reach` tokens around each digit, @ or bracketed at/dot, within a line.

    A span needs such a trigger, so tokens further away are outside for certain.  Time and memory are linear
    in the length of the text.
    """
    start = 0
    for line in text.split("\n"):
        hot = [m.start() for m in _TRIGGER.finditer(line)]
        at = 0
        for lo, hi in _edges(line, hot):
            bounds = [(m.start(), m.end()) for m in _TOKEN.finditer(line, lo, hi)]
            near: list[int] = []  # tokens of the window that lie within reach of a trigger
            k = 0
            while at < len(hot) and hot[at] < hi:
                while k < len(bounds) and bounds[k][1] <= hot[at]:
                    k += 1
                near += range(max(near[-1] + 1 if near else 0, k - reach), min(len(bounds), k + reach + 1))
                at += 1
            run: list[Token] = []
            for n, i in enumerate(near):
                if n and i != near[n - 1] + 1:
                    yield run
                    run = []
                a, b = bounds[i]
                run.append((a + start, b + start, _feature(line, a, b)))
            if run:
                yield run
        start += len(line) + 1


def pieces(n: int, most: int = PIECE, lap: int = 2 * REACH) -> list[tuple[int, int, int, int]]:
    """(start, end, first, last): pieces of a run of n tokens to decode, and the part of each whose labels count."""
    if n <= most:
        return [(0, n, 0, n)]
    out, at = [], 0
    while at < n:
        end = min(n, at + most)
        out.append((at, end, at + lap // 2 if at else 0, end - lap // 2 if end < n else n))
        if end == n:
            break
        at = end - lap
    return out


OFFSETS = (-2, -1, 0, 1, 2)


class ChainField:
    """Linear-chain CRF over word shapes at OFFSETS; trained by gradient ascent, decoded by Viterbi over padded batches."""

    def __init__(self, shapes: Sequence[str]):
        self.index = {s: i + 2 for i, s in enumerate(shapes)}  # 0: outside the sequence, 1: unseen
        n = len(LABELS)
        self.emit = np.zeros((len(OFFSETS), len(shapes) + 2, n))
        self.trans = np.zeros((n, n))
        for j, b in enumerate(LABELS):
            if b[0] == "I":
                for i, a in enumerate(LABELS):
                    if a[2:] != b[2:]:
                        self.trans[i, j] = -1e4
        self.allowed = self.trans == 0
        self.first = np.array([-1e4 if x[0] == "I" else 0.0 for x in LABELS])

    def batch(self, seqs: Sequence[Sequence[Token]]) -> tuple[np.ndarray, np.ndarray]:
        longest = max(map(len, seqs))
        ids = np.zeros((len(seqs), longest + 4), np.int64)
        for i, s in enumerate(seqs):
            ids[i, 2 : 2 + len(s)] = [self.index.get(t[2], 1) for t in s]
        return ids, np.array([len(s) for s in seqs])

    def scores(self, ids: np.ndarray) -> np.ndarray:
        n = ids.shape[1] - 4
        return sum(self.emit[k, ids[:, 2 + o : 2 + o + n]] for k, o in enumerate(OFFSETS))

    def decode(self, seqs: Sequence[Sequence[Token]]) -> list[np.ndarray]:
        if not seqs:
            return []
        ids, lens = self.batch(seqs)
        e = self.scores(ids)
        back = np.zeros(e.shape, np.int8)
        v = e[:, 0] + self.first
        row = np.arange(len(seqs))
        for t in range(1, e.shape[1]):
            s = v[:, :, None] + self.trans[None]
            best = s.argmax(axis=1)
            new = np.take_along_axis(s, best[:, None, :], axis=1)[:, 0] + e[:, t]
            live = (t < lens)[:, None]
            back[:, t] = np.where(live, best, np.arange(len(LABELS)))
            v = np.where(live, new, v)
        cur = v.argmax(axis=1)
        out = np.zeros(e.shape[:2], np.int8)
        for t in range(e.shape[1] - 1, -1, -1):
            out[:, t] = cur
            cur = back[row, t, cur] if t else cur
        return [o[:k] for o, k in zip(out, lens)]

    def gradient(self, ids: np.ndarray, lens: np.ndarray, labels: Sequence[Sequence[int]]) -> tuple[np.ndarray, np.ndarray]:
        """Gradient of the log likelihood of the labels by (emit, trans): observed minus expected, by forward and backward sums."""
        b, n, m = len(ids), int(lens.max()), len(LABELS)
        gold = np.zeros((b, n), np.int64)
        for i, y in enumerate(labels):
            gold[i, : len(y)] = y
        mask = np.arange(n)[None, :] < lens[:, None]
        want = np.eye(m)[gold] * mask[:, :, None]
        pair = (gold[:, :-1] * m + gold[:, 1:])[mask[:, 1:]]
        want_t = np.bincount(pair, minlength=m * m).reshape(m, m)
        e = self.scores(ids)
        a = np.zeros((b, n, m))
        a[:, 0] = e[:, 0] + self.first
        for t in range(1, n):
            a[:, t] = _lse(a[:, t - 1][:, :, None] + self.trans[None], 1) + e[:, t]
        z = np.zeros((b, n, m))
        got_t = np.zeros((m, m))
        total = _lse(a[np.arange(b), lens - 1], 1)
        for t in range(n - 2, -1, -1):
            nxt = (e[:, t + 1] + z[:, t + 1])[:, None, :] + self.trans[None]
            live = mask[:, t + 1][:, None]
            z[:, t] = np.where(live, _lse(nxt, 2), 0)
            got_t += (np.exp(np.minimum(a[:, t][:, :, None] + nxt - total[:, None, None], 0)) * live[:, :, None]).sum(axis=0)
        post = np.exp(np.minimum(a + z - total[:, None, None], 0)) * mask[:, :, None]
        diff = want - post
        g = np.zeros_like(self.emit)
        for k, o in enumerate(OFFSETS):
            at = ids[:, 2 + o : 2 + o + n].ravel()
            for j in range(m):
                g[k, :, j] = np.bincount(at, diff[:, :, j].ravel(), g.shape[1])
        return g, np.where(self.allowed, want_t - got_t, 0)

    def fit(self, seqs: Sequence[Sequence[Token]], labels: Sequence[Sequence[int]], steps: int = 60, rate: float = 0.15, ridge: float = 0.01) -> None:
        """Ascent along the gradient with running first and second moments."""
        ids, lens = self.batch(seqs)
        moments = [[np.zeros_like(x), np.zeros_like(x)] for x in (self.emit, self.trans)]
        for step in range(1, steps + 1):
            g, g_t = self.gradient(ids, lens, labels)
            for x, d, mo in ((self.emit, g / len(seqs) - ridge * self.emit / 10, moments[0]), (self.trans, g_t / len(seqs), moments[1])):
                mo[0] = 0.9 * mo[0] + 0.1 * d
                mo[1] = 0.99 * mo[1] + 0.01 * d * d
                x += rate * (mo[0] / (1 - 0.9**step)) / (np.sqrt(mo[1] / (1 - 0.99**step)) + 1e-6) * (x > -5e3)


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


def train(table: Sequence[tuple[str, Sequence[Span]]] | None = None, **options) -> ChainField:
    """A field from a labelled table of (text, spans); by default the small built-in one."""
    seqs, labels = [], []
    for text, spans in table or labelled_table():
        toks = tokenise(text)
        y = [0] * len(toks)
        for a, b, kind in spans:
            inside = [i for i, t in enumerate(toks) if a <= t[0] < b]
            for n, i in enumerate(inside):
                y[i] = LABELS.index(f"{'I' if n else 'B'}-{kind}")
        seqs.append(toks)
        labels.append(y)
    seen = Counter(t[2] for s in seqs for t in s)
    field = ChainField([s for s, k in sorted(seen.items()) if k > 1])
    field.fit(seqs, labels, **options)
    return field


def _plausible(value: str, kind: str) -> bool:
    """Whether a decoded span holds what its kind must: the field proposes, this bounds its errors."""
    digits = re.sub("[^0-9]", "", value)
    if kind == "email":
        return bool(re.fullmatch(r"[\w.%+-]+\s?(?:@|[\[({<]\s?at\s?[\])}>])\s?[\w-]+(?:\s?(?:\.|[\[({<]\s?dot\s?[\])}>])\s?[\w-]+)+", value, re.I))
    if kind == "ip":
        parts = re.findall("[0-9]+", value)
        return len(parts) == 4 and all(len(p) <= 3 and int(p) <= 255 for p in parts) and not re.search("[A-Za-z]", value)
    if kind == "card":
        whole = bool(re.fullmatch(r"[0-9]{16}|[0-9]{4}([ .-])[0-9]{4}\1[0-9]{4}\1[0-9]{4}|[0-9]{4}([ .-])[0-9]{6}\2[0-9]{5}", value))  # a mistyped number is personal, too
        return whole or 14 <= len(digits) <= 19 and luhn(digits) and bool(re.fullmatch(r"[0-9]+(?:[ .-]?[0-9]+)*", value))
    return 10 <= len(digits) <= 15 and bool(re.fullmatch(r"\+?[0-9(][0-9 ().-]*[0-9]", value)) and bool(re.search(r"[ ().-]", value))


def _found(text: str, toks: Sequence[Token], y: np.ndarray) -> Iterable[Span]:
    """Spans of a labelled run of tokens that are plausible for their kind."""
    t = 0
    while t < len(toks):
        end = t + 1
        if y[t]:
            while end < len(toks) and y[end] and LABELS[y[end]][0] == "I":
                end += 1
            a, b, kind = toks[t][0], toks[end - 1][1], LABELS[y[t]][2:]
            if _plausible(text[a:b], kind):
                yield a, b, kind
        t = end


def _free(spans: Iterable[Span], base: Sequence[Span]) -> list[Span]:
    """The spans that overlap no base span: base spans by start, and the furthest end up to each of them."""
    starts = [a for a, _, _ in base]
    reach = np.maximum.accumulate([b for _, b, _ in base]).tolist() if base else []
    return [s for s in spans if not (k := bisect_left(starts, s[1])) or reach[k - 1] <= s[0]]


def find_spans(texts: Sequence[str | None], field: ChainField, budget: int = 200_000) -> list[tuple[list[Span], list[Span]]]:
    """For each text (base spans, all spans): spans the field adds overlap no base span.

    Runs of more than PIECE tokens are decoded in overlapping pieces, and at most about `budget` tokens wait
    for their labels, so memory is bounded for texts of any length.
    """
    base = [base_spans(t) for t in texts]
    extra: list[list[Span]] = [[] for _ in texts]
    held: list[tuple[int, list[Token]]] = []
    size = 0

    def flush() -> None:
        parts = [(k, p) for k, (_, toks) in enumerate(held) for p in pieces(len(toks))]
        labels = [np.zeros(len(toks), np.int8) for _, toks in held]
        order = sorted(range(len(parts)), key=lambda j: parts[j][1][1] - parts[j][1][0])
        at = 0
        while at < len(order):
            n = parts[order[at]][1][1] - parts[order[at]][1][0]
            some = [j for j in order[at : at + max(1, budget // (n + 16))] if parts[j][1][1] - parts[j][1][0] <= 2 * n + 16]
            at += len(some)
            for j, y in zip(some, field.decode([held[parts[j][0]][1][parts[j][1][0] : parts[j][1][1]] for j in some])):
                k, (lo, _, first, last) = parts[j]
                labels[k][first:last] = y[first - lo : last - lo]
        for (i, toks), y in zip(held, labels):
            if y.any():
                extra[i] += _free(_found(texts[i], toks, y), base[i])
        held.clear()

    for i, t in enumerate(texts):
        if isinstance(t, str) and _TRIGGER.search(t):
            for run in sequences(t):
                held.append((i, run))
                size += len(run)
                if size > budget:
                    flush()
                    size = 0
    flush()
    return [(b, sorted({*b, *x}, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))) for b, x in zip(base, extra)]


def redacted(text: str, spans: Sequence[Span]) -> str:
    """The text with each span (overlapping ones together) replaced by the name of its kind in brackets."""
    out, at = [], 0
    for a, b, kind in sorted(spans):
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def _written(spans: Sequence[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def finder(field: ChainField):
    """Column function: text -> counts of base spans by kind, base and all spans as text."""
    ship()
    held = SparkSession.active().sparkContext.broadcast(field)

    @pandas_udf("n_email long, n_ip long, n_card long, n_phone long, base string, spans string")
    def run(texts: pd.Series) -> pd.DataFrame:
        only("pii")
        rows = []
        for base, every in find_spans(list(texts), held.value):
            n = Counter(k for _, _, k in base)
            rows.append((*[n[k] for k in KINDS], _written(base), _written(every)))
        return pd.DataFrame(rows, columns=["n_email", "n_ip", "n_card", "n_phone", "base", "spans"])

    return run


def redactor(field: ChainField):
    """Column function: text -> text with personal data replaced; null stays null."""
    ship()
    held = SparkSession.active().sparkContext.broadcast(field)

    @pandas_udf("string")
    def run(texts: pd.Series) -> pd.Series:
        only("pii")
        trim()
        return pd.Series([redacted(t, every) if isinstance(t, str) else None for t, (_, every) in zip(texts, find_spans(list(texts), held.value))], dtype=object)

    return run


def find_personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans of every row; null and empty texts have none."""
    out = docs.select("doc_id", "text").withColumn("__f", finder(train())(F.col("text")))
    return out.select("doc_id", *[F.col(f"__f.n_{k}").alias(f"n_{k}") for k in KINDS], F.sha2(F.col("__f.base").cast("binary"), 256).alias("base_sha256"), F.col("__f.spans").alias("spans"))


def redact(docs: DataFrame) -> DataFrame:
    """docs (same columns) with personal data replaced in text; n_chars, where present, follows a changed text."""
    names = docs.columns
    out = docs.withColumn("__clean", redactor(train())(F.col("text")))
    if "n_chars" in names:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col("__clean") != F.col("text"), F.length("__clean").cast(kind)).otherwise(F.col("n_chars")))
    return out.withColumn("text", F.col("__clean")).select(*names)
