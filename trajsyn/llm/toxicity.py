"""Toxicity: a subsequence string kernel, Nyström features on landmark words, and a linear support vector machine."""

from __future__ import annotations

import math
import re
import sys
import zlib
from collections import Counter
from collections.abc import Iterable, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import crc_fold, labelled_sample, only, ship, trim

ORDER, DECAY, POWER = 3, 0.6, 3
WIDE, STRIDE = 24, 12
CACHE = 150_000
SPACED = re.compile(r"(?<!\S)(?:\S\s){3,}\S(?!\S)")
INNER = re.compile(r"[\W\d_]+")
EDGE = re.compile(r"^\W+|\W+$")


def _codes(words: Sequence[str], width: int) -> np.ndarray:
    text = "".join([w.ljust(width, "\0") for w in words])
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, width)


def _decays(n: int) -> np.ndarray:
    d = np.arange(n)[:, None] - np.arange(n)[None, :]
    return np.where(d >= 0, DECAY ** np.maximum(d, 0), 0).astype(np.float32)


def subsequence_kernel(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Gap-weighted count of common subsequences of ORDER characters, for aligned rows of code points (0: none).

    Each skipped character on either side costs a factor DECAY, so inserted characters weaken a match
    but don't break it.  The recursion over positions is two triangular products per order.
    """
    same = ((a[:, :, None] == b[:, None, :]) & (a[:, :, None] > 0)).astype(np.float32) * np.float32(DECAY**2)
    da, db = _decays(a.shape[1]), _decays(b.shape[1]).T
    s = same
    for _ in range(ORDER - 1):
        p = np.matmul(np.matmul(da, s), db)
        s = same.copy()
        s[:, 0, :] = 0
        s[:, :, 0] = 0
        s[:, 1:, 1:] *= p[:, :-1, :-1]
    return s.sum(axis=(1, 2))


def common_subsequence(columns: np.ndarray, table: np.ndarray, size: int) -> np.ndarray:
    """Length of the longest common subsequence of each word and a landmark of `size` characters.

    columns: one row for each position of the words, of alphabet indices; table: for each index the bits of
    the landmark's positions that hold it.  All words advance together, a bit-parallel step for each position.
    """
    full = np.uint32((1 << size) - 1)
    v = np.full(columns.shape[1], full, np.uint32)
    for col in columns:
        m = table[col]
        u = v & m
        v = ((v + u) | (v - u)) & full
    return size - np.bitwise_count(v).astype(np.int64)


def least_common(landmark: str) -> int:
    """Fewer common characters than this in order count as no similarity at all."""
    return max(4, -(-6 * len(landmark) // 10))


class Landmarks:
    """Normalised kernel values of words against a fixed list of landmark words."""

    def __init__(self, words: list[str]):
        self.words = words
        self.codes = [_codes([w], len(w)) for w in words]
        self.own = np.array([float(subsequence_kernel(c, c)[0]) for c in self.codes])
        letters = sorted({c for w in words for c in w})
        self.index = np.zeros(0x110000, np.uint8 if len(letters) < 255 else np.uint16)
        self.index[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.tables = np.zeros((len(words), len(letters) + 1), np.uint32)
        for j, w in enumerate(words):
            for i, c in enumerate(w):
                self.tables[j, letters.index(c) + 1] |= np.uint32(1 << i)
        self.least = [least_common(w) for w in words]

    def values(self, words: Sequence[str]) -> np.ndarray:
        """K[i, j]: similarity of word i (at most WIDE characters) and landmark j, to the power POWER (a product of
        kernels is one, and a sharper one); zero where too few characters agree in order."""
        out = np.zeros((len(words), len(self.words)), np.float32)
        lens = np.array([len(w) for w in words])
        for lo, hi in ((3, 6), (6, 8), (8, 10), (10, 12), (12, 16), (16, WIDE)):
            at = np.flatnonzero((lens > lo) & (lens <= hi))
            for k in range(0, len(at), 20_000):
                self._fill(words, at[k : k + 20_000], hi, out)
        return out

    def _fill(self, words: Sequence[str], at: np.ndarray, width: int, out: np.ndarray) -> None:
        codes = _codes([words[i] for i in at], width)
        columns = np.ascontiguousarray(self.index[codes].T)
        own = np.full(len(at), np.nan, np.float32)
        for j, z in enumerate(self.words):
            if width < self.least[j]:
                continue
            table = self.tables[j]
            shared = table[columns[0]]
            for col in columns[1:]:
                shared |= table[col]
            hit = np.flatnonzero(np.bitwise_count(shared) >= self.least[j])
            hit = hit[common_subsequence(columns[:, hit], table, len(z)) >= self.least[j]]
            new = hit[np.isnan(own[hit])]
            for k in range(0, len(new), 2000):
                c = codes[new[k : k + 2000]]
                own[new[k : k + 2000]] = subsequence_kernel(c, c)
            for k in range(0, len(hit), 2000):
                part = hit[k : k + 2000]
                raw = subsequence_kernel(codes[part], np.broadcast_to(self.codes[j], (len(part), len(z))))
                out[at[part], j] = (raw / np.sqrt(np.maximum(own[part] * self.own[j], 1e-12))) ** POWER


def tokens(text: str | None) -> list[str]:
    """Distinct lower-case white-space tokens, and runs of single characters joined."""
    if not isinstance(text, str):
        return []
    low = text.lower()
    out = set(low.split())
    out.update("".join(m.group().split()) for m in SPACED.finditer(low))
    return list(out)


def pieces(token: str) -> list[str]:
    """A token without marks at its ends, and its letters alone; a long one as overlapping windows that cover it whole."""
    t = EDGE.sub("", token)
    if len(t) <= WIDE:
        return [t] if t.isalpha() else [t, INNER.sub("", t)]
    return [t[i : i + WIDE] for i in range(0, len(t) - WIDE + STRIDE, STRIDE)]


class ToxicityModel:
    """Margin of a text: the largest margin of its tokens; score: a logistic function of it."""

    def __init__(self, landmarks: list[str], weights: np.ndarray, bias: float, slope: float, offset: float):
        self.marks = Landmarks(landmarks)
        self.weights, self.bias, self.slope, self.offset = weights, bias, slope, offset
        self.known: dict[str, float] = {}

    def __getstate__(self):
        return self.__dict__ | {"known": {}}

    def word_margins(self, toks: Sequence[str]) -> np.ndarray:
        parts = [pieces(t) for t in toks]
        flat = [p for ps in parts for p in ps]
        f = self.marks.values(flat) @ self.weights + self.bias if flat else np.zeros(0)
        first = np.concatenate([[0], np.cumsum([len(p) for p in parts])[:-1]]).astype(int)
        return np.maximum.reduceat(f, first) if flat else f

    def margins(self, texts: Iterable[str | None]) -> np.ndarray:
        out: list[float] = []
        batch: list[list[str]] = []
        size = 0
        for t in texts:
            batch.append(tokens(t))
            size += len(batch[-1])
            if size > 50_000:
                out += self._joined(batch)
                batch, size = [], 0
        return np.array(out + self._joined(batch), float)

    def _joined(self, batch: list[list[str]]) -> list[float]:
        known = self.known
        new = list({t for toks in batch for t in toks if t not in known})
        if len(known) + len(new) > CACHE:
            known.clear()
            new = list({t for toks in batch for t in toks})
        if new:
            known.update(zip(new, self.word_margins(new).tolist()))
        return [max([known[t] for t in toks], default=self.bias) for toks in batch]

    def score(self, margins: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * margins + self.offset, -30, 30)))


def distinct_texts(bags: list[tuple[set[str], int]], rounds: int = 4) -> list[tuple[set[str], int]]:
    """One of the texts with the same label that share the least hash of their long words: copies are no independent evidence."""
    for salt in range(rounds):
        keys: dict[tuple, tuple[set[str], int]] = {}
        for i, (words, v) in enumerate(bags):
            keys.setdefault((v, min((zlib.crc32(w.encode("utf-8", "replace"), salt * 7919 + 1) for w in words if len(w) >= 8), default=-i)), (words, v))
        bags = list(keys.values())
    return bags


def witnesses(pos: list[set[str]], neg: list[set[str]], doubt: float = 0.01) -> list[str]:
    """Words that mark toxic texts, the strongest first.

    A word qualifies if so many toxic among its texts would be a chance of less than `doubt`, over all
    words together, by a bound on the binomial tail.
    """
    n_neg = Counter(w for s in neg for w in s)
    n_pos = Counter(w for s in pos for w in s)
    base = len(pos) / (len(pos) + len(neg))
    need = math.log(max(2, len(n_pos)) / doubt)
    out = []
    for w, k in n_pos.items():
        n = k + n_neg[w]
        q = k / n
        if len(w) >= 4 and k > 2 and q > base:
            e = n * (q * math.log(q / base) + ((1 - q) * math.log((1 - q) / (1 - base)) if q < 1 else 0))
            if e >= need:
                out.append((-e, w))
    return [w for _, w in sorted(out)]


def _diverse(words: list[str], most: int) -> list[str]:
    """Up to `most` of the words, farthest first: next comes the one least similar to those chosen, the earlier on ties."""
    words = [w for w in words if len(w) <= 20][:400]
    out: list[str] = []
    likeness = np.zeros(len(words))
    while len(out) < min(most, len(words)):
        i = int(np.argmin(np.round(likeness, 1) if out else likeness))
        if likeness[i] > 0.95:
            break
        out.append(words[i])
        likeness = np.maximum(likeness, Landmarks([words[i]]).values(words)[:, 0] ** (1 / POWER))
    return out


def _variants(word: str, rng: np.random.Generator) -> list[str]:
    """The word with inserted characters: what gapped spellings look like."""
    out = [word]
    for mark in (".", "-", "*", "", "x", "e", "o"):
        i = int(rng.integers(1, len(word)))
        out.append(word[:i] + (mark or word[i]) + word[i:])
    return out


def fit(texts: Sequence[str], y: Sequence[int], most_landmarks: int = 40, ridge: float = 1.0, seed: int = 9) -> ToxicityModel:
    """Weak labels of whole texts give word-level training cases; then a squared-hinge SVM on Nyström features.

    Positive cases are the witnesses of toxic texts and their spellings with inserted characters.
    Negative cases are words of clean texts, first a draw of them and then those that score highest (hard ones).
    Without toxic or without clean texts nothing is learnt and every text scores low.
    """
    rng = np.random.default_rng(seed)
    seen: dict[str, int] = {}
    for t, v in zip(texts, y):
        seen.setdefault(t, v)
    bags = distinct_texts([({sys.intern(EDGE.sub("", w)) for w in tokens(t)}, v) for t, v in seen.items()])
    pos, neg = [s for s, v in bags if v], [s for s, v in bags if not v]
    found = witnesses(pos, neg) if pos and neg else []
    if not found:
        return ToxicityModel([], np.zeros(0), -1.0, 4.0, 0.0)
    good = sorted({v for w in found[:200] for v in _variants(w, rng) if len(v) <= WIDE})
    clean = sorted({p for s in neg for w in s for p in pieces(w)} - set(good))
    marks = _diverse(found, most_landmarks)
    likeness = Landmarks(marks).values(clean).max(axis=1)
    near = np.flatnonzero(likeness > 0)
    near = near[np.argsort(-likeness[near], kind="stable")]
    other = _diverse([clean[i] for i in near[:400]], most_landmarks // 2)
    land = Landmarks(marks + other)
    gram = land.values(land.words).astype(float)
    val, vec = np.linalg.eigh((gram + gram.T) / 2)
    keep = val > 1e-2
    whiten = vec[:, keep] / np.sqrt(val[keep])
    phi_pos = land.values(good) @ whiten
    near = near[:40_000]
    phi_near = land.values([clean[i] for i in near]) @ whiten
    words = set(found)
    weight = np.array([5.0 if g in words else 1.5 for g in good])
    pick = np.arange(min(len(near), 4000))
    for _ in range(4):
        x = np.vstack([phi_pos, phi_near[pick], np.zeros((1, whiten.shape[1]))])
        t = np.concatenate([np.ones(len(phi_pos)), -np.ones(len(pick) + 1)])
        c = np.concatenate([weight, np.ones(len(pick)), [100.0]])
        w, bias = _squared_hinge(x, t, c, ridge)
        hard = np.flatnonzero(phi_near @ w + bias > -0.5)
        pick = np.unique(np.concatenate([pick, hard]))
    model = ToxicityModel(land.words, whiten @ w, float(bias), 1.0, 0.0)
    m = model.margins(list(seen))
    odd = phi_pos @ w + bias
    cost = np.concatenate([np.ones(len(m)), np.full(len(odd), 0.1)])
    model.slope, model.offset = _logistic(np.concatenate([m, odd]), np.array([*seen.values(), *np.ones(len(odd))], float), cost)
    model.known = {}
    return model


def _squared_hinge(x: np.ndarray, t: np.ndarray, c: np.ndarray, ridge: float, steps: int = 30) -> tuple[np.ndarray, float]:
    """Primal Newton steps of the L2 support vector machine with a bias."""
    z = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(z.shape[1])
    reg = np.full(z.shape[1], ridge)
    reg[-1] = 1e-6
    for _ in range(steps):
        on = t * (z @ w) < 1
        a = z[on] * c[on][:, None]
        new = np.linalg.solve(a.T @ z[on] + np.diag(reg), a.T @ t[on])
        if np.abs(new - w).max() < 1e-9:
            break
        w = new
    return w[:-1], float(w[-1])


def _logistic(m: np.ndarray, y: np.ndarray, c: np.ndarray, steps: int = 200) -> tuple[float, float]:
    """Slope and offset by Newton steps with a little ridge; c: weight of each case."""
    z = np.stack([m, np.ones(len(m))], axis=1)
    w = np.array([4.0, 0.0])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (c * (p - y)) + 1e-2 * np.array([w[0] - 4, w[1]])
        h = (z * (c * p * (1 - p))[:, None]).T @ z + 1e-2 * np.eye(2)
        step = np.linalg.solve(h, g)
        w = w - step * min(1.0, 2.0 / np.abs(step).max()) if np.abs(step).max() > 1e-9 else w
    return (float(w[0]), float(w[1])) if w[0] > 0.1 else (4.0, 0.0)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", mod: int = 5, fold: int = 0, sample_toxic: int = 2500, sample_clean: int = 4000) -> ToxicityModel:
    """A model from at most `sample_toxic` + `sample_clean` labelled documents outside the fold; the rest is not read for it."""
    rows = []
    for value, most in ((1, sample_toxic), (0, sample_clean)):
        part = labelled_sample(docs, labels.where(F.col(label) == value), label, mod, fold, most)
        rows += [(r["text"], r["y"]) for r in part.select("text", "y").collect()]
    rows.sort()
    return fit([t for t, _ in rows], [v for _, v in rows])


def scorer(model: ToxicityModel):
    """Column function: text -> score in 0..1."""
    ship()
    held = SparkSession.active().sparkContext.broadcast(model)

    @pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        only("toxicity")
        m = held.value
        out = m.score(m.margins(texts))
        trim()
        return pd.Series(out, dtype="float64")

    return score


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, mod: int = 5, fold: int = 0) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; null and empty texts get the score of no evidence.

    A null id is in no fold; rows that repeat an id are scored each by its own text.
    """
    model = train(docs, labels, mod=mod, fold=fold)
    out = docs.select("doc_id", "text").withColumn("score", scorer(model)(F.col("text")))
    return out.select("doc_id", (crc_fold(F.col("doc_id"), mod) == fold).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """docs (same columns) without the rows whose text scores `threshold` or more."""
    model = train(docs, labels)
    return docs.withColumn("__toxicity", scorer(model)(F.col("text"))).where(F.col("__toxicity") < threshold).drop("__toxicity")
