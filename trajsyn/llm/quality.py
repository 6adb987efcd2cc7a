"""Quality classifier: histogram gradient-boosted trees over document statistics, traversed as flat arrays."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import crc_fold, labelled_sample, ship

#: The byte classes whose share of a text is a feature.
SHARES = {
    "upper": bytes(range(65, 91)),
    "lower": bytes(range(97, 123)),
    "digit": b"0123456789",
    "blank": b" \t",
    "line": b"\n\r",
    "stop": b".",
    "comma": b",",
    "ask": b"!?",
    "bar": b"|",
    "marks": b"#$%&*",
    "paren": b"()[]{}<>",
    "quote": b"\"'`",
    "glue": b"-_/\\=+~^@",
    "other": bytes(range(128, 256)),
}
_CLASS = np.zeros((256, len(SHARES)))
for _j, _b in enumerate(SHARES.values()):
    _CLASS[list(_b), _j] = 1
FEATURES = [*SHARES, "bytes", "words", "word_bytes", "longest", "distinct", "commonest", "lines", "line_repeat", "short_words", "upper_words", "marked_words"]


def statistics(text: str | None) -> list[float]:
    """FEATURES of one text; a null or empty text has zeros."""
    if not isinstance(text, str) or not text:
        return [0.0] * len(FEATURES)
    raw = np.frombuffer(text.encode("utf-8", "replace"), np.uint8)
    shares = (np.bincount(raw, minlength=256) @ _CLASS) / len(raw)
    words = text.split()
    n = max(1, len(words))
    seen: dict[str, int] = {}
    for w in words:
        seen[w] = seen.get(w, 0) + 1
    lens = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1, np.int64)
    lines = text.split("\n")
    marked = sum([k for w, k in seen.items() if not w[-1].isalnum() and w[-1] not in ".,;:"])
    upper = sum([k for w, k in seen.items() if len(w) > 1 and w.isupper()])
    more = [np.log1p(len(raw)), np.log1p(len(words)), lens.mean(), lens.max(), len(seen) / n, max(seen.values(), default=0) / n, np.log1p(len(lines)), 1 - len(set(lines)) / len(lines), (lens <= 2).mean(), upper / n, marked / n]
    return [*shares.tolist(), *map(float, more)]


class Forest:
    """Boosted trees as flat arrays: every node of every tree, leaves pointing at themselves."""

    def __init__(self, prior: float, roots: list[int], feature: list[int], cut: list[float], left: list[int], right: list[int], value: list[float], depth: int):
        self.prior, self.depth = prior, depth
        self.roots = np.array(roots, np.int64)
        self.feature, self.left, self.right = (np.array(x, np.int64) for x in (feature, left, right))
        self.cut, self.value = np.array(cut, float), np.array(value, float)

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.prior)
        if len(self.roots) and len(x):
            row = np.arange(len(x))[:, None]
            node = np.broadcast_to(self.roots, (len(x), len(self.roots)))
            for _ in range(self.depth):
                node = np.where(x[row, self.feature[node]] <= self.cut[node], self.left[node], self.right[node])
            total = total + self.value[node].sum(axis=1)
        return 1 / (1 + np.exp(-total))


def fit_forest(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, bins: int = 64, rate: float = 0.15, least: float = 2.0, ridge: float = 1.0) -> Forest:
    """Logistic loss, level-wise growth, gains from per-node histograms of gradients over quantile bins.

    Without rows, or with one class only, the forest has no trees and scores the (smoothed) base rate.
    """
    p = (y.sum() + 0.5) / (len(y) + 1)
    prior = float(np.log(p / (1 - p)))
    if len(y) < 2 or y.min() == y.max():
        return Forest(prior, [], [], [], [], [], [], 0)
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins)[1:-1])) for c in x.T]
    binned = np.stack([np.searchsorted(e, c, "left") for e, c in zip(edges, x.T)], axis=1)
    margin = np.full(len(y), prior)
    roots, feature, cut, left, right, value = [], [], [], [], [], []

    def add() -> int:
        k = len(feature)
        feature.append(0), cut.append(np.inf), left.append(k), right.append(k), value.append(0.0)
        return k

    for _ in range(trees):
        prob = 1 / (1 + np.exp(-margin))
        g, h = prob - y, prob * (1 - prob)
        roots.append(add())
        at, level = np.full(len(y), roots[-1]), [roots[-1]]
        for d in range(depth + 1):
            pos = {k: i for i, k in enumerate(level)}
            slot = np.full(len(feature), -1)
            slot[level] = range(len(level))
            live = np.flatnonzero(slot[at] >= 0)
            s, m = slot[at[live]], len(level)
            gs, hs = np.bincount(s, g[live], m), np.bincount(s, h[live], m)
            for k in level:
                value[k] = float(-rate * gs[pos[k]] / (hs[pos[k]] + ridge))
            if d == depth:
                break
            best = np.zeros(m)
            pick = np.full((m, 2), -1)
            for j in range(x.shape[1]):
                code = s * bins + binned[live, j]
                gl = np.bincount(code, g[live], m * bins).reshape(m, bins).cumsum(axis=1)[:, :-1]
                hl = np.bincount(code, h[live], m * bins).reshape(m, bins).cumsum(axis=1)[:, :-1]
                gr, hr = gs[:, None] - gl, hs[:, None] - hl
                gain = gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - (gs**2 / (hs + ridge))[:, None]
                gain[(hl < least / 4) | (hr < least / 4)] = 0
                gain[:, len(edges[j]) :] = 0
                top = gain.argmax(axis=1)
                better = gain[np.arange(m), top] > best + 1e-9
                best[better] = gain[np.arange(m), top][better]
                pick[better] = np.stack([np.full(m, j), top], axis=1)[better]
            new = []
            for k in level:
                j, b = pick[pos[k]]
                if j >= 0:
                    feature[k], cut[k], left[k], right[k] = int(j), float(edges[j][b]), add(), add()
                    mine = live[at[live] == k]
                    at[mine] = np.where(binned[mine, j] <= b, left[k], right[k])
                    new += [left[k], right[k]]
            level = new
            if not level:
                break
        margin = margin + np.array(value)[at]
    return Forest(prior, roots, feature, cut, left, right, value, depth)


def _statistics_udf():
    @pandas_udf("array<double>")
    def run(texts: pd.Series) -> pd.Series:
        return pd.Series([statistics(t) for t in texts], dtype=object)

    return run


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", mod: int = 5, fold: int = 0, sample: int = 20_000, **options) -> Forest:
    """A forest from at most `sample` labelled documents outside fold `fold` of crc32(doc_id) mod `mod`."""
    ship()
    rows = labelled_sample(docs, labels, label, mod, fold, sample).select(_statistics_udf()(F.col("text")).alias("x"), "y").collect()
    return fit_forest(np.array([r["x"] for r in rows], float).reshape(-1, len(FEATURES)), np.array([r["y"] for r in rows], float), **options)


def scorer(forest: Forest):
    """Column function: text -> probability of label 1."""
    ship()

    @pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        x = np.array([statistics(t) for t in texts], float).reshape(-1, len(FEATURES))
        return pd.Series(forest.score(x))

    return score


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, mod: int = 5, fold: int = 0) -> DataFrame:
    """doc_id, held_out, score, predicted of every row.

    Null and empty texts score by their (zero) statistics; a null id is in no fold; without labels every
    text scores the base rate 0.5.
    """
    forest = train(docs, labels, mod=mod, fold=fold)
    out = docs.select("doc_id", "text").withColumn("score", scorer(forest)(F.col("text")))
    return out.select("doc_id", (crc_fold(F.col("doc_id"), mod) == fold).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
