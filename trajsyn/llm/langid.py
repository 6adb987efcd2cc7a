"""Language identification: scripts narrow the candidates, Viterbi over per-word scores labels spans."""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterable, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import crc_fold, ship

#: First code points of ranges of scripts, and the script from there on.
SCRIPT_STARTS = [
    (0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"),
    (0x0700, "syriac"), (0x0750, "arabic"), (0x0780, "other"), (0x0900, "devanagari"), (0x0980, "bengali"), (0x0A00, "gurmukhi"),
    (0x0A80, "gujarati"), (0x0B00, "oriya"), (0x0B80, "tamil"), (0x0C00, "telugu"), (0x0C80, "kannada"), (0x0D00, "malayalam"),
    (0x0D80, "sinhala"), (0x0E00, "thai"), (0x0E80, "lao"), (0x0F00, "tibetan"), (0x1000, "myanmar"), (0x10A0, "georgian"),
    (0x1100, "hangul"), (0x1200, "ethiopic"), (0x13A0, "other"), (0x1780, "khmer"), (0x1800, "mongolian"), (0x18B0, "other"),
    (0x1C80, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x2C60, "latin"), (0x2C80, "other"),
    (0x3040, "kana"), (0x3100, "han"), (0x3130, "hangul"), (0x3190, "han"), (0x31F0, "kana"), (0x3200, "other"),
    (0x3400, "han"), (0xA000, "other"), (0xA720, "latin"), (0xA800, "other"), (0xAC00, "hangul"), (0xD7B0, "other"),
    (0xF900, "han"), (0xFB00, "latin"), (0xFB13, "armenian"), (0xFB1D, "hebrew"), (0xFB50, "arabic"), (0xFE00, "other"),
    (0xFE70, "arabic"), (0xFF00, "latin"), (0xFF66, "kana"), (0xFFA0, "hangul"), (0xFFE0, "other"), (0x20000, "han"), (0x30000, "other"),
]
SCRIPTS = sorted({s for _, s in SCRIPT_STARTS})
_STARTS = np.array([a for a, _ in SCRIPT_STARTS])
_SCRIPT = np.array([SCRIPTS.index(s) for _, s in SCRIPT_STARTS])
BUCKETS = 1 << 16
CACHE, CACHE_VALUES = 300_000, 16_000_000
WORD = re.compile(r"[^\W\d_]+")
_FAR = -50.0


def _grams(words: Sequence[str], orders: Iterable[int] = (1, 2, 3, 4)) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, word) of the hashed character n-grams of each word with its borders marked."""
    text = "".join([f"\x02{w}\x03" for w in words])
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    word = np.repeat(np.arange(len(words)), [len(w) + 2 for w in words])
    buckets, owners = [], []
    h = np.zeros(len(points), np.uint64)
    for n in range(1, max(orders) + 1):
        m = len(points) - n + 1
        if m <= 0:
            break
        h = h[:m] * np.uint64(0x100000001B3) + points[n - 1 :] * np.uint64(0x9E3779B97F4A7C15)
        if n in orders:
            ok = np.flatnonzero(word[:m] == word[n - 1 :])
            buckets.append(((h[ok] ^ (h[ok] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(n)) >> np.uint64(48))
            owners.append(word[ok])
    return np.concatenate(buckets).astype(np.int64), np.concatenate(owners)


def weights(words: Sequence[str], count: Sequence[int]) -> tuple[np.ndarray, np.ndarray]:
    """What words with these counts add to the buckets of n-grams and to the scripts of their language."""
    if not len(words):
        return np.zeros(BUCKETS), np.zeros(len(SCRIPTS))
    n = np.array(count, float)
    bucket, owner = _grams(words)
    points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
    of = _SCRIPT[np.searchsorted(_STARTS, points, "right") - 1]
    return np.bincount(bucket, np.sqrt(n)[owner], BUCKETS), np.bincount(of, np.repeat(n, [len(w) for w in words]), len(SCRIPTS))


class LanguageModel:
    """Per-language log probabilities of hashed n-grams and of whole scripts; labels documents and spans."""

    def __init__(self, langs: Sequence[str], grams: np.ndarray, scripts: np.ndarray, switch: float = 6.0):
        """grams, scripts: weights by bucket and by script, a column for each language."""
        self.langs, self.switch = list(langs), switch
        n = len(self.langs)
        logs = np.log((grams + 0.05) / (grams + 0.05).sum(axis=0))
        self.table = (logs - logs.mean(axis=1, keepdims=True)).astype(np.float32) if n else logs.astype(np.float32)
        share = scripts / np.maximum(scripts.sum(axis=0), 1)
        self.writes = share >= 0.01
        self.known: dict[str, int] = {}
        self.rows = np.zeros((0, n), np.float32)
        self.letters = np.zeros(0, np.int64)

    @classmethod
    def of_counts(cls, counts: dict[str, Counter], switch: float = 6.0) -> LanguageModel:
        langs = sorted(counts)
        grams, scripts = np.zeros((BUCKETS, len(langs))), np.zeros((len(SCRIPTS), len(langs)))
        for j, lang in enumerate(langs):
            g, s = weights(list(counts[lang]), list(counts[lang].values()))
            grams[:, j] += g
            scripts[:, j] += s
        return cls(langs, grams, scripts, switch)

    def __getstate__(self):
        return self.__dict__ | {"known": {}, "rows": self.rows[:0], "letters": self.letters[:0]}

    def word_scores(self, words: Sequence[str]) -> np.ndarray:
        """A row for each word: mean-free log likelihoods; languages that do not write its scripts fall far behind."""
        bucket, owner = _grams(words)
        by = np.argsort(owner, kind="stable")
        first = np.searchsorted(owner[by], np.arange(len(words)))
        out = np.add.reduceat(self.table[bucket[by]], first, axis=0) / 2
        points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        of = _SCRIPT[np.searchsorted(_STARTS, points, "right") - 1]
        allowed = np.logical_and.reduceat(self.writes[of], np.concatenate([[0], np.cumsum([len(w) for w in words])[:-1]]).astype(int), axis=0)
        some = allowed.any(axis=1, keepdims=True)
        return np.where(allowed | ~some, out, out + _FAR).astype(np.float32)

    def _lookup(self, docs: list[list[str]]) -> None:
        known = self.known
        new = list({w for words in docs for w in words if w not in known})
        if len(known) + len(new) > CACHE or (len(known) + len(new)) * len(self.langs) > CACHE_VALUES:
            known.clear()
            self.rows, self.letters = self.rows[:0], self.letters[:0]
            new = list({w for words in docs for w in words})
        if new:
            at = len(self.rows)
            self.rows = np.concatenate([self.rows, self.word_scores(new)])
            self.letters = np.concatenate([self.letters, np.array([sum(map(str.isalpha, w)) for w in new], np.int64)])
            known.update(zip(new, range(at, at + len(new))))

    def labels(self, docs: list[list[str]]) -> list[np.ndarray]:
        """The best language of every word of every document, switches costing `switch`; documents advance together."""
        self._lookup(docs)
        lens = np.array([len(d) for d in docs], np.int64)
        order = np.argsort(-lens, kind="stable")
        first = np.concatenate([[0], np.cumsum(lens)])
        get = self.known.__getitem__
        ids = np.fromiter((get(w) for d in docs for w in d), np.int64, int(first[-1]))
        n, longest = len(self.langs), int(lens.max(initial=0))
        kind = np.min_scalar_type(max(1, n - 1))
        back = np.zeros((len(ids), n), kind)
        active = np.searchsorted(-lens[order], -np.arange(longest), "left")
        v = np.zeros((len(docs), n), np.float32)
        own = np.arange(n, dtype=kind)
        rows, at0 = self.rows, first[:-1][order]
        for t in range(longest):
            k = active[t]
            at = at0[:k] + t
            if t:
                top = v[:k].argmax(axis=1)
                jump = v[np.arange(k), top] - self.switch
                stay = v[:k] >= jump[:, None]
                back[at] = np.where(stay, own, top[:, None])
                v[:k] = np.where(stay, v[:k], jump[:, None])
            v[:k] += rows[ids[at]]
        out = np.zeros(len(ids), kind)
        cur = v.argmax(axis=1)
        for t in range(longest - 1, -1, -1):
            k = active[t]
            at = at0[:k] + t
            out[at] = cur[:k]
            if t:
                cur[:k] = back[at, cur[:k]]
        return [out[a:b] for a, b in zip(first, first[1:])]

    def predict(self, texts: Iterable[str | None]) -> tuple[list[str], list[float]]:
        """For each text the language with most letters in its spans (ties: first by name) and its share; `und` without letters."""
        names, shares = [], []
        for docs in self._batches(texts):
            for words, lab in zip(docs, self.labels(docs)):
                letters = self.letters[[self.known[w] for w in words]] if words else np.zeros(0)
                if not self.langs or not letters.sum():
                    names.append("und"), shares.append(0.0)
                    continue
                by = np.bincount(lab, letters, len(self.langs))
                names.append(self.langs[int(by.argmax())]), shares.append(float(by.max() / by.sum()))
        return names, shares

    def spans(self, text: str | None) -> list[tuple[str, int, int]]:
        """(language, start, end) of runs of words, ends exclusive."""
        found = list(WORD.finditer(text)) if isinstance(text, str) else []
        found = [m for m in found if any(map(str.isalpha, m.group()))]
        if not found or not self.langs:
            return []
        lab = self.labels([[m.group().lower() for m in found]])[0]
        edge = [0, *(np.flatnonzero(lab[1:] != lab[:-1]) + 1).tolist(), len(lab)]
        return [(self.langs[lab[a]], found[a].start(), found[b - 1].end()) for a, b in zip(edge, edge[1:])]

    def _batches(self, texts: Iterable[str | None], most: int = 400_000):
        docs: list[list[str]] = []
        size = 0
        for t in texts:
            docs.append(_words(t) if isinstance(t, str) else [])
            size += len(docs[-1])
            if size > most:
                yield docs
                docs, size = [], 0
        yield docs


def _words(text: str) -> list[str]:
    return [w for w in WORD.findall(text.lower()) if w.isalpha() or any(map(str.isalpha, w))]


def _word_counts(frames: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
    """(lang, word, n) of each batch of (lang, text)."""
    for pdf in frames:
        counts: dict[str, Counter] = defaultdict(Counter)
        for lang, text in zip(pdf.lang, pdf.text):
            counts[lang].update(_words(text))
        rows = [(lang, w, n) for lang, c in counts.items() for w, n in c.items()]
        yield pd.DataFrame(rows, columns=["lang", "word", "n"]).astype({"n": "int64"})


def _weight_rows(frames: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
    """(lang, slot, weight) of each batch of (lang, word, n): a slot is a bucket, or BUCKETS plus a script."""
    for pdf in frames:
        for lang, part in pdf.groupby("lang"):
            both = np.concatenate(weights(part.word.tolist(), part.n.tolist()))
            at = np.flatnonzero(both)
            yield pd.DataFrame({"lang": lang, "slot": at, "weight": both[at]})


def train(docs: DataFrame, mod: int = 4, fold: int = 2, per_language: int = 800, switch: float = 6.0) -> LanguageModel:
    """A model from about `per_language` documents of each non-null language outside fold `fold` of crc32(doc_id) mod `mod`.

    Words are counted where the texts are; the driver gets sums by language and bucket, at most
    BUCKETS + len(SCRIPTS) rows for each language, whatever the texts are.
    """
    ship(docs.sparkSession)
    rows = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & (crc_fold(F.col("doc_id"), mod) != fold))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(sizes)
    grams, scripts = np.zeros((BUCKETS, len(langs))), np.zeros((len(SCRIPTS), len(langs)))
    if langs:
        unit = F.pmod(F.xxhash64("doc_id", F.lit("language")), F.lit(1 << 30)) / F.lit(float(1 << 30))
        share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, per_language / n)])
        counts = rows.where(unit < share[F.col("lang")]).select("lang", "text").mapInPandas(_word_counts, "lang string, word string, n long")
        counts = counts.groupBy("lang", "word").agg(F.sum("n").alias("n"))
        sums = counts.mapInPandas(_weight_rows, "lang string, slot int, weight double").groupBy("lang", "slot").agg(F.sum("weight").alias("weight"))
        got = sums.toPandas()
        column, slot = got.lang.map({lang: j for j, lang in enumerate(langs)}).to_numpy(int), got.slot.to_numpy(int)
        low = slot < BUCKETS
        grams[slot[low], column[low]] = got.weight.to_numpy()[low]
        scripts[slot[~low] - BUCKETS, column[~low]] = got.weight.to_numpy()[~low]
    return LanguageModel(langs, grams, scripts, switch)


def identifier(model: LanguageModel):
    """Column function: text -> (lang, score)."""
    ship()
    shared = SparkSession.active().sparkContext.broadcast(model)

    @pandas_udf("lang string, score double")
    def run(texts: pd.Series) -> pd.DataFrame:
        names, shares = shared.value.predict(texts)
        return pd.DataFrame({"lang": names, "score": shares})

    return run


def span_finder(model: LanguageModel):
    """Column function: text -> array<struct<lang, start, end>> of spans of one language."""
    ship()

    @pandas_udf("array<struct<lang:string,start:int,end:int>>")
    def run(texts: pd.Series) -> pd.Series:
        return pd.Series([[{"lang": a, "start": b, "end": c} for a, b, c in model.spans(t)] for t in texts], dtype=object)

    return run


def identify_documents(docs: DataFrame, mod: int = 4, fold: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row; `und` and 0 for null texts and texts without letters.

    A null id is in no fold.  Without any labelled row there is no language, and every text is `und`.
    """
    out = docs.select("doc_id", "text").withColumn("__l", identifier(train(docs, mod, fold))(F.col("text")))
    return out.select("doc_id", (crc_fold(F.col("doc_id"), mod) == fold).alias("held_out"), F.col("__l.lang").alias("lang_pred"), F.col("__l.score").alias("score"))
