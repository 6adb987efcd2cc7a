"""Benchmark decontamination: word windows of benchmark items looked up in a broadcast hash set, each hit verified."""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import only, ship, staged, trim, unstage
from .text_kernels import ALNUM, Words, slices

FOUND = "n_words long, n_hit long, items array<string>, starts array<int>, ends array<int>"
_BITS = 22


class WindowSet:
    """Windows of one block of items as flat arrays: by window length the sorted hashes, a bitmap before them, and for
    each window its item and where its words lie in one buffer of all words.  About 24 bytes a window and the text itself."""

    def __init__(self, items: list[tuple[str, str]], width: int):
        self.items = sorted({i for i, _ in items})
        place = {x: k for k, x in enumerate(self.items)}
        found: dict[int, list[tuple[np.ndarray, ...]]] = defaultdict(list)
        buffer, size = [], 0
        for item, text in items:
            w = Words([text.encode("utf-8", "replace")], ALNUM)
            n = min(width, len(w.hash))
            if n:
                lens = w.ends - w.starts
                at = size + np.concatenate([[0], np.cumsum(lens + 1)[:-1]])
                first, h = w.windows(n)
                found[n].append((h, np.full(len(h), place[item], np.int32), at[first], (at[first + n - 1] + lens[first + n - 1] - at[first]).astype(np.int32)))
                line = b" ".join([w.word(j) for j in range(len(lens))]) + b" "
                buffer.append(line)
                size += len(line)
        self.buffer = b"".join(buffer)
        self.by_length = {n: self._sorted(parts) for n, parts in found.items()}

    def _sorted(self, parts: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
        h, item, at, size = (np.concatenate(x) for x in zip(*parts))
        by = np.lexsort((at, item, h))
        h, item, at, size = h[by], item[by], at[by], size[by]
        again = np.flatnonzero((h[1:] == h[:-1]) & (item[1:] == item[:-1])) + 1
        keep = np.ones(len(h), bool)
        for i in again.tolist():  # a window that an item repeats is kept once; equal hashes of other words are kept
            keep[i] = self._words(at[i], size[i]) != self._words(at[i - 1], size[i - 1])
        h, item, at, size = h[keep], item[keep], at[keep], size[keep]
        bitmap = np.zeros(1 << _BITS, bool)
        bitmap[(h >> np.uint64(64 - _BITS)).astype(np.int64)] = True
        return h, bitmap, item, at, size

    def _words(self, at: int, size: int) -> bytes:
        return self.buffer[at : at + size]

    def hits(self, n: int, hashes: np.ndarray) -> np.ndarray:
        """Which of the hashes are those of a window of n words."""
        keys, bitmap = self.by_length[n][:2]
        maybe = np.flatnonzero(bitmap[(hashes >> np.uint64(64 - _BITS)).astype(np.int64)])
        return maybe[keys[np.minimum(np.searchsorted(keys, hashes[maybe]), len(keys) - 1)] == hashes[maybe]]

    def of(self, n: int, key: int, words: bytes) -> list[str]:
        """Items with this window, the words compared."""
        keys, _, item, at, size = self.by_length[n]
        key = np.uint64(key)
        lo, hi = np.searchsorted(keys, key, "left"), np.searchsorted(keys, key, "right")
        return [self.items[item[i]] for i in range(lo, hi) if self._words(at[i], size[i]) == words]


def scan(texts: pd.Series, windows: WindowSet) -> pd.DataFrame:
    """FOUND for each text: word and hit counts, items whose windows occur, and character spans of runs of hit words."""
    n_words, n_hit = np.zeros(len(texts), np.int64), np.zeros(len(texts), np.int64)
    items: list[list[str]] = [[] for _ in range(len(texts))]
    starts: list[list[int]] = [[] for _ in range(len(texts))]
    ends: list[list[int]] = [[] for _ in range(len(texts))]
    for at, docs in slices(texts):
        w = Words(docs, ALNUM)
        n_words[at : at + len(docs)] = np.diff(w.first)
        delta = np.zeros(len(w.hash) + 1, np.int32)
        seen: dict[int, set[str]] = defaultdict(set)
        for n in windows.by_length:
            first, h = w.windows(n)
            maybe = windows.hits(n, h)
            for i, key in zip(first[maybe].tolist(), h[maybe].tolist()):
                of = windows.of(n, key, b" ".join([w.word(j) for j in range(i, i + n)]))
                if of:
                    delta[i] += 1
                    delta[i + n] -= 1
                    seen[int(np.searchsorted(w.first, i, "right")) - 1].update(of)
        hit = np.cumsum(delta[:-1]) > 0
        for d, of in seen.items():
            lo, hi = w.first[d], w.first[d + 1]
            on = hit[lo:hi]
            edge = np.flatnonzero(np.diff(on, prepend=False, append=False))
            k, data = at + d, docs[d]
            n_hit[k] = int(on.sum())
            items[k] = sorted(of)
            for a, b in zip(edge[0::2], edge[1::2]):
                starts[k].append(len(data[: w.starts[lo + a] - w.offsets[d]].decode("utf-8", "replace")))
                ends[k].append(len(data[: w.ends[lo + b - 1] - w.offsets[d]].decode("utf-8", "replace")))
    return pd.DataFrame({"n_words": n_words, "n_hit": n_hit, "items": items, "starts": starts, "ends": ends})


def item_blocks(benchmark: DataFrame, width: int, block_bytes: int) -> list[WindowSet]:
    """Window sets of blocks of items, each of about `block_bytes` of text; only non-null ids and texts count.

    Two bytes of text hold one window at most, so a set takes 13 times `block_bytes` in the worst case, and
    about six times for words of common length.
    """
    rows = benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text")).where("item is not null and text is not null")
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // block_bytes))
    out = []
    for b in range(n):
        part = rows.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == b) if n > 1 else rows
        out.append(WindowSet([(r["item"], r["text"]) for r in part.collect()], width))
    return out


def find_passages(docs: DataFrame, benchmark: DataFrame, text: str = "text", into: str = "found", width: int = 10, block_bytes: int = 4 << 20) -> DataFrame:
    """docs with a struct column `into` (FOUND): which words lie in occurrences of windows of benchmark items.

    Items go out as broadcast sets of at most about `block_bytes` of item text (measured first); a larger
    benchmark takes several passes over staged documents, and their spans are united, so nothing is
    left out.  An item of fewer than `width` words is one window; items without words, null ids and null
    texts have none.  Null and empty documents have no words.
    """
    ship(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    blocks = item_blocks(benchmark, width, block_bytes)
    if len(blocks) == 1:
        return docs.withColumn(into, _scanner(sc.broadcast(blocks[0]))(F.col(text)))
    cur = docs.withColumn(into, F.lit(None).cast(f"struct<{', '.join(x.replace(' ', ':', 1) for x in FOUND.split(', '))}>"))
    for b in blocks:
        new = staged(cur.withColumn(into, _uniter()(F.col(text), F.col(into), _scanner(sc.broadcast(b))(F.col(text)))), "passages")
        unstage(cur)
        cur = new
    return cur


def _scanner(held):
    @pandas_udf(FOUND)
    def run(texts: pd.Series) -> pd.DataFrame:
        only("decontaminate")
        out = scan(texts, held.value)
        trim()
        return out

    return run


def _uniter():
    @pandas_udf(FOUND)
    def run(texts: pd.Series, old: pd.DataFrame, new: pd.DataFrame) -> pd.DataFrame:
        out = []
        for t, (_, a), (_, b) in zip(texts, old.iterrows(), new.iterrows()):
            if a["items"] is None or not len(a["items"]):
                out.append(b.to_dict())
                continue
            marks = np.zeros(len(t) + 1, np.int32)
            for x in (a, b):
                np.add.at(marks, np.asarray(x["starts"], int), 1)
                np.add.at(marks, np.asarray(x["ends"], int), -1)
            w = Words([t.encode("utf-8", "replace")], ALNUM)
            at = np.cumsum(np.frombuffer(w.data, np.uint8) & 0xC0 != 0x80) - 1
            on = np.cumsum(marks)[at[w.starts]] > 0
            edge = np.flatnonzero(np.diff(on, prepend=False, append=False))
            starts, ends = at[w.starts[edge[0::2]]], at[w.ends[edge[1::2] - 1]]
            out.append({"n_words": len(w.hash), "n_hit": int(on.sum()), "items": sorted({*a["items"], *b["items"]}), "starts": starts.tolist(), "ends": ends.tolist()})
        return pd.DataFrame(out, columns=["n_words", "n_hit", "items", "starts", "ends"])

    return run


def cut_spans(text: Column, starts: Column, ends: Column, filler: str) -> Column:
    """text with each [start, end) of code points replaced by `filler`; spans are sorted and disjoint."""
    n = F.size(starts)
    pieces = F.transform(
        F.sequence(F.lit(0), n),
        lambda i: F.substring(
            text,
            F.when(i == 0, F.lit(1)).otherwise(F.try_element_at(ends, i) + 1),
            F.greatest(F.lit(0), F.when(i == n, F.length(text)).otherwise(F.try_element_at(starts, i + 1)) - F.when(i == 0, F.lit(0)).otherwise(F.try_element_at(ends, i))),
        ),
    )
    return F.when(n > 0, F.array_join(pieces, filler)).otherwise(text)


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = 10, drop_share: float = 0.5) -> DataFrame:
    """docs (same columns) without benchmark passages: spans are cut out; a document of which more than
    `drop_share` of the words were hit goes entirely.  Clean rows, null and empty texts stay as they are.
    n_chars, where there is such a column, follows the new text.
    """
    names = docs.columns
    df = find_passages(docs, benchmark, into="__found", width=width)
    df = df.where(F.col("__found.n_hit") <= drop_share * F.greatest(F.col("__found.n_words"), F.lit(1)))
    hit = F.col("__found.n_hit") > 0
    new = {"text": F.when(hit, cut_spans(F.col("text"), F.col("__found.starts"), F.col("__found.ends"), " ")).otherwise(F.col("text"))}
    df = df.withColumns({"__hit": hit, **new})
    if "n_chars" in names:
        kind = docs.schema["n_chars"].dataType
        df = df.withColumn("n_chars", F.when(F.col("__hit"), F.length("text").cast(kind)).otherwise(F.col("n_chars")))
    return df.select(*names)
