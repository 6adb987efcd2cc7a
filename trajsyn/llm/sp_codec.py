"""SentencePiece BPE encoding by vectorised merge rounds over distinct pre-tokens, and decoding."""

from __future__ import annotations

import hashlib
import heapq
import re
from collections import Counter
from collections.abc import Iterable, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import on_change, only, ship, trim

SPACE = "▁"
_NONE = np.int32(2**31 - 1)
CACHE, CACHE_CHARS = 100_000, 8_000_000
LONG = 512


class PieceCodec:
    """Encoder and decoder with the vocabulary and scores of one BPE model with byte fallback.

    Supported are models with identity normalisation, a dummy prefix and escaped white space, as checked
    when the model is read.  A pre-token is a maximal piece of text over whose ends no vocabulary piece
    reaches, so merges inside it need no context; distinct ones are encoded together, a round at a time.
    """

    def __init__(self, model_file: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as pb

        spec = pb.ModelProto()
        with open(model_file, "rb") as f:
            spec.ParseFromString(f.read())
        norm = spec.normalizer_spec
        if spec.trainer_spec.model_type != 2 or norm.precompiled_charsmap or norm.remove_extra_whitespaces or not norm.add_dummy_prefix or not norm.escape_whitespaces:
            raise ValueError("only BPE models with identity normalisation and a dummy prefix are supported")
        lib = sentencepiece.SentencePieceProcessor(model_file=model_file)
        self.eos = lib.eos_id()
        n = lib.get_piece_size()
        pieces = [p.piece for p in spec.pieces]
        kinds = [p.type for p in spec.pieces]  # 1 normal, 2 unknown, 3 control, 4 user-defined, 5 unused, 6 byte
        if 4 in kinds or 5 in kinds or 6 not in kinds:
            raise ValueError("user-defined or unused pieces, or none for bytes")
        self.byte = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(pieces, kinds)) if k == 6}
        normal = {p: i for i, (p, k) in enumerate(zip(pieces, kinds)) if k == 1}
        if any(SPACE in p.lstrip(SPACE) or "\n" in p for p in normal):
            raise ValueError("pieces reach over word starts or lines")
        extra = sorted({c for p in normal for c in p} - normal.keys())
        self.names = pieces + extra
        self.symbol = normal | {c: n + i for i, c in enumerate(extra)}
        self.n_pieces = n
        self.raw: list[bytes] = [bytes([int(p[3:5], 16)]) if k == 6 else b"" if k == 3 else p.replace(SPACE, " ").encode() if k == 1 else " ⁇ ".encode() for p, k in zip(pieces, kinds)]
        scores = sorted({-spec.pieces[i].score for p, i in normal.items() if len(p) > 1})
        level = {x: r for r, x in enumerate(scores)}
        rank = {i: level[-spec.pieces[i].score] for p, i in normal.items() if len(p) > 1}
        shared = Counter(rank.values())
        self.size = len(self.names) + 1  # the last stands for any character without a symbol
        keys, to = [], []
        unsafe = np.zeros(self.size, bool)
        for p, i in normal.items():
            for k in range(1, len(p)):
                a, b = self.symbol.get(p[:k]), self.symbol.get(p[k:])
                if a is not None and b is not None:
                    keys.append(a * self.size + b)
                    to.append(i)
                    for x in (a, b):
                        if rank.get(x, -1) > rank[i]:
                            unsafe[x] = True
                    unsafe[i] |= shared[rank[i]] > 1
        by = np.argsort(np.array(keys, np.int64))
        self.keys, self.to = np.array(keys, np.int64)[by], np.array(to, np.int32)[by]
        self.rank = np.full(self.size, _NONE, np.int32)
        self.rank[list(rank)] = list(rank.values())
        self.unsafe = unsafe
        self.cut = re.compile(f"\n|{SPACE}*[^{SPACE}\n]+|{SPACE}+")
        self.cache: dict[str, tuple[str, int, str]] = {}
        self.cached = 0
        self.code = np.full(0x110000, self.size - 1, np.int32)
        for c, i in self.symbol.items():
            if len(c) == 1:
                self.code[ord(c)] = i

    def _pairs(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rank, merged symbol) of adjacent symbols."""
        key = left.astype(np.int64) * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        made = self.to[at]
        return np.where(self.keys[at] == key, self.rank[made], _NONE), made

    def merge(self, words: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
        """(symbols, first symbol of each word) after all merges.

        Each round finds each word's best adjacent pair and merges its occurrences, leftmost first and
        none overlapping; only the first, where the new symbol might at once have a still better pair.
        Words without a pair leave the working set.
        """
        points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        sym = self.code[points]
        lens = np.fromiter(map(len, words), np.int64, len(words))
        word = np.repeat(np.arange(len(words)), lens)
        out_sym, out_word = [], []
        rank = np.full(len(sym), _NONE, np.int32)
        inner = np.flatnonzero(word[1:] == word[:-1])
        made = np.zeros(len(sym), np.int32)
        rank[inner], made[inner] = self._pairs(sym[inner], sym[inner + 1])
        while len(sym):
            starts = np.flatnonzero(np.diff(word, prepend=-1))
            best = np.minimum.reduceat(rank, starts)
            sizes = np.diff(starts, append=len(sym))
            live = np.repeat(best < _NONE, sizes)
            if not live.all():
                out_sym.append(sym[~live])
                out_word.append(word[~live])
                sym, word, rank, made = sym[live], word[live], rank[live], made[live]
                if not len(sym):
                    break
                sizes, best = sizes[best < _NONE], best[best < _NONE]
            hit = np.flatnonzero(rank == np.repeat(best, sizes))
            run_start = np.ones(len(hit), bool)
            run_start[1:] = (hit[1:] != hit[:-1] + 1) | (word[hit[1:]] != word[hit[:-1]])
            run_at = np.maximum.accumulate(np.where(run_start, np.arange(len(hit)), 0))
            take = (np.arange(len(hit)) - run_at) % 2 == 0
            first = np.ones(len(hit), bool)
            first[1:] = word[hit[1:]] != word[hit[:-1]]
            take &= first | ~self.unsafe[made[hit]]
            hit = hit[take]
            sym[hit] = made[hit]
            keep = np.ones(len(sym), bool)
            keep[hit + 1] = False
            at = np.cumsum(keep) - 1
            sym, word, rank, made = sym[keep], word[keep], rank[keep], made[keep]
            hit = at[hit]
            redo = np.unique(np.concatenate([hit, hit[hit > 0] - 1]))
            rank[redo] = _NONE
            redo = redo[redo < len(sym) - 1]
            redo = redo[word[redo] == word[redo + 1]]
            rank[redo], made[redo] = self._pairs(sym[redo], sym[redo + 1])
        if out_sym:
            sym, word = np.concatenate(out_sym), np.concatenate(out_word)
        by = np.argsort(word, kind="stable")
        return sym[by], np.searchsorted(word[by], np.arange(len(words) + 1))

    def merge_long(self, word: str) -> np.ndarray:
        """The symbols of one long word after all merges, as merge() has them.

        Its rounds touch the places of the word's minimum rank alone: places wait in a bucket for each rank, and
        neighbours are found by links, so a round costs what it merges and not the length of the word.
        """
        sym = self.code[np.frombuffer(word.encode("utf-32-le", "surrogatepass"), np.uint32)]
        n = len(sym)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        rank, made = np.full(n + 1, _NONE, np.int32), np.zeros(n + 1, np.int32)
        rank[: n - 1], made[: n - 1] = self._pairs(sym[:-1], sym[1:])
        waiting: dict[int, list[np.ndarray]] = {}
        heap: list[int] = []

        def put(places: np.ndarray) -> None:
            places = places[rank[places] < _NONE]
            places = places[np.argsort(rank[places], kind="stable")]
            of = rank[places]
            edge = np.flatnonzero(np.diff(of, prepend=-1))
            for a, b in zip(edge, [*edge[1:], len(of)]):
                r = int(of[a])
                if r not in waiting:
                    waiting[r] = []
                    heapq.heappush(heap, r)
                waiting[r].append(places[a:b])

        put(np.arange(n - 1))
        while heap:
            r = heapq.heappop(heap)
            parts = waiting.pop(r)
            hit = np.unique(np.concatenate(parts)) if len(parts) > 1 else parts[0]
            hit = hit[rank[hit] == r]
            if not len(hit):
                continue
            start = np.ones(len(hit), bool)
            start[1:] = hit[1:] != after[hit[:-1]]
            run_at = np.maximum.accumulate(np.where(start, np.arange(len(hit)), 0))
            take = (np.arange(len(hit)) - run_at) % 2 == 0
            if self.unsafe[made[hit[0]]]:  # the new symbol might at once have a better pair: the first alone
                take[1:] = False
                waiting[r] = [hit[1:]]
                heapq.heappush(heap, r)
            hit = hit[take]
            gone = after[hit]
            sym[hit] = made[hit]
            rank[gone] = _NONE
            after[hit] = after[gone]
            inner = hit[after[hit] < n]
            before[after[inner]] = inner
            redo = np.unique(np.concatenate([hit, before[hit][before[hit] >= 0]]))
            rank[redo] = _NONE
            redo = redo[after[redo] < n]
            rank[redo], made[redo] = self._pairs(sym[redo], sym[after[redo]])
            put(redo)
        out, at = [], 0
        while at < n:
            out.append(at)
            at = int(after[at])
        return sym[out]

    def _learn(self, words: list[str]) -> None:
        short = [w for w in words if len(w) <= LONG]
        sym, first = self.merge(short)
        syms, bounds = sym.tolist(), first.tolist()
        for w, a, b in zip(short, bounds, bounds[1:]):
            self._keep(w, syms[a:b])
        for w in words:
            if len(w) > LONG:
                self._keep(w, self.merge_long(w).tolist())

    def _keep(self, w: str, ids: list[int]) -> None:
        if max(ids) >= self.n_pieces:
            ids = self._bytes_for(w, ids)
        self.cache[w] = (" ".join(map(str, ids)), len(ids), self._text(ids))
        self.cached += len(w)

    def _bytes_for(self, word: str, ids: list[int]) -> list[int]:
        """Symbols without a piece become the bytes of their character."""
        out, at = [], 0
        for i in ids:
            name = self.names[i] if i < len(self.names) else word[at]
            at += len(name)
            out += [i] if i < self.n_pieces else [self.byte[b] for b in name.encode("utf-8", "replace")]
        return out

    def _text(self, ids: Iterable[int]) -> str:
        raw = self.raw
        return b"".join([raw[i] for i in ids]).decode("utf-8", "replace")

    def pretokens(self, text: str) -> list[str]:
        return self.cut.findall(SPACE + text.replace(" ", SPACE)) if text else []

    def encoded(self, texts: Iterable[str | None]) -> Iterable[list[tuple[str, int, str]]]:
        """For each text its pre-tokens' (ids as text, number, decoded text); new ones of a batch are merged together."""
        batch: list[list[str]] = []
        size = 0
        for t in texts:
            batch.append(self.pretokens(t) if isinstance(t, str) else [])
            size += 8 * len(batch[-1]) + len(t or "")
            if size > 1_500_000:
                yield from self._flush(batch)
                batch, size = [], 0
        yield from self._flush(batch)

    def _flush(self, batch: list[list[str]]) -> Iterable[list]:
        cache = self.cache
        new = list({w for words in batch for w in words if w not in cache})
        if new:
            if len(cache) + len(new) > CACHE or self.cached > CACHE_CHARS:
                cache.clear()
                self.cached = 0
                new = list({w for words in batch for w in words})
            self._learn(new)
        for words in batch:
            yield [cache[w] for w in words]

    def decode(self, ids: Iterable[int]) -> str:
        """The library's decode: pieces joined, escapes undone, broken bytes replaced, the dummy prefix dropped."""
        text = self._text(ids)
        return text[1:] if text.startswith(" ") else text


_codecs: dict[str, PieceCodec] = {}
on_change("sp_codec", _codecs.clear)


def codec(model_file: str) -> PieceCodec:
    if model_file not in _codecs:
        _codecs[model_file] = PieceCodec(model_file)
    return _codecs[model_file]


def model_path(name: str) -> str:
    from trajsyn import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _ids(parts: list[tuple[str, int, str]], end: list[int]) -> np.ndarray:
    return np.array([*" ".join([x[0] for x in parts]).split(), *end], np.int32)


def encoder(model: str = "piece_bpe_32k.model", eos: bool = True):
    """Column function: text -> array<int> of piece ids (and the end id); null is an empty text."""
    ship()

    @pandas_udf("array<int>")
    def encode(texts: pd.Series) -> pd.Series:
        c = codec(model_path(model))
        return pd.Series([_ids(parts, [c.eos] if eos else []) for parts in c.encoded(texts)], dtype=object)

    return encode


def decoder(model: str = "piece_bpe_32k.model"):
    """Column function: array<int> of ids -> text; null is no id.  Ids outside the vocabulary raise an error."""
    ship()

    @pandas_udf("string")
    def decode(ids: pd.Series) -> pd.Series:
        c = codec(model_path(model))
        return pd.Series([c.decode(x if x is not None else []) for x in ids], dtype=object)

    return decode


def digester(model: str = "piece_bpe_32k.model", with_ids: bool = False):
    """Column function: text -> (n_tokens, ids_sha256, decoded_sha256, and ids as text) of one encoding with the end id and its decoding."""
    ship()

    @pandas_udf("n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids string" * with_ids)
    def digest(texts: pd.Series) -> pd.DataFrame:
        only("sp_codec")
        c = codec(model_path(model))
        n, sums, back, ids = [], [], [], []
        for parts in c.encoded(texts):
            n.append(sum([x[1] for x in parts]) + 1)
            line = " ".join([x[0] for x in parts] + [str(c.eos)])
            sums.append(hashlib.sha256(line.encode()).hexdigest())
            text = "".join([x[2] for x in parts])
            back.append(hashlib.sha256((text[1:] if text.startswith(" ") else text).encode("utf-8", "replace")).hexdigest())
            if with_ids:
                ids.append(line)
        trim()
        return pd.DataFrame({"n_tokens": n, "ids_sha256": sums, "decoded_sha256": back} | ({"ids": ids} if with_ids else {}))

    return digest


def encode_documents(docs: DataFrame, model: str = "piece_bpe_32k.model", with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and ids) of every row; null and empty texts have the end id only.

    The ids leave Python as one line of text, which is far smaller there than lists of numbers, and become an
    array in the JVM.
    """
    out = docs.select("doc_id", "text").withColumn("__d", digester(model, with_ids)(F.col("text")))
    names = ["n_tokens", "ids_sha256", "decoded_sha256"]
    ids = [F.split("__d.ids", " ").cast("array<int>").alias("ids")] if with_ids else []
    return out.select("doc_id", *[F.col(f"__d.{x}").alias(x) for x in names], *ids)
