"""Token counts without ids: pieces per distinct pre-token, joined to each document's pre-token frequencies."""

from __future__ import annotations

import json
import re
from collections import Counter
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from .common import ship

CACHE = 400_000
#: The contractions that byte-level BPE splits off.
CONTRACTIONS = ("'s", "'t", "'re", "'ve", "'m", "'ll", "'d")
_LATIN_END = 0x250


def _latin_classes() -> tuple[str, str, str]:
    """Letters, numbers and white space below U+0250 as members of a bracket expression."""
    import regex

    out = []
    for kind in (r"\p{L}", r"\p{N}", r"\p{White_Space}"):
        out.append("".join(re.escape(chr(c)) for c in range(_LATIN_END) if regex.match(kind, chr(c))))
    return out[0], out[1], out[2]


class PieceCounter:
    """Counts tokens as the tokenizers library does for byte-level BPE files, special strings included."""

    def __init__(self, file: str):
        import regex
        from tokenizers import Tokenizer

        with open(file, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec["pre_tokenizer"] or {}
        if spec.get("normalizer") or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True):
            raise ValueError("only byte-level files without normaliser and prefix space are supported")
        for x in spec["added_tokens"]:
            if x["lstrip"] or x["rstrip"] or x["single_word"]:
                raise ValueError("added tokens that take in their surroundings are not supported")
        self.lib = Tokenizer.from_file(file)
        self.lib.no_truncation()
        self.lib.no_padding()
        self.added = sorted((x["content"] for x in spec["added_tokens"]), key=len, reverse=True)
        self.split = re.compile("|".join(map(re.escape, self.added))) if self.added else None
        short = "|".join(CONTRACTIONS)
        letters, numbers, white = _latin_classes()
        self.latin = re.compile(f"{short}| ?[{letters}]+| ?[{numbers}]+| ?[^{white}{letters}{numbers}]+|[{white}]+(?![^{white}])|[{white}]+")
        s = r"\p{White_Space}"
        self.all = regex.compile(rf"{short}| ?\p{{L}}+| ?\p{{N}}+| ?[^{s}\p{{L}}\p{{N}}]+|[{s}]+(?![^{s}])|[{s}]+")
        self.beyond = re.compile(f"[{chr(_LATIN_END)}-\U0010ffff]")
        self.pieces: dict[str, int] = {}

    def pretokens(self, text: str) -> list[str]:
        return self.all.findall(text) if self.beyond.search(text) else self.latin.findall(text)

    def frequencies(self, text: str) -> tuple[Counter, int]:
        """(pre-token -> how often, occurrences of special strings)."""
        if self.split and any(x in text for x in self.added):
            parts = self.split.split(text)
            return Counter(w for p in parts for w in self.pretokens(p)), len(parts) - 1
        return Counter(self.pretokens(text)), 0

    def counts(self, texts: Iterable[str | None]) -> list[int]:
        out: list[int] = []
        batch: list[tuple[Counter, int]] = []
        size = 0
        for t in texts:
            batch.append(self.frequencies(t) if isinstance(t, str) else (Counter(), 0))
            size += len(batch[-1][0])
            if size > 100_000:
                out += self._joined(batch)
                batch, size = [], 0
        return out + self._joined(batch)

    def _joined(self, batch: list[tuple[Counter, int]]) -> list[int]:
        """Piece counts of the batch's distinct pre-tokens, then the join and the sum per document."""
        known = self.pieces
        new = list({w for freq, _ in batch for w in freq if w not in known})
        if len(known) + len(new) > CACHE:
            known.clear()
            new = list({w for freq, _ in batch for w in freq})
        for w, e in zip(new, self.lib.encode_batch_fast(new, add_special_tokens=False)):
            known[w] = len(e)
        return [sum([known[w] * k for w, k in freq.items()]) + special for freq, special in batch]


_counters: dict[str, PieceCounter] = {}


def counter(file: str) -> PieceCounter:
    if file not in _counters:
        _counters[file] = PieceCounter(file)
    return _counters[file]


def token_counter(model: str = "byte_bpe_50k.json"):
    """Column function: text -> number of tokens (long); null is an empty text."""
    ship()

    @pandas_udf("long")
    def count(texts: pd.Series) -> pd.Series:
        import os

        from trajsyn import _tokenizer_assets

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        return pd.Series(counter(_tokenizer_assets.path(model)).counts(texts), dtype="int64")

    return count


def count_tokens(docs: DataFrame, model: str = "byte_bpe_50k.json", limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every row; null and empty texts have none.

    The distinct pre-tokens of a batch of documents are counted once, and kept by the worker for later
    batches up to CACHE of them; no ids and no rows per pre-token leave the worker, so nothing is shuffled.
    """
    out = docs.select("doc_id", "text").withColumn("n_tokens", token_counter(model)(F.col("text")))
    return out.select("doc_id", F.coalesce(F.octet_length("text").cast("long"), F.lit(0).cast("long")).alias("n_bytes"), "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
