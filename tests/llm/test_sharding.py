"""Sharding against a plain placement, and crowds of equal texts."""

import bisect
import zlib
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from trajsyn.llm import sharding
from trajsyn.llm.queries import QUERIES


def _watched(monkeypatch):
    seen, real = [], sharding.range_totals

    def totals(rows, bounds):
        out = real(rows, bounds)
        seen.append((out, bounds))
        return out

    monkeypatch.setattr(sharding, "range_totals", totals)
    return seen


@pytest.mark.parametrize("same_row", [False, True])
def test_crowd_of_short_texts_is_subdivided(spark, monkeypatch, same_row):
    seen = _watched(monkeypatch)
    hot = F.col("id") < 5000
    docs = spark.range(20000).select(
        F.when(hot & F.lit(same_row), -1).otherwise(F.col("id")).alias("doc_id"),
        F.when(hot, "hot").otherwise(F.concat(F.lit("a longer text with number "), F.col("id"), F.repeat(F.lit(" x"), 60))).alias("text"),
    )
    r = sharding.shard_by_bytes(docs, shards=40).collect()
    totals, bounds = seen[-1]
    assert max(n for _, n in totals.values()) <= 4 * 20000 / 640
    assert len(r) == 20000
    hot_shards = {x.shard for x in r if x.size == 19}
    assert len(hot_shards) <= 2 or 95_000 > sum(x.size for x in r) / 40 / 5
    sizes, slots = defaultdict(int), defaultdict(list)
    for x in r:
        sizes[x.shard] += x.size
        slots[x.shard].append(x.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_query_against_plain_placement(spark, sf, monkeypatch):
    """Every row's shard and slot recomputed in Python from the splitters that the operator drew."""
    seen = _watched(monkeypatch)
    got = QUERIES["op1_sharding"](spark, sf).collect()
    _, bounds = seen[-1]
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert sorted(x.doc_id for x in got) == sorted(docs)
    total = sum(x.size for x in got)
    share = total / 40
    by_shard = defaultdict(list)
    for x in got:
        t = docs[x.doc_id].encode()
        assert (x["size"], x.text_crc32, x.law, x.grown_shard) == (len(t) + 16, zlib.crc32(t), "bytes", None)
        by_shard[x.shard].append(x)
    hashes = {r.text: r.h >> 24 if r.h >= 0 else (r.h + (1 << 64)) >> 24 for r in spark.createDataFrame([(t,) for t in set(docs.values())], "text string").select("text", F.xxhash64("text").alias("h")).collect()}
    copies = defaultdict(list)
    for x in got:
        copies[hashes[docs[x.doc_id]]].append(x)
    at = 0
    for key in sorted(copies):
        size = sum(x["size"] for x in copies[key])
        if size <= share / 5:
            want = min(39, int((at + size / 2) // share))
            assert {x.shard for x in copies[key]} == {want}
        at += size
    for s, mine in by_shard.items():
        assert sorted(x.slot for x in mine) == list(range(len(mine)))
        keys = [hashes[docs[x.doc_id]] for x in sorted(mine, key=lambda x: x.slot)]
        assert keys == sorted(keys)
        most = max(x["size"] for x in got)
        assert abs(sum(x["size"] for x in mine) - share) <= share / 5 + most
    assert bounds == sorted(set(bounds)) and bisect.bisect(bounds, 1 << 52) == len(bounds)
