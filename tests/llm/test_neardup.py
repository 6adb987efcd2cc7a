"""The forest of signature orders: depths, candidates, recall, crowds of near copies."""

import itertools
import random

import numpy as np
from pyspark.sql import functions as F

from trajsyn.llm import neardup


def _words(rng, n):
    return ["".join(rng.choice("abcdefgh") for _ in range(4)) for _ in range(n)]


def _brute(docs, percent, words=5):
    sets = {}
    for i, t in docs:
        w = t.lower().split()
        sets[i] = {tuple(w[k : k + words]) for k in range(max(1, len(w) - words + 1))} if w else set()
    comp = {i: i for i in sets}

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            comp[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


def _corpus(seed, groups, copies, length, edits):
    """Groups of texts around a common one, with up to `edits` words replaced, so that many pairs lie near the threshold."""
    rng = random.Random(seed)
    docs = []
    for _ in range(groups):
        base = _words(rng, length)
        for _ in range(copies):
            t = list(base)
            for _ in range(rng.randint(0, edits)):
                t[rng.randrange(length)] = _words(rng, 1)[0]
            docs.append((len(docs), " ".join(t)))
    return docs


def _components(spark, docs, **options):
    df = spark.createDataFrame(docs, "doc_id long, text string")
    return {r.doc_id: r.component_id for r in neardup.near_duplicates(df, **options).collect()}


def test_depths_keep_the_promised_miss():
    for similarity in (0.8, 0.85, 0.95):
        shallow, deep = neardup.depths(similarity, 24, 2e-5)
        assert shallow <= deep and (1 - similarity**deep) ** 24 <= 2e-5 < (1 - similarity ** (deep + 1)) ** 24


def test_neighbours_by_longest_common_prefix():
    rng = np.random.default_rng(1)
    keys = rng.integers(0, 3, (400, 4)).astype(np.uint32)
    keys = keys[np.lexsort(keys.T[::-1])]
    got = neardup.neighbours(keys, 2, 4, crowd=30)
    for i in range(1, len(keys)):
        lcp = next((k for k in range(4) if keys[i, k] != keys[i - 1, k]), 4)
        need = 2
        while need < 4 and lcp >= need and (keys[:, :need] == keys[i, :need]).all(axis=1).sum() > 30:
            need += 1
        assert got[i - 1] == (lcp >= need)


def test_deeper_values_cut_candidates(spark):
    """Texts that share a long passage crowd the same regions; asking for more values parts them again."""
    rng = random.Random(3)
    shared = _words(rng, 100)
    docs = [(i, " ".join(shared + _words(rng, 45))) for i in range(400)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    signed = df.select(F.col("doc_id").alias("id"), neardup._signer(5, 24 * 6)(F.col("text")).alias("s")).select("id", "s.sig")

    def reach(shallow, deep, crowd):
        edges = neardup.candidates(signed, 24, shallow, deep, crowd)
        return edges.distinct().count()

    assert reach(4, 6, 32) < 0.7 * reach(4, 6, 10**9)
    assert set(_components(spark, docs).values()) == set(range(400))


def test_components_equal_brute_force(spark):
    docs = _corpus(5, 25, 8, 60, 3) + []
    docs += [(1000 + i, t) for i, t in _corpus(6, 40, 3, 12, 2)]
    for percent in (80, 85):
        assert _components(spark, docs, percent=percent) == _brute(docs, percent)


def test_crowded_families_equal_brute_force(spark):
    """Block bounds so low that families are met by known classes and blocks."""
    docs = _corpus(8, 4, 60, 50, 6)
    for bounds in ({"block_rows": 8}, {"block_rows": 20, "walks": 1, "back": 1}, {"block_bytes": 2000}):
        assert _components(spark, docs, percent=80, crowd=16, **bounds) == _brute(docs, 80)


def test_thousands_of_short_near_copies(spark):
    """3,000 distinct sets of about 17 shingles in one family: confirmed along the orders, so no blocks have to meet."""
    text = "a b c d e f g h i j k l m n o p q r s t"
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.concat(F.lit(text + " "), F.col("id")).alias("text"))
    r = neardup.near_duplicates(docs, percent=85).collect()
    assert len(r) == 3000 and {x.component_id for x in r} == {0} and sum(x.kept for x in r) == 1


def test_an_id_with_two_texts_links_what_either_links_with(spark):
    rng = random.Random(4)
    a, b = " ".join(_words(rng, 40)), " ".join(_words(rng, 40))
    docs = spark.createDataFrame([(1, a), (2, a + " x"), (3, b), (4, b), (2, b + " y"), (5, None), (5, None)], "doc_id long, text string")
    r = sorted((x.doc_id, x.component_id) for x in neardup.near_duplicates(docs, percent=80).collect())
    assert r == [(1, 1), (2, 1), (2, 1), (3, 1), (4, 1), (5, 5), (5, 5)]
    left = neardup.drop_near_duplicates(docs, percent=80).collect()
    assert sorted(x.doc_id for x in left) == [1, 5]


def test_partition_borders_lose_no_candidate(spark):
    docs = _corpus(9, 30, 6, 30, 1)
    want = _components(spark, docs)
    old = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "61")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        assert _components(spark, docs) == want == _brute(docs, 85)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
