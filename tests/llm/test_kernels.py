"""Language paths, long words and window sets against plain versions."""

import itertools
import random
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from trajsyn.llm import ann, langid, quality
from trajsyn.llm.decontaminate import WindowSet, scan
from trajsyn.llm.sp_codec import PieceCodec, model_path


def test_language_path_equals_enumeration():
    model = langid.LanguageModel.of_counts({"a": Counter({"abba": 9, "aba": 5}), "b": Counter({"bcd": 7, "abc": 3}), "c": Counter({"zoo": 4, "abz": 2})}, switch=1.5)
    rng = random.Random(2)
    for n in (1, 2, 3, 5):
        docs = [["".join(rng.choice("abcdz") for _ in range(3)) for _ in range(n)] for _ in range(6)]
        for words, got in zip(docs, model.labels(docs)):
            s = model.word_scores(words)

            def value(path, s=s):
                return sum(float(s[t, j]) for t, j in enumerate(path)) - 1.5 * sum(a != b for a, b in zip(path, path[1:]))

            best = max(map(value, itertools.product(range(3), repeat=n)))
            assert abs(value(got) - best) < 1e-4


def test_more_languages_than_a_byte_counts():
    letters = "abcdefghijklmnopqrstuvwxyz"
    counts = {f"l{i:03d}": Counter({letters[i % 26] * 2 + letters[i // 26] * 3: 5}) for i in range(300)}
    model = langid.LanguageModel.of_counts(counts)
    texts = [" ".join(c) + " " + " ".join(c) for c in counts.values()]
    assert model.predict(texts)[0] == list(counts)
    spans = model.spans(" ".join([texts[7]] * 9 + [texts[290]] * 9))
    assert [s[0] for s in spans] == ["l007", "l290"]


def test_training_by_sums_equals_training_by_words(spark):
    rows = [(i, "hello there world" if i % 2 else "hallo schöne welt", "en" if i % 2 else "de", 1) for i in range(60)] + [(90, None, "en", 1), (91, "x", None, 1), (None, "y", "en", 1)]
    got = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string, n int"))
    counts = {"en": Counter(), "de": Counter()}
    import zlib

    for i, t, lang, _ in rows:
        if i is not None and t and lang and zlib.crc32(str(i).encode()) % 4 != 2:
            counts[lang].update(t.split())
    want = langid.LanguageModel.of_counts(counts)
    assert got.langs == want.langs and np.allclose(got.table, want.table, atol=1e-5) and (got.writes == want.writes).all()


def test_long_words_equal_the_library():
    import sentencepiece

    path = model_path("piece_bpe_32k.model")
    lib, mine = sentencepiece.SentencePieceProcessor(model_file=path), PieceCodec(path)
    rng = random.Random(5)
    for letters in ("abcdefghijklmnopqrstuvwxyz", "ab", "theingron", "é中abc𝄞", "the"):
        for n in (513, 1500, 6000):
            text = "".join(rng.choice(letters) for _ in range(n))
            assert [int(i) for p in next(iter(mine.encoded([text]))) for i in p[0].split()] == lib.encode(text)


def test_window_set_is_compact_and_exact():
    rng = random.Random(1)
    words = ["w%d" % i for i in range(50)]
    items = [(str(i), " ".join(rng.choice(words) for _ in range(rng.randint(0, 40)))) for i in range(300)] + [("rep", "la " * 5000), ("twin", "one two"), ("twin2", "One, TWO")]
    got = WindowSet(items, 10)
    held = len(got.buffer) + sum(x.nbytes for parts in got.by_length.values() for i, x in enumerate(parts) if i != 1)
    assert held < 13 * sum(len(t) + 1 for _, t in items)
    docs = [items[3][1] + " x " + items[7][1], "la " * 12, "one two three", "", None]
    f = scan(__import__("pandas").Series(docs), got)
    by = dict(items)
    for text, found in zip(docs, f["items"]):
        w = (text or "").lower().replace(",", " ").split()
        want = set()
        for item, t in by.items():
            v = t.lower().replace(",", " ").split()
            n = min(10, len(v))
            wins = {tuple(v[i : i + n]) for i in range(len(v) - n + 1)} if n else set()
            if any(tuple(w[i : i + n]) in wins for i in range(len(w) - n + 1) if n):
                want.add(item)
        assert set(found) == want
    assert f.n_hit[1] == 12


def test_flat_trees_equal_recursion():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, len(quality.FEATURES)))
    y = (x[:, 0] + x[:, 1] * x[:, 2] > 0).astype(float)
    forest = quality.fit_forest(x, y, trees=12)

    def walk(node, row):
        while forest.left[node] != node:
            node = forest.left[node] if row[forest.feature[node]] <= forest.cut[node] else forest.right[node]
        return forest.value[node]

    want = [forest.prior + sum(walk(r, row) for r in forest.roots) for row in x]
    assert np.allclose(forest.score(x), 1 / (1 + np.exp(-np.array(want))))


def test_ties_and_shuffled_ids(spark):
    """Equal scores go to the smaller id, whatever the order of rows and however many copies there are."""
    rng = random.Random(7)
    ids = list(range(1, 900))
    rng.shuffle(ids)
    rows = [(i, [1.0, 0.0] if i % 3 else [0.0, 1.0]) for i in ids] + [(0, [1.0, 0.0]), (2000, None), (2020, [0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    r = ann.nearest(df, F.col("vec_id") % 20 == 0, k=20).collect()
    asked = {x.query_id for x in r}
    assert asked == {i for i in range(0, 900, 20)}
    for q in (0, 20, 60):
        got = [x.vec_id for x in sorted((x for x in r if x.query_id == q), key=lambda x: x["rank"])]
        same = [i for i in range(900) if i != q and (i % 3 == 0 and i > 0) == (q % 3 == 0 and q > 0)]
        assert got == same[:20]
