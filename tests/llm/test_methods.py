"""Methods against brute force, exact round trips and held-out accuracy."""

import random
import re
import zlib

import numpy as np
from helpers import duck_rows, rows_of
from pyspark.sql import functions as F

from trajsyn.llm import ann, langid, neardup, pii, toxicity
from trajsyn.llm.oracles import ORACLE_SQL
from trajsyn.llm.queries import QUERIES
from trajsyn.llm.sp_codec import PieceCodec, model_path
from trajsyn.llm.token_count import PieceCounter


def _texts(duck, n=400):
    return [t for (t,) in duck.execute(f"select text from documents order by doc_id limit {n}").fetchall()]


def _noise(seed, alphabet, n, longest):
    rng = random.Random(seed)
    return ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, longest))) for _ in range(n)]


def test_oracles(spark, sf, duck):
    for name in ("op4_decontamination", "op6_minhash_near_dedup"):
        assert rows_of(QUERIES[name](spark, sf)) == duck_rows(duck, ORACLE_SQL[name])


def test_piece_codec_equals_the_library(duck):
    import sentencepiece

    path = model_path("piece_bpe_32k.model")
    lib, mine = sentencepiece.SentencePieceProcessor(model_file=path), PieceCodec(path)
    texts = _texts(duck) + _noise(1, "ab \n\t  ▁é𝄞中</s><0x41>", 1500, 50) + ["", "a" * 3000, " " * 99, "the" * 100]
    want = lib.encode(texts, num_threads=1)
    got = [[int(i) for part in parts for i in part[0].split()] for parts in mine.encoded(texts)]
    assert got == want
    assert [mine.decode(x) for x in want] == [lib.decode(x) for x in want]


def test_piece_counter_equals_the_library(duck):
    from tokenizers import Tokenizer

    path = model_path("byte_bpe_50k.json")
    lib, mine = Tokenizer.from_file(path), PieceCounter(path)
    texts = _texts(duck) + _noise(2, "ab '’\n\t 12½٣中é_#\x1c\x85", 1500, 50) + ["<|endoftext|> x<|endoftext|>", "it's we'll"]
    assert mine.counts(texts) == [len(e) for e in lib.encode_batch(texts, add_special_tokens=False)]


EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")


def test_base_patterns_equal_plain_regular_expressions(duck):
    for t in _texts(duck) + _noise(3, "0124 .-@+()ab%_é", 8000, 40):
        want = [(m.start(), m.end(), "email") for m in EMAIL.finditer(t)]
        want += [(m.start(), m.end(), "ip") for m in IP.finditer(t) if all(int(x) <= 255 for x in m.group().split("."))]
        assert sorted(want) == sorted(s for s in pii.base_spans(t) if s[2] in ("email", "ip"))


def test_field_adds_spans_and_leaves_plain_numbers():
    field = pii.train()
    got = [pii.find_spans([t], field)[0][1] for t in ("call (555) 123-4567 please", "mail john.doe (at) mail (dot) com now", "version 3.11.2 of 2024-05-06 no. 123")]
    assert got == [[(5, 19, "phone")], [(5, 33, "email")], []]


def test_intersections_and_spanning():
    rng = np.random.default_rng(4)
    sets = [np.unique(rng.integers(0, 60, 40).astype(np.uint64)) for _ in range(30)]
    got = neardup.intersections(sets)
    for i in range(30):
        for j in range(30):
            if i != j:
                assert got[i, j] == len(np.intersect1d(sets[i], sets[j]))
    link = np.zeros((6, 6), bool)
    for a, b in ((0, 3), (3, 5), (1, 2)):
        link[a, b] = link[b, a] = True
    assert neardup.spanning(link) == [(0, 3), (0, 5), (1, 2)]


def test_subsequence_kernel_by_enumeration():
    from itertools import combinations

    def slow(s, t):
        total = 0.0
        for i in combinations(range(len(s)), toxicity.ORDER):
            for j in combinations(range(len(t)), toxicity.ORDER):
                if all(s[a] == t[b] for a, b in zip(i, j)):
                    total += toxicity.DECAY ** (i[-1] - i[0] + 1 + j[-1] - j[0] + 1)
        return total

    for s, t in (("idiot", "idxiot"), ("moron", "mooron"), ("loser", "closer")):
        got = toxicity.subsequence_kernel(toxicity._codes([s], 8), toxicity._codes([t], 8))[0]
        assert abs(got - slow(s, t)) < 1e-5


def test_toxicity_finds_gapped_spellings():
    rng = random.Random(0)
    syllables = ["ri", "ver", "gre", "ous", "ing", "mor", "rath", "for", "ward", "ne", "ta", "lo"]
    clean = [" ".join("".join(rng.choice(syllables) for _ in range(rng.randint(2, 5))) for _ in range(40)) for _ in range(300)]
    bad = [c + " " + rng.choice(["idiot", "moron"]) for c in clean[:100]]
    m = toxicity.fit(clean[100:] + bad, [0] * 200 + [1] * 100)
    s = m.score(m.margins(["you idiot", "i.d.i.o.t here", "m-o-r-o-n", "riverous greing", None, ""]))
    assert (s[:3] >= 0.5).all() and (s[3:] < 0.5).all()


def test_held_out_accuracy(spark, sf):
    lab = spark.read.parquet(f"{sf}/labels.parquet")
    q = QUERIES["op7_quality"](spark, sf).join(lab, "doc_id").where("held_out").agg(F.avg((F.col("predicted") == F.col("quality")).cast("double"))).first()[0]
    assert q > 0.95
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang")
    a = QUERIES["op10_language_id"](spark, sf).join(docs, "doc_id").where("held_out").agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("double"))).first()[0]
    assert a > 0.97


def test_mixed_text_has_spans_of_two_languages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.train(docs)
    rows = docs.where("lang in ('en', 'de') and length(text) > 400").orderBy("doc_id").collect()
    en, de = (next(r.text for r in rows if r.lang == x)[:300] for x in ("en", "de"))
    spans = model.spans(en + " " + de)
    assert [s[0] for s in spans] == ["en", "de"] and abs(spans[1][1] - 301) < 25


def test_recall_of_neighbours(spark, sf):
    got = QUERIES["op2_nearest_neighbours"](spark, sf).collect()
    e = spark.read.parquet(f"{sf}/embeddings.parquet").orderBy("vec_id").collect()
    v = np.array([r.embedding for r in e], float)
    ids = np.array([r.vec_id for r in e])
    hit = n = 0
    for q in ids[ids % 20 == 0]:
        s = v @ v[np.searchsorted(ids, q)]
        best = [x for x in ids[np.lexsort((ids, -s))] if x != q][:20]
        hit += len({r.vec_id for r in got if r.query_id == q} & set(best))
        n += 20
    assert hit / n >= 0.9


def test_pipeline_against_its_operators(spark, sf):
    import corpus_pipeline

    out = {r.doc_id: r for r in corpus_pipeline.run(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    tox = {r.doc_id for r in QUERIES["op3_toxicity"](spark, sf).where("predicted = 1").collect()}
    assert not tox & out.keys()
    near = {r.doc_id: r for r in neardup.near_duplicates(docs.where(~F.col("doc_id").isin(list(tox))), percent=80).collect()}
    kept = {i for i, r in near.items() if r.kept}
    assert out.keys() <= kept
    hit = {r.doc_id for r in QUERIES["op4_decontamination"](spark, sf).where("contaminated").collect()}
    assert kept - out.keys() <= hit
    lib = PieceCodec(model_path("piece_bpe_32k.model"))
    text = {r.doc_id: r.text for r in docs.collect()}
    field = pii.train()
    for i in list(out)[:60]:
        if i not in hit:
            t = pii.redacted(text[i], pii.find_spans([text[i]], field)[0][1])
            ids = [int(x) for parts in lib.encoded([t]) for p in parts for x in p[0].split()] + [2]
            assert out[i].ids == ids and out[i].n_tokens == len(ids)
    assert zlib.crc32(b"") == 0


def _recalls(spark, vectors, k=20):
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(vectors)], "vec_id long, embedding array<double>")
    got = {}
    for r in ann.nearest(df, F.col("vec_id") % 20 == 0, k=k).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    out = []
    for q in range(0, len(vectors), 20):
        s = vectors @ vectors[q]
        best = [i for i in np.lexsort((np.arange(len(s)), -s)) if i != q][:k]
        out.append(len(got.get(q, set()) & set(best)) / len(best))
    return np.array(out)


def test_recall_with_unequal_norms(spark):
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").orderBy("vec_id").collect()
    v = np.array([r.embedding for r in rows], float)
    one = np.ones(len(v))
    one[7] = 10
    for norms in (one, np.random.default_rng(3).lognormal(0, 1, len(v))):
        r = _recalls(spark, v * norms[:, None])
        assert r.mean() >= 0.95 and r.min() >= 0.5


def test_all_candidates_where_few_are_near(spark):
    rng = np.random.default_rng(6)
    # all rows but the query lie on its far side
    v = -np.eye(64)[0] + 0.1 * rng.normal(size=(1500, 64))
    v[0] = np.eye(64)[0]
    rows = [(i, x.tolist()) for i, x in enumerate(v / np.linalg.norm(v, axis=1, keepdims=True))]
    other = [(10_000 + i, x.tolist()) for i, x in enumerate(rng.normal(size=(1500, 64)))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    r = ann.nearest(df, F.col("vec_id") == 0, k=20, sample=0).collect()
    s = np.array([x for _, x in rows]) @ np.array(rows[0][1])
    assert [x.vec_id for x in sorted(r, key=lambda x: x["rank"])] == [i for i in np.lexsort((np.arange(len(s)), -s)) if i][:20]
    few = spark.createDataFrame(other[:15], "vec_id long, embedding array<double>")
    assert ann.nearest(few, F.lit(True), k=20, small=0).count() == 15 * 14


def test_repeated_rows_take_one_place(spark):
    v = np.random.default_rng(8).normal(size=(40, 8))
    rows = [(i, x.tolist()) for i, x in enumerate(v) for _ in range(30 if i % 2 else 1)]
    rows += [(1, (v[1] * (1 + j / 100)).tolist()) for j in range(1, 30)]
    r = ann.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id") == 0, k=10).orderBy("rank").collect()
    s = v @ v[0]
    s[1] = max(s[1], s[1] * 1.29)
    assert [x.vec_id for x in r] == [i for i in np.lexsort((np.arange(40), -s)) if i][:10]
