"""Every operator on nulls, empty and long texts, repeated rows, clashing columns and empty tables."""

import zlib

from pyspark.sql import functions as F

from trajsyn.llm import ann, decontaminate, langid, neardup, pii, quality, sharding, sp_codec, token_count, toxicity

BENCH = "one two three four five six seven eight nine ten eleven twelve"


def test_sharding(messy, nothing):
    r = sharding.shard_by_bytes(messy, shards=4).collect()
    assert len(r) == messy.count() and {x.shard for x in r} <= set(range(4))
    for s in range(4):
        assert sorted(x.slot for x in r if x.shard == s) == list(range(sum(x.shard == s for x in r)))
    by = {x.doc_id: x for x in r}
    assert by[4].size == 16 and by[5].size == 16 and by[8].size == 30016
    assert by[7].text_crc32 == zlib.crc32(b"short text")
    assert sharding.shard_by_bytes(nothing, shards=4).count() == 0


def test_shards_are_nearly_equal(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    r = sharding.shard_by_bytes(docs, shards=8)
    sizes = [x.s for x in r.groupBy("shard").agg(F.sum("size").alias("s")).collect()]
    most = max(x.size for x in r.collect())
    assert len(sizes) == 8 and max(sizes) - sum(sizes) / 8 <= 1.25 * most


def test_hot_key_is_split_evenly(spark):
    docs = spark.range(6000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "same text").otherwise(F.concat(F.lit("text number "), F.col("id"))).alias("text"))
    r = sharding.shard_by_bytes(docs, shards=10).groupBy("shard").agg(F.sum("size").alias("s")).collect()
    s = [x.s for x in r]
    assert len(s) == 10 and max(s) < 1.02 * sum(s) / 10


def test_decontaminate(messy, nothing, bench):
    f = {r.doc_id: r.f for r in decontaminate.find_passages(messy, bench, into="f").collect()}
    assert f[10].n_words == 14 and f[10].n_hit == 12 and f[10]["items"] == ["1"]
    assert f[7].n_hit == 2 and f[7]["items"] == ["2"]
    assert f[4].n_words == 0 and f[5].n_words == 0 and f[9].n_hit == 0
    out = {r.doc_id: r for r in decontaminate.decontaminate(messy, bench, drop_share=0.9).collect()}
    assert out[10].text == "before   after" and out[10].n_chars == len("before   after") and 7 not in out and out[4].text is None
    assert decontaminate.decontaminate(nothing, bench).count() == 0
    assert decontaminate.find_passages(messy, bench.where("false"), into="f").where("f.n_hit > 0").count() == 0


def test_decontaminate_in_blocks_gives_the_same(messy, bench):
    cols = ["doc_id", "f.n_words", "f.n_hit", "f.items", "f.starts", "f.ends"]
    a = decontaminate.find_passages(messy, bench, into="f").select(*cols)
    b = decontaminate.find_passages(messy, bench, into="f", block_bytes=40).select(*cols)
    assert sorted(map(str, a.collect())) == sorted(map(str, b.collect()))


def test_near_duplicates(messy, nothing):
    r = {x.doc_id: x for x in neardup.near_duplicates(messy, percent=80).collect() if x.doc_id}
    assert r[2].component_id == 1 and r[3].component_id == 1 and r[13].component_id == 1 and r[1].kept and not r[2].kept
    assert r[4].n_shingles == 0 and r[4].kept and r[5].kept and r[6].kept and r[7].n_shingles == 1
    assert r[9].n_shingles == 1
    left = neardup.drop_near_duplicates(messy, percent=80)
    assert left.columns == messy.columns
    ids = [x.doc_id for x in left.collect()]
    assert sorted(i for i in ids if i) == [1, 4, 5, 6, 7, 8, 9, 10, 11, 12] and ids.count(None) == 1
    assert neardup.near_duplicates(nothing).count() == 0 and neardup.drop_near_duplicates(nothing).count() == 0


def test_personal_data(messy, nothing):
    r = {x.doc_id: x for x in pii.find_personal_data(messy).collect()}
    assert (r[11].n_email, r[11].n_ip) == (1, 1) and r[11].spans == "email:4:15,ip:19:27" and r[4].spans == "" and r[8].spans == ""
    out = {x.doc_id: x for x in pii.redact(messy).collect()}
    assert out[11].text == f"see [EMAIL] or [IP] now {BENCH}" and out[11].n_chars == len(out[11].text) and out[4].text is None and out[1].n_chars == len(out[1].text)
    assert pii.find_personal_data(nothing).count() == 0


def test_scores(messy, nothing, labels):
    for op in (quality, toxicity):
        r = op.score_documents(messy, labels).collect()
        assert len(r) == messy.count() and all(0 <= x.score <= 1 for x in r)
        assert {x.doc_id for x in r if x.held_out} == {i for i in range(1, 14) if zlib.crc32(str(i).encode()) % 5 == 0}
        assert op.score_documents(nothing, labels).count() == 0
        assert op.score_documents(messy, labels.where("false")).count() == messy.count()
    assert toxicity.drop_toxic(messy, labels).columns == messy.columns


def test_language(messy, nothing):
    r = {x.doc_id: x for x in langid.identify_documents(messy).collect()}
    assert r[4].lang_pred == "und" and r[5].lang_pred == "und" and r[6].lang_pred == "und" and r[1].lang_pred == "en"
    assert langid.identify_documents(nothing).count() == 0


def test_tokens(messy, nothing):
    r = {x.doc_id: x for x in sp_codec.encode_documents(messy, with_ids=True).collect()}
    assert r[4].n_tokens == 1 and r[4].ids == [2] and r[5].ids == [2] and r[8].n_tokens == len(r[8].ids)
    t = {x.doc_id: x for x in token_count.count_tokens(messy).collect()}
    assert t[4].n_tokens == 0 and t[4].n_bytes == 0 and t[9].over_limit
    assert sp_codec.encode_documents(nothing).count() == 0 and token_count.count_tokens(nothing).count() == 0


def test_nearest(spark):
    inf = float("inf")
    rows = [(i, [float(i % 7) + 0.1, 1.0, float(i % 3)]) for i in range(60)] + [(100, None), (101, []), (102, [0.0, 0.0, 0.0]), (103, [inf, 0.0, 1.0]), (104, [None, 1.0, 1.0]), (105, [1.0, 2.0]), (None, [1.0, 1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("v", F.lit(1)).withColumn("rank", F.lit("x"))
    r = ann.nearest(df, F.col("vec_id") % 20 == 0, k=5, share=1.0, tables=8).orderBy("query_id", "rank").collect()
    assert sorted({x.query_id for x in r}) == [0, 20, 40]
    assert all(x.vec_id < 60 and x.vec_id != x.query_id for x in r)
    best = [x.vec_id for x in r if x.query_id == 20]
    want = sorted((i for i in range(60) if i != 20), key=lambda i: (-(((20 % 7) + 0.1) * ((i % 7) + 0.1) + 1 + (20 % 3) * (i % 3)), i))[:5]
    assert best == want
    assert ann.nearest(df.where("false"), F.lit(True)).count() == 0
