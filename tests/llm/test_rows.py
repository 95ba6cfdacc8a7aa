"""Every operator on awkward rows: nulls, empty and long texts, ties, repeats, clashing columns, empty tables."""

import random

import pyarrow as pa
import pytest

from pyspark.sql import functions as F

import corpus_pipeline
from subgraph_watch.llm import bpe_codec, chat, exact_dedup, langid, line_dedup, mixing, near_dedup, quality, sharding, token_count

DOC = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns named like ones that the operators make.
CLASH = ["keep", "_0", "_1", "_t", "doc", "runs", "__runs", "id", "sig", "tokens", "shard_id", "source2", "_s", "_cut", "near_copies", "n_tokens", "node", "_gone", "_kept", "predicted"]


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(n))


def rows():
    rng = random.Random(2)
    long = "\n".join(words(rng, 60) for _ in range(600))
    base = words(rng, 120)
    near = base.split()
    near[10], near[70] = "zzz", "yyy"
    return [
        (1, base, "en", "a", 1), (2, base, "en", "a", 1), (2, base, "en", "a", 1), (3, " ".join(near), "en", "b", 1), (4, None, None, None, None), (5, "", "fr", "b", 0), (6, "  \n ", "fr", None, 0),
        (7, long, "en", "a", 1), (8, words(rng, 80) + "\n" + base, "de", "b", 1), (None, base, "en", "a", 1), (None, None, "en", None, 1), (9, "one", "en", "b", 1), (10, "one", "en", "b", 1), (11, "x" * 50_000, "de", "a", 1), (12, "naïve → 日本 " * 30, None, "b", 1), (5, "", "fr", "b", 0),
    ]


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame(rows(), DOC)
    for c in CLASH:
        df = df.withColumn(c, F.lit("clash"))
    return df.cache()


@pytest.fixture(scope="module")
def nothing(docs):
    return docs.where("false")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (7, 1, 0), (8, 1, 0), (9, 0, 0), (11, 0, 1), (12, 0, 0), (12, 1, 0), (99, 1, 0), (None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")


def ids(df, c="doc_id"):
    return sorted((r[c] for r in df.collect()), key=lambda x: (x is None, x))


def test_exact_dedup(docs, nothing):
    got = {r["doc_id"]: r["n_copies"] for r in exact_dedup.exact_dedup(docs).collect()}
    assert got == {1: 4, 3: 1, 4: 1, 5: 3, 7: 1, 8: 1, 9: 2, 11: 1, 12: 1, None: 1}
    assert ids(exact_dedup.keep_first_copies(docs)) == [1, 3, 4, 5, 5, 7, 8, 9, 11, 12, None, None]
    assert exact_dedup.keep_first_copies(docs).columns == docs.columns
    assert exact_dedup.exact_dedup(nothing).count() == 0


def test_sharding(docs, nothing):
    got = sharding.shard_documents(docs, capacity=2000).collect()
    assert len(got) == len(rows())
    load, seen = {}, {}
    for r in got:
        seen.setdefault(r["group_id"], set()).add(r["shard_id"])
        load.setdefault(r["shard_id"], {})[r["group_id"]] = r["group_bytes"]
    assert all(len(s) == 1 for s in seen.values())
    assert all(sum(g.values()) <= 2000 or len([b for b in g.values() if b]) == 1 for g in load.values())
    assert sharding.shard_documents(nothing, capacity=10).count() == 0
    assert sharding.shard_documents(docs, capacity=10_000_000, group_col="source", unit=1024).select("shard_id").distinct().count() == 1


def test_quality(docs, nothing, labels):
    model = quality.train(docs, labels)
    got = {r["doc_id"]: r for r in quality.quality_scores(docs, model).collect()}
    assert not got[4]["keep"] and not got[5]["keep"] and not got[6]["keep"]
    kept = quality.keep_quality(docs, model)
    assert kept.columns == docs.columns and set(ids(kept)) <= set(ids(docs))
    assert quality.keep_quality(nothing, model).count() == 0
    for some in (labels.where("false"), labels.where("quality = 1")):
        sure = quality.train(docs, some)
        assert set(ids(quality.keep_quality(docs, sure))) == {1, 2, 3, 7, 8, None, 9, 10, 11, 12}


def test_token_counts(docs, nothing):
    got = [(r["doc_id"], r["n_tokens"]) for r in token_count.count_tokens(docs).collect()]
    assert len(got) == len(rows())
    assert dict(got)[4] is None and dict(got)[5] == 0 and dict(got)[9] == 1
    assert token_count.count_tokens(nothing).count() == 0


def test_mixing(docs, nothing):
    got = mixing.mix_sources(docs, block_tokens=50, seats=4).collect()
    assert {r["doc_id"] for r in got} <= {1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 11, 12} and len({(r["source"], r["doc_id"]) for r in got}) == len(got)
    kept = mixing.keep_mixed(docs, block_tokens=50, seats=4)
    assert kept.columns == docs.columns and set(ids(kept)) == {r["doc_id"] for r in got}
    assert mixing.mix_sources(nothing).count() == 0 and mixing.keep_mixed(nothing).count() == 0


def test_near_dedup(docs, nothing):
    got = {r["doc_id"]: r["near_copies"] for r in near_dedup.near_dedup(docs).collect()}
    assert got[1] == [2, 3, 8] and got[9] == [10]
    assert set(got) == {1, 4, 5, 6, 7, 9, 11, 12, None}
    kept = near_dedup.keep_one_of_near(docs)
    assert kept.columns == docs.columns and ids(kept) == [1, 4, 5, 5, 6, 7, 9, 11, 12, None, None]
    assert near_dedup.near_dedup(nothing).count() == 0 and near_dedup.keep_one_of_near(nothing).count() == 0


def test_line_dedup(docs, nothing):
    got = line_dedup.line_dedup(docs)
    assert got.columns == docs.columns and got.count() == len(rows())
    text = {r["doc_id"]: r["text"] for r in got.where("doc_id is not null").collect()}
    want = {r[0]: r[1] for r in rows() if r[0] is not None}
    assert text == want | {2: "", 8: want[8].split("\n")[0]}
    assert ids(line_dedup.line_dedup(docs, drop_emptied=True)) == [1, 3, 4, 5, 5, 6, 7, 8, 9, 10, 11, 12, None, None]
    assert line_dedup.line_dedup(nothing).count() == 0


def test_language_id(docs, nothing):
    model = langid.train(docs)
    got = {r["doc_id"]: r for r in langid.identify(docs, model).collect()}
    assert got[4]["predicted"] is None and got[5]["predicted"] is None and got[7]["predicted"] == "en"
    assert langid.identify(nothing, model).count() == 0
    assert {r["predicted"] for r in langid.identify(docs, langid.train(nothing)).collect()} == {None}


def test_bpe_codec(docs, nothing):
    got = bpe_codec.encode_documents(docs).collect()
    assert len(got) == len(rows())
    by = {r["doc_id"]: r for r in got}
    assert by[4]["token_ids"] is None and by[4]["round_trip"] is None and by[5]["token_ids"] == [] and by[7]["round_trip"] and by[11]["round_trip"] and by[12]["round_trip"]
    assert bpe_codec.encode_documents(nothing).count() == 0
    enc = bpe_codec.encode_documents(docs)
    back = enc.select("doc_id", bpe_codec.decode_ids(enc, F.col("token_ids")).cast("string").alias("t")).collect()
    assert sorted(map(str, back)) == sorted(str(tuple) for tuple in docs.select("doc_id", F.col("text").alias("t")).collect())


def test_chat(spark):
    schema = "conv_id long, turn long, role string, text string, name string, json string, id string"
    rows = [(1, 0, "system", "be brief", "x", "x", "x"), (1, 1, "user", "hi", "x", "x", "x"), (1, 2, "assistant", "yo", "x", "x", "x"), (1, 1, "user", "hi", "x", "x", "x"), (2, 0, "assistant", "first", "x", "x", "x"), (3, 0, "user", None, "x", "x", "x"), (4, 0, "user", "", "x", "x", "x"), (None, None, None, None, "x", "x", "x"), (5, None, "user", "y" * 100_000, "x", "x", "x")]
    df = spark.createDataFrame(rows, schema)
    got = {r["conv_id"]: r for r in chat.format_chats(df).collect()}
    assert set(got) == {1, 2, 3, 4, 5, None}
    assert (got[1]["n_calls"], got[1]["n_unanswered"], got[1]["n_invalid"]) == (2, 1, 0)
    assert got[2]["n_calls"] == 0 and got[2]["n_orphans"] == 1
    assert got[3]["n_invalid"] == 1 and got[4]["n_invalid"] == 1 and got[None]["n_invalid"] == 1 and got[5]["n_invalid"] == 0
    assert got[1]["json"] == '{"calls":[{"arguments":{"text":"be brief"},"depends_on":[],"id":"0","name":"system","result":null},{"arguments":{"text":"hi"},"depends_on":["0"],"id":"1","name":"user","result":"yo"}],"conversation":1}'
    assert chat.format_chats(df.where("false")).count() == 0


def test_pipeline_stages_on_awkward_rows(spark, docs, nothing, labels, tmp_path):
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    for start in (docs, nothing):
        cur = start
        for name, stage in corpus_pipeline.STAGES:
            cur = stage(spark, cur, str(tmp_path))
            if name != corpus_pipeline.STAGES[-1][0]:
                assert cur.columns == docs.columns, name
        assert cur.count() >= 0


def test_kernels_on_sliced_arrays():
    col = pa.array(["skip", "a b", None, "", "c"]).slice(1)
    assert near_dedup.signatures(col).is_valid().to_pylist() == [True, False, False, True]
    assert near_dedup.signatures(pa.array(["a b", "c"]))[0] == near_dedup.signatures(col)[0]
