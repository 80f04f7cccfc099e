"""The pipeline's stages against plain Python on the smallest tables."""

import random
import zlib

import pytest

import corpus_pipeline
from quietcount.llm.common import pinned
from quietcount.llm.minhash import near_duplicates


@pytest.fixture(scope="module")
def stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = [docs]
    for _, stage in corpus_pipeline.STAGES:
        out.append(pinned(stage(spark, out[-1], sf_dir)))
    return out


def test_stages(stages):
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    docs, known, lined, unique, mixed, encoded = stages
    for s in stages[:-1]:
        assert s.columns == docs.columns
    lettered = docs.filter("text RLIKE '\\\\p{L}'")
    assert known.count() >= 0.99 * lettered.count() and known.filter("lang IS NULL").count() == 0
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    assert ids(lined) <= ids(known) and ids(unique) <= ids(lined) and ids(mixed) <= ids(unique)
    seen = set()
    for r in lined.orderBy("doc_id").collect():  # no line comes twice
        own = [x.strip() for x in r["text"].split("\n") if x.strip()]
        assert own and len(set(own)) == len(own) and seen.isdisjoint(own)
        seen.update(own)
    assert near_duplicates(unique).filter("NOT kept").count() == 0
    assert near_duplicates(lined).filter("kept").count() == unique.count()
    assert mixed.select("doc_id").exceptAll(mixed.select("doc_id").distinct()).count() > 0  # some come more than once
    assert encoded.count() == mixed.count()


def test_run_gives_the_last_stage(spark, sf_dir, stages):
    out = corpus_pipeline.run(spark, sf_dir)
    digest = lambda df: sorted((r["doc_id"], zlib.crc32(r["ids_sha256"].encode())) for r in df.collect())
    assert digest(out) == digest(stages[-1])


def test_unlearned_languages_go(spark):
    """Texts in a script, in a language and in letters that no labelled row has."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    rng = random.Random(3)
    planted = [
        "Съешь же ещё этих мягких французских булок да выпей чаю и приходи завтра снова", "今日は天気がいいので散歩に行きましたそして友達に会いました",
        "Όλοι οι άνθρωποι γεννιούνται ελεύθεροι και ίσοι στην αξιοπρέπεια", "wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw są oni obdarzeni rozumem",
        " ".join("".join(rng.choice("bcdfghjklmnpqrstvwxz") for _ in range(rng.randint(3, 9))) for _ in range(40)),
    ]
    odd = spark.createDataFrame([(-1 - i, t, None) for i, t in enumerate(planted)], docs.schema)
    kept = {r["doc_id"] for r in corpus_pipeline.keep_recognised(spark, docs.unionByName(odd), "").select("doc_id").collect()}
    assert not kept & set(range(-len(planted), 0))
    assert len(kept) >= 0.99 * docs.filter("text RLIKE '\\\\p{L}'").select("doc_id").distinct().count()


def test_odd_tables(spark, sf_dir, monkeypatch):
    """Empty, all-null and repeated rows, and columns with the operators' inner names, run through all stages."""
    real = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(60)
    empty, nothing = real.limit(0), spark.createDataFrame([(None,) * len(real.columns)] * 3, real.schema)
    twice = real.unionByName(real)
    for docs in (empty, nothing, twice):
        monkeypatch.setattr(corpus_pipeline, "read_documents", lambda s, d, docs=docs: docs)
        out = corpus_pipeline.run(spark, sf_dir)
        assert "ids_sha256" in out.columns
        if docs is twice:
            assert 0 < out.select("doc_id").distinct().count() <= 60
        else:
            assert out.count() == 0
