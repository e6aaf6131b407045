"""The stages, whole, against plain code on what each stage was given."""

import pytest

import corpus_pipeline
from blindgraph.llm import importance, mixing, pieces, secrets, sentencepiece_codec, shared

from .test_near_copies import brute

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs = shared.table(spark, DIR, "documents").select(*corpus_pipeline.COLUMNS)
    out = [docs]
    for _, stage in corpus_pipeline.STAGES:
        out.append(shared.stored(stage(spark, out[-1], DIR)))
    return out


def test_stages(spark, stages):
    raw, good, once, clean, mixed, tokens = stages
    assert all(s.columns == list(corpus_pipeline.COLUMNS) for s in stages[:-1])
    kept = {r["doc_id"] for r in importance.resample(raw, shared.table(spark, DIR, "labels")).where("kept").collect()}
    assert {r["doc_id"] for r in good.collect()} == kept
    want = brute([(r["doc_id"], r["text"]) for r in good.collect()], radius=64)  # the similarity alone
    assert {r["doc_id"] for r in once.collect()} == {i for i, low in want.items() if i == low}
    before = {r["doc_id"]: r["text"] for r in once.collect()}
    after = {r["doc_id"]: r for r in clean.collect()}
    assert before.keys() == after.keys()
    spans = {r["doc_id"]: len(r["spans"]) for r in secrets.find(once).collect()}
    for i, t in before.items():
        assert (after[i]["text"] == t) == (spans[i] == 0) and after[i]["n_chars"] == len(after[i]["text"])
    want = sorted((r["doc_id"], r["text"]) for r in mixing.mix(clean).collect())
    assert sorted((r["doc_id"], r["text"]) for r in mixed.collect()) == want
    codec = sentencepiece_codec.Codec(pieces.load())
    text = {r["doc_id"]: r["text"] for r in clean.collect()}
    got = tokens.collect()
    assert len(got) == len(want)
    assert all(codec.decode(r["ids"]) == text[r["doc_id"]] and r["round_trip"] and r["n_tokens"] == len(r["ids"]) for r in got)


def test_run_is_the_stages(spark, stages):
    got = corpus_pipeline.run(spark, DIR)
    assert sorted((r["doc_id"], r["n_tokens"]) for r in got.collect()) == sorted((r["doc_id"], r["n_tokens"]) for r in stages[-1].collect())
