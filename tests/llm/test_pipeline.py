from __future__ import annotations

import collections

import corpus_pipeline
from tests.llm.test_operators import brute_near, brute_repeats, brute_targets
from treesearch.llm import language
from treesearch.llm.common import materialize


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language", "near_dedup", "suffix_dedup", "mixing", "sentencepiece"]
    frames = [docs]
    for _, stage in corpus_pipeline.STAGES:
        frames.append(materialize(stage(spark, frames[-1], "/root/testdata/sf0.001")))
    given, identified, deduped, cut, mixed, encoded = frames
    assert all(f.columns == docs.columns for f in frames[:-1])

    predicted = {r["doc_id"]: r for r in language.identify(given).collect()}
    keep = {d for d, r in predicted.items() if r["lang_pred"] != "und" and r["score"] >= corpus_pipeline.LEAST_LANGUAGE_SCORE}
    assert {r["doc_id"] for r in identified.select("doc_id").collect()} == keep

    rows = [(r["doc_id"], r["text"]) for r in identified.collect()]
    assert {r["doc_id"] for r in deduped.collect()} == {d for d, (_, _, kept) in brute_near(rows, 5).items() if kept}

    rows = [(r["doc_id"], r["text"]) for r in deduped.collect()]
    want, left = brute_repeats(rows, corpus_pipeline.LEAST_PASSAGE), {r["doc_id"]: r for r in cut.collect()}
    for d, text in rows:
        n, gone, *_ = want[d]
        if gone == n and n:
            assert d not in left or len(left[d]["text"].encode()) <= 3
        else:
            assert 0 <= gone - (n - len(left[d]["text"].encode())) <= 6 * want[d][2] and left[d]["n_chars"] == len(left[d]["text"])
            assert gone or left[d]["text"] == text

    sizes, taken, largest = collections.Counter(), collections.Counter(), collections.Counter()
    for r in cut.collect():
        sizes[r["source"]] += len(r["text"].split())
        largest[r["source"]] = max(largest[r["source"]], len(r["text"].split()))
    for r in mixed.collect():
        taken[r["source"]] += len(r["text"].split())
    target = brute_targets(sizes)
    assert all(abs(taken[s] - target[s]) <= largest[s] for s in sizes)
    assert encoded.count() == mixed.count()


def test_empty(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").filter("doc_id < 0")
    for _, stage in corpus_pipeline.STAGES:
        docs = materialize(stage(spark, docs, ""))
    assert docs.count() == 0
