"""The pipeline's stages, one after another, against brute force on a small corpus."""

import collections
import random

import corpus_pipeline
from distsky.llm.shared import written

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def test_stages(spark):
    rng = random.Random(4)
    texts = {"en": ["the", "thing", "with", "other", "is", "that"], "de": ["der", "nicht", "und", "schon", "ist", "das"]}
    passage = " ".join(f"{rng.choice(texts['en'])}{rng.randint(0, 99)}" for _ in range(60))
    rows = [(i, " ".join(f"{rng.choice(texts[lang])}{rng.randint(0, 500)}" for _ in range(80)), lang, "ab"[i % 2], 0) for i, lang in enumerate(["en", "de"] * 20)]
    rows += [(100, rows[0][1], "en", "a", 0), (101, None, "en", "a", 0), (102, "12 !", None, None, 0), (103, "the start " + passage, "en", "b", 0), (104, passage + " that end is with", "en", "b", 0)]
    docs = spark.createDataFrame([(*r[:4], len(r[1] or "")) for r in rows], SCHEMA)
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = written(stage(spark, docs, ""), name)
        seen[name] = docs.collect()
        if name != "packing":
            assert docs.columns == [c.split()[0] for c in SCHEMA.split(", ")]
    ids = {n: collections.Counter(r.doc_id for r in found) for n, found in seen.items()}
    assert set(ids["language_id"]) == {r[0] for r in rows} - {101, 102}
    assert 100 not in ids["simhash_dedup"] and 0 in ids["simhash_dedup"]
    kept = {r.doc_id: r.text for r in seen["substring_dedup"]}
    assert kept[103] == "the start" and kept[104] == "that end is with" and kept[1] == rows[1][1]
    assert max(ids["mixing"].values()) <= 2
    assert set(ids["packing"]) == set(ids["mixing"])
    empty = spark.createDataFrame([], SCHEMA)
    for _, stage in corpus_pipeline.STAGES:
        empty = written(stage(spark, empty, ""), "none")
        assert empty.count() == 0


def test_near_duplicates_of_any_id(spark):
    rng = random.Random(11)
    texts = [" ".join(f"w{rng.randint(0, 5000)}" for _ in range(60)) for _ in range(12)]
    rows = [(None, x, "en", "a", len(x)) for x in texts[:4]] + [(7, x, "en", "a", len(x)) for x in texts[4:8]] + [(i, x, "en", "b", len(x)) for i, x in enumerate(texts[8:], 20)]
    copies = [(None, texts[0], "en", "b", 0), (None, texts[9], "en", "b", 0), (3, texts[5], "en", "b", 0), (7, texts[11], "en", "b", 0), rows[1], rows[6], (None, None, None, None, None), (None, None, None, None, None)]
    docs = spark.createDataFrame([*rows, *copies], SCHEMA).repartition(3)
    kept = corpus_pipeline.drop_near_duplicates(spark, docs, "").collect()
    assert sorted(r.text or "" for r in kept) == sorted([*texts, ""])
    by_text = {r.text: r.doc_id for r in kept}
    assert [by_text[x] for x in texts] == [None, None, None, None, 7, 3, 7, 7, 20, 21, 22, 7]
