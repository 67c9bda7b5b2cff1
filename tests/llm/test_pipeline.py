"""Stages of the pipeline against what they say they keep."""

import random

import corpus_pipeline
import pytest
from slabsweep.llm import quality_rules, simhash_dedup


def similar_firsts(texts):
    """Least ids of the groups linked by a five-word similarity of 0.8, every pair compared."""
    sets, first = {}, {i: i for i in texts}
    for i, x in texts.items():
        words = x.encode().lower().split()
        sets[i] = {b" ".join(words[k : k + 5]) for k in range(max(1, len(words) - 4))}

    def find(i):
        while first[i] != i:
            i = first[i]
        return i

    for i, x in sets.items():
        for j, y in sets.items():
            if j < i and len(x & y) >= 0.8 * len(x | y):
                a, b = find(i), find(j)
                first[max(a, b)] = min(a, b)
    return {find(i) for i in texts}


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    steps = dict(corpus_pipeline.STAGES)
    assert list(steps) == ["quality_rules", "language_id", "simhash_dedup", "suffix_dedup", "packing"]
    good = steps["quality_rules"](spark, docs, sf)
    want = {r["doc_id"] for r in quality_rules.judge(docs).where("kept").collect()}
    assert good.columns == docs.columns and {r["doc_id"] for r in good.collect()} == want
    one = steps["simhash_dedup"](spark, good, sf)
    firsts = similar_firsts({r["doc_id"]: r["text"] for r in good.collect()})
    assert {r["component"] for r in simhash_dedup.near_groups(good).collect()} == firsts
    assert one.columns == docs.columns and {r["doc_id"] for r in one.collect()} == firsts
    cut = steps["suffix_dedup"](spark, one, sf).collect()
    assert {r["doc_id"] for r in cut} == firsts and all(r["n_chars"] == len(r["text"]) for r in cut)


@pytest.mark.parametrize("small, tile", [(48, 2048), (2, 7)])
def test_near_groups_of_templates_and_chains(spark, monkeypatch, small, tile):
    monkeypatch.setattr(simhash_dedup, "SMALL", small)
    monkeypatch.setattr(simhash_dedup, "TILE", tile)
    rng = random.Random(1)
    fresh = lambda n: [f"w{rng.randrange(10**9)}" for _ in range(n)]
    template, rows = fresh(400), []
    for k in range(60):  # two near copies on a template, unlike all other documents of it
        own = fresh(100)
        rows += [template + own, template + own[:-40] + fresh(40)]
    rng.shuffle(rows)
    # chains of edited copies; the first document is a middle one, then an end
    for k in range(20):
        links = [fresh(300)]
        for step in range(5):
            links.append(links[-1][: 40 * step] + fresh(25) + links[-1][40 * step + 25 :])
        rng.shuffle(links)
        rows += links
    texts = {i: " ".join(x) for i, x in enumerate(rows)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["id"]: r["component"] for r in simhash_dedup.near_groups(docs).collect()}
    assert set(got.values()) == similar_firsts(texts) and len(set(got.values())) < len(texts)
