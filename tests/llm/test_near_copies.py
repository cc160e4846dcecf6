"""The pipeline's near copies: links of fingerprints and links by similarity, in one graph."""

import corpus_pipeline
from pairsieve.llm import simhash

LOOP = "one two three four five six seven " * 40  # an odd number of shingles: no bit is a tie


def text(seed, n=60):
    return " ".join(f"w{(seed * 7919 + k * 104729) % 99991}" for k in range(n))


def test_pipeline_links_by_fingerprint_and_by_similarity(spark, small):
    a, b = LOOP + text(1, 12), LOOP + text(2, 12)  # one fingerprint nearly, few shingles in common
    like = text(3).split()
    like[30] = "changed"  # 0.8 and more of the five-word shingles, fingerprints far apart
    chain = LOOP + text(2, 11) + " other"
    data = [(1, a), (2, b), (3, text(3)), (4, " ".join(like)), (5, text(4)), (6, chain), (7, None), (8, "")]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    near = {r.doc_id: r.component_id for r in simhash.near_copies(docs).collect()}
    similar = {r.doc_id: r.component_id for r in simhash.similar_texts(docs).collect()}
    assert near[2] == near[1] == 1 and similar[2] != similar[1]
    assert similar[4] == similar[3] == 3 and near[4] == 4
    found = {r.doc_id: r.component_id for r in simhash.near_or_similar_texts(docs).collect()}
    assert found == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5, 6: 1, 7: 7, 8: 7}
    kept = corpus_pipeline.without_near_copies(spark, docs, small)
    assert {r.doc_id for r in kept.collect()} == {1, 3, 5, 7} and kept.columns == docs.columns


def test_every_link_of_either_kind_holds_in_the_pipeline(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    both = {r.doc_id: r.component_id for r in simhash.near_or_similar_texts(docs).collect()}
    for find in (simhash.near_copies, simhash.similar_texts):
        parts = {}
        for r in find(docs).collect():
            parts.setdefault(r.component_id, set()).add(both[r.doc_id])
        assert all(len(x) == 1 for x in parts.values())
