"""The n-gram join against all pairs compared by brute force."""

import random
from collections import defaultdict

import pytest

from topicscope.llm import ngram_join


def runs(text, width=5):
    words = (text or "").split()
    return {tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))} if words else set()


def brute(rows, threshold=0.8):
    texts = [" ".join((r.text or "").split()) for r in rows]
    sets = [runs(t) for t in texts]
    links, root = [0] * len(rows), list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            shared = len(sets[i] & sets[j])
            if texts[i] == texts[j] or sets[i] and sets[j] and shared >= threshold * (len(sets[i]) + len(sets[j]) - shared):
                links[i], links[j] = links[i] + 1, links[j] + 1
                root[find(i)] = find(j)
    classes = defaultdict(list)
    for i, r in enumerate(rows):
        classes[find(i)].append(r.doc_id)
    return sorted((-1 if r.doc_id is None else r.doc_id, min((x for x in classes[find(i)] if x is not None), default=-1), links[i]) for i, r in enumerate(rows))


def made(spark, seed=3):
    rng = random.Random(seed)
    rows, n = [], 0
    for _ in range(12):
        words = [f"w{rng.randrange(4000)}" for _ in range(rng.randrange(30, 300))]
        for _ in range(rng.choice([1, 2, 9, 25])):
            edited = list(words)
            for _ in range(rng.randrange(0, 5)):
                edited[rng.randrange(len(edited))] = f"x{rng.randrange(100)}"
            rows.append((n, " ".join(edited)))
            n += 1
    return spark.createDataFrame(rows, "doc_id long, text string")


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "made", "blocks", "documents"])
def test_join_finds_all_links(which, request, spark, small):
    docs = {"made": lambda: made(spark), "blocks": lambda: made(spark, 4), "documents": lambda: spark.read.parquet(f"{small}/documents.parquet")}.get(which, lambda: request.getfixturevalue(which))()
    rows = docs.collect()
    found = ngram_join.similar_documents(docs, block=4 if which == "blocks" else 512).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, -1 if r.class_id is None else r.class_id, r.n_links) for r in found) == brute(rows)
    if which in ("odd_documents", "documents"):
        kept = ngram_join.keep_one_of_each(docs)
        assert kept.columns == docs.columns and kept.count() == len({r.class_id for r in found})


def test_pruning_keeps_pairs_at_the_threshold():
    least = ngram_join.least_matches(20, 180, 0.8, 1e-5)
    assert least == sorted(least) and 0 < least[0] < 16 and least[-1] < 0.8 * 180
