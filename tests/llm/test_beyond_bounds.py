"""What has no bound any more, hot keys, odd rows of the pipeline, and results against brute force."""

import math
import random
import tracemalloc
from collections import Counter, defaultdict

import corpus_pipeline
import duckdb
import numpy as np
from topicscope import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from topicscope.llm import common, exact_dedup, fingerprints, langid, link_trust, lm_scoring, mixing, ngram_join, packing, sharding, token_counts
from tests.llm.test_second_operators import PAGES


@pytest.mark.parametrize("how", ["inner", "left"])
def test_split_joins(spark, how):
    rng = random.Random(1)
    rows = [(rng.choice([0, rng.randrange(50_000)]), i) for i in range(30_000)]
    keys = Counter(k for k, _ in rows)
    left = spark.createDataFrame(rows, "k long, i long").repartition(7)
    right = spark.createDataFrame([(k, n, -k) for k, n in keys.items() if k % 5 != 1], "k long, n long, v long")
    found = common.join_split(left, right, ["k"], "n", len(rows), how)
    want = left.join(right.drop("n"), ["k"], how)
    assert keys[0] * common.HOT_KEYS > len(rows) and sorted(map(str, found.select("k", "i", "v").collect())) == sorted(map(str, want.select("k", "i", "v").collect()))


def test_components_of_stars_and_chains(spark):
    star = [(0, i) for i in range(1, 3000)] + [(9000, i) for i in range(4000, 7000)]
    chain = [(10_000 + i, 10_001 + i) for i in range(700)]
    found = {r.node: r.root for r in common.components(spark.createDataFrame(star + chain, "a long, b long")).collect()}
    assert {found[x] for e in chain for x in e} == {10_000} and {found[i] for i in range(3000)} == {0} and {found[i] for i in range(4000, 7000)} == {4000} == {found[9000]}


def test_index_grows_beyond_its_leading_bits(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("t"), (F.col("id") % 1500).cast("string"))).alias("text"))
    probe, index = exact_dedup.hash_index(docs, bits=2, capacity=4, per_owner=4)
    rows = index.collect()
    buckets, owners = {r.bucket for r in rows}, {r.owner for r in rows}
    assert len(buckets) > 100 and len(owners) > 8 and max(Counter(r.bucket for r in rows).values()) < 40
    order = sorted((r.key & (2**64 - 1), r.bucket, r.owner) for r in rows)
    assert [b for _, b, _ in order] == sorted(b for _, b, _ in order) and [o for *_, o in order] == sorted(o for *_, o in order)  # owners hold ranges of keys
    groups = defaultdict(list)
    for r in docs.collect():
        groups[r.text].append(r.doc_id)
    want = {d: (min(g), len(g)) for g in groups.values() for d in g}
    assert {r.doc_id: (r.keep_id, r.group_size) for r in exact_dedup.exact_duplicates(docs, bits=2, capacity=4, per_owner=4).collect()} == want


def test_short_documents_need_little_memory():
    packer = packing._Packer(2048, 192, 0)
    tracemalloc.start()
    for i in range(150_000):
        packer.add(i, np.array([1], "<u4"))
    packer.close()
    _, peak = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    assert peak < 200 << 20 and len(packer.rows) == 150_000
    loads = Counter()
    for row in packer.rows:
        loads[row[5]] += row[2]
    assert max(loads.values()) <= 2048 and len(loads) <= math.ceil(150_000 / 2048) + 3


def test_texts_without_spaces_are_not_kept(spark):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    counter = token_counts._Counter(path)
    rows = [(i, "字" * 500 + str(i)) for i in range(40)] + [(50, "plain words here"), (51, "x" * 100_000)]
    for _, text in rows:
        assert counter.text(text, {}, 1000) == len(counter.model.encode(text))
    assert all(len(u) <= token_counts.LONGEST for u in counter.cache)
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(150)
    assert all(len(u) <= token_counts.LONGEST for u in token_counts.frequent_units(docs, 100, 10))
    assert {r.doc_id: r.n_tokens for r in token_counts.token_counts(docs, path).collect()} == {i: len(counter.model.encode(t)) for i, t in rows}


def test_summaries_merge_to_the_most_frequent_units(spark):
    docs = spark.range(5000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.lit("often often"), (F.col("id") % 7).cast("string")).alias("text")).repartition(140)
    assert set(token_counts.frequent_units(docs, 3, 9)) >= {" often"} and len(token_counts.frequent_units(docs, 3, 9)) == 3


def test_blocks_of_any_size_give_the_same_links(spark):
    rng = random.Random(4)
    base = [f"w{rng.randrange(900)}" for _ in range(60)]
    texts = [" ".join(base[:k] + [f"x{i}"] + base[k + 1 :]) for i in range(90) for k in (rng.randrange(60),)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    one, many = (sorted(map(tuple, ngram_join.similar_documents(docs, block=b).collect())) for b in (256, 8))
    assert one == many and max(r[3] for r in one) > 10


def test_blocks_grow_with_the_bucket(spark):
    rows = spark.createDataFrame([(1, 1), (257, 1), (6144, 1), (300_000, 1), (1_000_000, 1), (10, 10**9)], "n long, runs long")
    assert [r[0] for r in rows.select(ngram_join.blocks_of(256)).collect()] == [1, 2, 24, 24, 62, 120]


@pytest.mark.parametrize("least", [1, 40])
def test_ranges_do_not_change_fingerprints(spark, small, least):
    docs = spark.read.parquet(f"{small}/documents.parquet").select(F.when(F.col("doc_id") % 3 != 0, F.col("doc_id")).alias("doc_id"), "text")  # a third without an id
    one = sorted(map(str, fingerprints.fingerprints(docs, least_ranges=least).collect()))
    assert one == sorted(map(str, fingerprints.fingerprints(docs.repartition(9), range_bytes=1000).collect())) and len(one) == docs.count()


def test_likeness_by_single_bits():
    rng = np.random.default_rng(6)
    a, b = (fingerprints.digest(rng.integers(0, 2**63, n).astype(np.uint64)) for n in (200, 500))

    def bits(row):
        return {i for i in range(2048) if row[i // 8] >> (7 - i % 8) & 1}

    total = 0.0
    for row, held in zip(*a, strict=True):
        best = 0.0
        for other in b[0]:
            x, y = bits(row), bits(other)
            chance = len(x) * len(y) / 2048
            best = max(best, min(1.0, max(0.0, (len(x & y) - chance) / (min(len(x), len(y)) - chance))))
        total += best * held
    assert fingerprints.likeness(a, b) == pytest.approx(total / a[1].sum(), abs=1e-5) == fingerprints.likeness(b, a)


def test_leaves_reach_the_target_bytes(spark, small):
    docs = spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet")
    for by in (("lang",), ("lang", "source"), ()):
        rows = sharding.shards(docs, target_bytes=150_000, by=by).collect()
        held = Counter()
        for r in rows:
            held[r.shard] += r.size
        assert max(held.values()) <= 150_000 * 1.06 + 2 * max(r.size for r in rows) and len(held) == math.ceil(sum(held.values()) / 150_000)


def test_slots_of_repeated_rows(spark):
    docs = spark.createDataFrame([(None, "same", "en")] * 500 + [(i, f"t{i}" * 9, "de") for i in range(300)], "doc_id long, text string, lang string")
    held = defaultdict(list)
    for r in sharding.shards(docs, 4, per_part=20).collect():
        held[r.shard].append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in held.values())


def test_rows_without_an_id_are_drawn_each_for_itself(spark):
    rows = [(None, f"a{i} b c d", "x") for i in range(900)] + [(i, "w " * 9, "y") for i in range(60)] + [(i, "w " * 12, "z") for i in range(100, 160)]
    found = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    taken = defaultdict(int)
    for r in found:
        taken[r.source_size, r.target] += r.taken
    assert all(abs(n - target) <= 0.02 * target + 12 for (_, target), n in taken.items())


def test_salted_sources_give_the_same_mix(spark, small, monkeypatch):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    one = sorted(map(tuple, mixing.mix(docs).collect()))
    monkeypatch.setattr(mixing, "FEW", 0)
    assert one == sorted(map(tuple, mixing.mix(docs).collect()))


def test_the_first_by_rank_are_taken(spark, small):
    """Whole copies are certain; the others are taken in order of rank until one no longer fits, then those that still do."""
    docs = spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet")
    sized = common.written(mixing.sizes(docs), "sizes")
    plan = common.written(mixing.mixing_plan(sized), "plan")
    ranked = mixing._copies(sized, plan, 3, 0.25, 17).collect()
    by = defaultdict(list)
    for r in ranked:
        assert r.whole <= r.copies <= r.whole + 1
        by[r.source].append(r)
    for rows in by.values():
        rest = rows[0].target - sum(r.whole * r.size for r in rows)
        order = sorted((r for r in rows if r.v is not None and r.size > 0), key=lambda r: r.v)
        used = 0
        for r in order:
            if used + r.size > rest:
                break
            used += r.size
            assert r.copies == r.whole + 1
        assert sum((r.copies - r.whole) * r.size for r in order) <= rest + 1e-6


def test_link_trust_equals_its_sql(spark):
    rows = [(*r, "extra", 1) for r in PAGES] + [(20, "http://w.org/", None, None, None), (21, "http://v.org/", '<a href="http://w.org/"><a href="//a.net/">', "", 2)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, host string, rank int")  # columns that clash
    c = duckdb.connect()
    c.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR, html VARCHAR)")
    c.executemany("INSERT INTO pages VALUES (?, ?, ?)", [list(r[:3]) for r in rows])
    assert sorted(map(str, map(tuple, link_trust.judge_urls(pages).collect()))) == sorted(map(str, c.execute(link_trust.ORACLE).fetchall()))


def test_language_scores_by_hand():
    rows = [("de", 0, "und", 4), ("de", 0, "der", 4), ("en", 0, "and", 6), ("en", 0, "und", 1)]
    rows += [(lang, n, g, 1) for lang, w in (("de", "hund"), ("en", "hand")) for n in langid.ORDERS for g in langid.grams_of(w, n)]
    totals = Counter()
    for lang, order, _, n in rows:
        totals[lang, order] += n
    model = langid.Model(rows, dict(totals))

    def word(w):
        if any(k == w and o == 0 for _, o, k, _ in rows):
            return [max((math.log10(n / totals[x, 0]) for lang, o, k, n in rows if (lang, o, k) == (x, 0, w)), default=-7.0) for x in ("de", "en")]
        for n in langid.ORDERS:
            known = [g for g in langid.grams_of(w, n) if any((o, k) == (n, g) for _, o, k, _ in rows)]
            if known:
                return [np.mean([max((math.log10(c / totals[x, n]) for lang, o, k, c in rows if (lang, o, k) == (x, n, g)), default=-7.0) for g in known]) for x in ("de", "en")]
        return [-7.0, -7.0]

    for text in ("und hunde", "and hands and", "zzz", "und", "Und der, AND!"):
        means = np.mean([word(w) for w in langid.words_of(text)], axis=0)
        lang, score = langid.Predictor(model).predict(text)
        best = int(np.argmax(means))  # the first by name among equals
        assert lang == ("de", "en")[best] and score == pytest.approx(1 / sum(10 ** ((means - means[best]) * min(len(langid.words_of(text)), 10))), rel=1e-4)


def test_text_scores_word_by_word(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    own = docs.withColumn("held_out", lm_scoring.held_out())
    learn = own.where("not held_out")
    corpus, counts = lm_scoring.corpus_of(learn, None, 300)
    net = lm_scoring.train(learn, corpus, hidden=5)
    w, h = {k: v.astype(np.float16).astype(np.float64) for k, v in net.w.items()}, 5  # as workers get them
    rare = {bytes(r.word): r.c for r in counts.collect()}
    sig = lambda x: 1 / (1 + np.exp(-x))

    def log10(text):
        state, before, total = np.zeros(h), lm_scoring.END, 0.0
        for token in [*lm_scoring.words_of(text.encode()), None]:
            y = lm_scoring.END if token is None else corpus.frequent.get(token, (lm_scoring.RARE, 0))[0]
            into = w["in"][before] + w["bias"]
            gates = sig(into[: 2 * h] + state @ w["gates"])
            new = np.tanh(into[2 * h :] + (gates[h:] * state) @ w["new"])
            state = state + gates[:h] * (new - state)
            k = net.class_of[y]
            low, high = net.bounds[k], net.bounds[k + 1]
            one, two = w["class"] @ state + w["class_bias"], w["word"][low:high] @ state + w["word_bias"][low:high]
            p = np.exp(one[k]) / np.exp(one).sum() * np.exp(two[y - low]) / np.exp(two).sum()
            if y == lm_scoring.RARE:
                p *= (rare.get(token, 0) + 1) / (corpus.rare_tokens + corpus.rare_distinct + 1)
            total += math.log10(p)
            before = y
        return total

    parts = {r.doc_id: r for r in lm_scoring.scored(own, corpus, net).collect()}
    for r in docs.orderBy("doc_id").limit(25).collect():
        part = parts[r.doc_id]
        more = sum(math.log10(rare.get(bytes(x), 0) + 1) for x in part.rest)
        assert part.model + more == pytest.approx(log10(r.text or ""), rel=1e-3, abs=1e-3)


def test_pipeline_of_odd_and_of_no_rows(spark, odd_documents, no_documents, tmp_path):
    for name, docs in (("odd", odd_documents), ("none", no_documents)):
        docs.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        rows = corpus_pipeline.run(spark, f"{tmp_path}/{name}").collect()
        ids = {r.doc_id for r in docs.collect()}
        assert {r.doc_id for r in rows} <= ids and (rows == [] or name == "odd")
    step = spark.read.parquet(f"{tmp_path}/odd/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[1:4]:
        step = common.written(stage(spark, step, str(tmp_path)), "step")
        assert step.columns == odd_documents.columns
    assert len({" ".join((r.text or "").split()) for r in step.collect()}) <= step.count()


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    class Context:
        master = "spark://somewhere:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        conf, sparkContext = spark.conf, Context()

    if spark.conf.get("spark.checkpoint.dir", None) is None:
        with pytest.raises(ValueError):
            common.shared_folder(Session())
