"""Link trust, sharding, fingerprints, language model and the pipeline against brute force and their own laws."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from topicscope.llm import fingerprints, link_trust, lm_scoring, sharding

PAGES = [
    (1, "http://WWW.Example.com/en/1?x", ""), (2, "https://blog.example.com/en/", None), (3, "http://example.com/fr", ""), (4, "http://a.net/es/1", '<a href="http://good.org/">'), (5, "http://a.net/de/1", ""),
    (6, None, ""), (7, "no host", ""), (8, "ftp://b.org#frag", '<a HREF=//a.net/x>'), (9, "http://example.com", ""), (10, "http://c.org/x?y://z", '<a href="http://b.org/q">'), (11, "http://x.com/1", '<a href="http://good.org/1"> <a href="/rel">'),
    (12, "http://good.org/en/", ""), (None, "http://notnet/es/", ""), (12, "http://good.org/en/", ""),
]


def test_hosts_paths_and_rules(spark):
    found = {(r.page_id, r.host, r.path, r.rule, r.verdict) for r in link_trust.judge_urls(spark.createDataFrame(PAGES, "page_id long, url string, html string")).collect()}
    for page, url, _ in PAGES:
        after = url.split("://", 1)[1] if url and "://" in url else ""
        host = re.split("[/?#]", after)[0]
        path = re.split("[?#]", after)[0][len(host) :]
        host = host.lower()
        fits = [(h + p, v) for v, h, p in link_trust.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        rule, verdict = max(fits, key=lambda x: len(x[0])) if fits else (None, None)
        mine = next(x for x in found if x[0] == page)
        assert mine[1:4] == (host, path, rule) and (verdict is None or mine[4] == verdict)
    verdict = {x[0]: x[4] for x in found}
    assert verdict[5] == "block"  # half of its host is blocked by rule
    assert verdict[8] == "block" and verdict[10] == "block"  # they link, directly and over one host, to a blocked host
    assert verdict[12] == "allow" and verdict[6] == verdict[7] == "allow" and verdict[9] == "allow"


def test_ranks_equal_the_matrix_form(spark):
    edges = [("a", "b", 1), ("a", "c", 3), ("b", "c", 1), ("c", "a", 1), ("d", "c", 2)]
    seeds = {"a": 1.0, "d": 0.5}
    names = "abcd"
    m = np.zeros((4, 4))
    for s, d, n in edges:
        m[names.index(d), names.index(s)] = n / sum(k for x, _, k in edges if x == s)
    v = np.array([seeds.get(x, 0.0) for x in names])
    r = v.copy()
    for _ in range(200):
        r = 0.85 * m @ r + 0.15 * v
    found = link_trust.spread(spark.createDataFrame(edges, "src string, dst string, n long"), spark.createDataFrame(list(seeds.items()), "host string, seed double"), tolerance=1e-7, part=2)
    assert {x.host: x.rank for x in found.collect()} == pytest.approx({k: x for k, x in zip(names, r, strict=True) if x})


def test_no_pages(spark):
    assert link_trust.judge_urls(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "documents", "hot"])
def test_shards(which, request, spark, small):
    docs = {"documents": lambda: spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet"), "hot": lambda: spark.range(6000).selectExpr("id as doc_id", "if(id % 3 = 0, 'the same text', repeat(cast(id as string), cast(1 + id % 50 as int))) as text", "'en' as lang")}
    docs = docs.get(which, lambda: request.getfixturevalue(which))()
    rows = docs.select("doc_id", "text").collect()
    found = sharding.shards(docs).collect()
    want = sorted((r.doc_id or -1, len((r.text or "").encode()) + 8, zlib.crc32((r.text or "").encode())) for r in rows)
    assert sorted((r.doc_id or -1, r.size, r.text_crc32) for r in found) == want
    held = defaultdict(list)
    for r in found:
        held[r.shard].append(r)
        assert r.law == "bytes" and r.grown_shard is None and 0 <= r.shard < 24
    for x in held.values():
        assert sorted(r.slot for r in x) == list(range(len(x)))
    if which in ("documents", "hot"):
        sizes = [sum(r.size for r in held[i]) for i in range(24)]
        largest = max(r.size for r in found)
        assert max(sizes) - min(sizes) <= 0.06 * np.mean(sizes) + 2 * largest
    if which == "documents":
        places, weight = defaultdict(set), Counter()
        for r in found:
            places[r.text_crc32, r.size].add(r.shard)
            weight[r.text_crc32, r.size] += r.size
        assert all(len(x) == 1 for k, x in places.items() if weight[k] <= 0.05 * np.mean(sizes))


def test_shards_on_disk(spark, small, tmp_path):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    sharding.write_shards(docs, str(tmp_path / "s"), 6)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.drop("__shard").exceptAll(docs).isEmpty() and back.count() == docs.count()
    placed = {r.doc_id: r.shard for r in sharding.shards(docs, 6).collect()}
    assert all(placed[r.doc_id] == r["__shard"] for r in back.select("doc_id", "__shard").collect())


def slow_level(window):
    h = -sum(n / 64 * math.log2(n / 64) for n in Counter(window).values())
    return h / 6 * 1000


def test_entropy_levels_are_exact():
    data = (b"the quick brown fox jumps over the lazy dog " * 5 + bytes(range(256)) + b"a" * 100)[:700]
    levels = fingerprints.entropy_levels(np.frombuffer(data, np.uint8))
    assert len(levels) == len(data) - 63
    for i, level in enumerate(levels):
        assert abs(level - slow_level(data[i : i + 64])) <= 1.001


def test_features_do_not_depend_on_neighbours(spark, small):
    texts = [r.text.encode() for r in spark.read.parquet(f"{small}/documents.parquet").limit(30).collect()] + [b"", b"a" * 500, b"short", b"tiny text of some words"]
    ranks = fingerprints.rarity({})
    alone = [fingerprints.features([t], ranks)[0].tolist() for t in texts]
    assert [f.tolist() for f in fingerprints.features(texts, ranks)] == alone
    a = fingerprints.digest(np.array(alone[0], np.uint64))
    b = fingerprints.digest(np.array(alone[1], np.uint64))
    assert fingerprints.likeness(a, a) == 1 and fingerprints.likeness(a, b) == fingerprints.likeness(b, a) < 0.3


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "documents"])
def test_fingerprints(which, request, spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet") if which == "documents" else request.getfixturevalue(which)
    found = fingerprints.fingerprints(docs, per_range=16).collect()
    rows = sorted((((1 << 63) - 1 if r.doc_id is None else r.doc_id), r.text or "") for r in docs.select("doc_id", "text").collect())
    assert len(found) == len(rows)
    by = defaultdict(set)
    for r in found:
        by[(1 << 63) - 1 if r.doc_id is None else r.doc_id].add((r.n_chars, r.edited_sha256))
    for i, (doc_id, text) in enumerate(rows):
        following = rows[(i + 1) % len(rows)][1]
        assert (len(text), hashlib.sha256(fingerprints.edited(text, following).encode()).hexdigest()) in by[doc_id]
    if which == "documents":
        assert np.mean([r.near_edited for r in found]) > 0.6 and np.mean([r.near_next for r in found]) < 0.1
        text = {d: t for d, t in rows}
        same = defaultdict(set)
        for r in found:
            same[text[r.doc_id]].add(r.fingerprint)
        assert all(len(x) == 1 for x in same.values())


def test_gradients_by_differences():
    rng = np.random.default_rng(2)
    net = lm_scoring.Network(rng.integers(1, 50, 64).astype(float), 5)
    net.w = {k: v.astype(np.float64) for k, v in net.w.items()}
    x, y, first = rng.integers(0, 64, (6, 3)), rng.integers(0, 64, (6, 3)), rng.random((6, 3)) < 0.2
    use = np.full(18, 1 / 18)

    def loss():
        states = net.forward(x, first, np.zeros((5, 3)))[0]
        return -net.output(lm_scoring.flat_states(states), y.ravel())[0].sum() / 18

    states, saved, _ = net.forward(x, first, np.zeros((5, 3)))
    _, grads, back = net.output(lm_scoring.flat_states(states), y.ravel(), use)
    net.backward(x, first, saved, back.reshape(5, 6, 3).transpose(1, 0, 2), grads)
    for name, w in net.w.items():
        for at in rng.integers(0, w.size, 6):
            spot = np.unravel_index(at, w.shape)
            old = w[spot]
            w[spot] = old + 1e-4
            up = loss()
            w[spot] = old - 1e-4
            down = loss()
            w[spot] = old
            assert grads[name][spot] == pytest.approx((up - down) / 2e-4, abs=2e-4), name


def test_output_is_a_distribution():
    net = lm_scoring.Network(np.arange(1, 65).astype(float), 4)
    states = np.repeat(np.random.default_rng(0).standard_normal((4, 1)).astype(np.float32), 64, axis=1)
    assert np.exp(net.output(states, np.arange(64))[0]).sum() == pytest.approx(1, abs=1e-5)


def test_only_met_classes_have_gradients():
    """Gradients of output weights are no larger than what the window has met, and equal the sum over its tokens; huge logits stay finite."""
    rng = np.random.default_rng(3)
    net = lm_scoring.Network(np.full(4096, 2.0), 6)
    y, states = np.r_[np.arange(5), rng.integers(640, 704, 30)], rng.uniform(-1, 1, (6, 35)).astype(np.float32)
    grads = net.output(states, y, np.full(35, 1 / 35, np.float32))[1]
    want = np.zeros((4096, 6))
    for t, word in enumerate(y):
        low, high = net.bounds[net.class_of[word]], net.bounds[net.class_of[word] + 1]
        p = np.exp(net.w["word"][low:high] @ states[:, t] + net.w["word_bias"][low:high])
        p /= p.sum()
        p[word - low] -= 1
        want[low:high] += np.outer(p, states[:, t]) / 35
    assert set(grads["word"].parts) == {int(net.bounds[net.class_of[w]]) for w in y}
    assert grads["word"].squares == pytest.approx((want**2).sum(axis=1), abs=1e-6)
    w, by = net.w["word"].copy(), rng.random(4096).astype(np.float32)
    grads["word"].take(w, by)
    assert w == pytest.approx(net.w["word"] - by[:, None] * want, abs=1e-6)
    net.w["word"] *= 10_000
    with np.errstate(over="ignore"):
        assert np.isfinite(net.output(states, y)[0]).all()


def test_grouped_classes_are_a_distribution_and_have_gradients():
    rng = np.random.default_rng(4)
    net = lm_scoring.Network(rng.integers(1, 50, 9000).astype(float), 4)
    net.w = {k: v.astype(np.float64) for k, v in net.w.items()}
    assert net.plain < 2048 and (9000 - net.plain) % 1024 == 0 and net.bounds[-1] == 9000
    assert np.exp(net.output(np.repeat(rng.standard_normal((4, 1)), 9000, axis=1), np.arange(9000))[0]).sum() == pytest.approx(1, abs=1e-9)
    y = np.r_[np.full(40, net.plain + 20), net.plain + np.arange(15), net.plain + 5000, 8999, 8999, 8980, 3]  # groups of 1, 3, 15 and 40 tokens
    states, use = rng.uniform(-1, 1, (4, len(y))), np.full(len(y), 1 / len(y))
    _, grads, back = net.output(states, y, use)
    loss = lambda: -net.output(states, y)[0].sum() / len(y)
    for name in ("group", "member"):
        made, bias = np.zeros(net.w[name].shape), np.zeros(net.w[name].shape[:2])
        for i, (part, q) in enumerate(zip(grads[name].parts, grads[name].squares, strict=True)):
            bias[part[0]], before = grads[name].bias[i], net.w[name].copy()
            grads[name].take(net.w[name], i, np.ones(q.shape))
            made[part[0]], net.w[name] = (before - net.w[name])[part[0]], before
            assert q == pytest.approx((made[part[0]] ** 2).sum(axis=2))
        for of, w in ((made, net.w[name]), (bias, net.w[name + "_bias"])):
            met = np.argwhere(of)
            for spot in map(tuple, [*met[rng.integers(0, len(met), 8)], *(rng.integers(0, w.shape) for _ in range(3))]):
                old = w[spot]
                w[spot] = old + 1e-4
                up = loss()
                w[spot] = old - 1e-4
                down = loss()
                w[spot] = old
                assert of[spot] == pytest.approx((up - down) / 2e-4, abs=1e-7), name
    for h, t in ((0, 0), (1, 45), (3, 56)):
        old = states[h, t]
        states[h, t] = old + 1e-4
        up = loss()
        states[h, t] = old - 1e-4
        down = loss()
        states[h, t] = old
        assert back[h, t] == pytest.approx((up - down) / 2e-4, abs=1e-7)


def test_a_rare_word_moves_its_group_alone():
    net = lm_scoring.Network(np.r_[np.arange(65_538, 0, -1)].astype(float), 16)
    before = {k: w.copy() for k, w in net.w.items()}
    assert lm_scoring.Trainer(net, 0.01).run(iter([(0, np.array([60_000, lm_scoring.END]))]), 8, 32) == 2
    moved = {k: int((net.w[k] != w).reshape(-1, w.shape[-1]).any(axis=1).sum()) for k, w in before.items()}
    low, high = net.bounds[net.class_of[lm_scoring.END]], net.bounds[net.class_of[lm_scoring.END] + 1]
    assert moved["member"] == 16 and moved["group"] == 64 and moved["word"] == high - low  # one class of some thousand rows before


def test_long_documents_do_not_run_on_beside_empty_lanes():
    docs = [(i, np.full(n, i)) for i, n in enumerate([40] * 64 + [640])]
    track, windows, seen = lm_scoring.Lanes(8, 10, 3), 0, Counter()
    for x in track.windows(iter(docs)):
        track.state = np.zeros((3, x.shape[2]), np.float32)
        windows += 1
        seen.update(x[1][x[2] >= 0].tolist())
    assert seen == {i: len(d) for i, d in docs}
    assert windows <= 65  # 96 in the order in which they come


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "documents"])
def test_scores(which, request, spark, small):
    docs = spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet") if which == "documents" else request.getfixturevalue(which)
    rows = docs.select("doc_id", "text").collect()
    tokens = {}
    counts = Counter()
    for i, r in enumerate(rows):
        tokens[i] = [*[w for w in re.split("[\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), r.text or "")) if w], None]
        if zlib.crc32(str("" if r.doc_id is None else r.doc_id).encode()) % 7 != 2:
            counts.update(tokens[i])
    n, v = sum(counts.values()), len(counts)
    want = sorted((r.doc_id or -1, len(tokens[i]), sum(counts[w] > 0 for w in tokens[i]), round(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens[i]), 4)) for i, r in enumerate(rows))
    found = lm_scoring.score_documents(docs, **({} if which == "documents" else {"table": 3})).collect()
    assert [(a, b, c) for a, b, c, _ in want] == sorted((r.doc_id or -1, r.n_tokens, r.n_known) for r in found)
    assert [w[3] for w in want] == pytest.approx([x for _, _, _, x in sorted((r.doc_id or -1, r.n_tokens, r.n_known, round(r.base_score, 4)) for r in found)], abs=2e-3)
    assert all(r.train_tokens == n and r.score <= 0 for r in found)
    if which == "documents":
        held = [r for r in found if r.held_out]
        assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_rarer_words_are_read_apart(spark):
    """Two words of equal counts beyond the 510 most frequent ones: texts that begin with them are not scored alike."""
    held = [i for i in range(100) if zlib.crc32(str(i).encode()) % 7 == 2][:2]
    rows = [(1000 + i, " ".join(f"w{j:04}" for j in range(1200))) for i in range(20)] + [(held[0], "w1100 w0003 w0005"), (held[1], "w1199 w0003 w0005")]
    found = {r.doc_id: r for r in lm_scoring.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    a, b = (found[i] for i in held)
    assert a.held_out and b.held_out and a.base_score == pytest.approx(b.base_score) and abs(a.score - b.score) > 1e-4
