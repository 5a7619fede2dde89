"""Dedup, token counts, packing, language ID and mixing against brute force."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
from topicscope import _tokenizer_assets
import pytest

from topicscope.llm import exact_dedup, langid, mixing, packing, queries, token_counts
from topicscope.llm.common import components

SPACE = re.compile("[\x20\x09-\x0d]+")


def test_directory_splits_only_overfull_cells():
    assert exact_dedup.build_directory({}, 3, 1) == ([0] * 8, 0)
    cells, depth = exact_dedup.build_directory({0: 9, 7: 1}, 3, 4)
    assert depth == 3 and cells[0] != cells[1] and len(set(cells[4:])) == 1


@pytest.mark.parametrize("which", ["odd_documents", "no_documents"])
def test_exact_duplicates(which, request):
    docs = request.getfixturevalue(which)
    groups = defaultdict(list)
    rows = docs.collect()
    for r in rows:
        groups[SPACE.sub(" ", r.text or "")].append(r.doc_id)
    found = exact_dedup.exact_duplicates(docs).collect()
    assert len(found) == len(rows)
    by = {hashlib.sha256(k.encode()).hexdigest(): v for k, v in groups.items()}
    for r in found:
        ids = by[r.text_sha256]
        assert r.group_size == len(ids) and r.keep_id == min((i for i in ids if i is not None), default=None) and r.kept == (r.doc_id == r.keep_id)
    kept = exact_dedup.keep_duplicates(docs).collect()
    assert len(kept) == len(groups) and set(kept[0].asDict() if kept else []) <= {"doc_id", "text", "lang", "source", "size"}


@pytest.mark.parametrize("which", ["odd_documents", "no_documents"])
def test_token_counts(which, request):
    import sentencepiece

    docs, path = request.getfixturevalue(which), _tokenizer_assets.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    want = sorted((r.doc_id or -1, len((r.text or "").encode()), len(model.encode(r.text or ""))) for r in docs.collect())
    assert sorted((r.doc_id or -1, r.n_bytes, r.n_tokens) for r in token_counts.token_counts(docs, path, table_size=4, kept=4, cache_size=3).collect()) == want


def test_units_count_as_whole_texts():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    counter = token_counts._Counter(path)
    assert counter.splits
    for text in ["", " ", "  ", "\n", "\n\n a", "a \nb", "a\n b  c ", "▁▁a b", "x<s>y</s>", "a\r\n\tb", "ﬁn  é", "   a   b\n\n   c", " a b", "a\n", "日本 語\n"]:
        assert counter.text(text, {}, 100) == len(counter.model.encode(text)), repr(text)


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "documents"])
def test_packing_keeps_every_id(which, request, spark, small):
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{small}/documents.parquet") if which == "documents" else request.getfixturevalue(which)
    whole = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = defaultdict(list)
    for r in docs.collect():
        ids[r.doc_id].append([*whole.encode(r.text or "", add_special_tokens=False).ids, 1])
    rows = packing.pack(docs, **queries.tokenizer_files()).collect()
    loads, taken = defaultdict(list), defaultdict(int)
    for r in rows:
        text = ids[r.doc_id][0]
        assert r.doc_tokens == len(text) and 0 < r.length <= 2048
        assert r.ids_crc32 == zlib.crc32(np.array(text[r.start : r.start + r.length], "<u4").tobytes())
        loads[r.sequence_id].append((r.offset, r.length))
        taken[r.doc_id] += r.length
    assert taken == {k: sum(map(len, v)) for k, v in ids.items()}
    for pieces in loads.values():
        assert [o for o, _ in sorted(pieces)] == list(np.cumsum([0, *[n for _, n in sorted(pieces)]])[:-1]) and sum(n for _, n in pieces) <= 2048
    if which == "documents":
        assert sum(taken.values()) > 0.95 * 2048 * len(loads)
        pieces = spark.createDataFrame(rows)
        back = {r.sequence_id: r.ids for r in packing.sequences(pieces, docs, **queries.tokenizer_files()).collect()}
        for r in rows:
            assert back[r.sequence_id][r.offset : r.offset + r.length] == ids[r.doc_id][0][r.start : r.start + r.length]


def test_differencing_is_near_equal():
    lengths = np.random.default_rng(1).integers(1, 2048, 400)
    most, windows = packing.balance(lengths, 220)
    assert sorted(i for w in windows for i in w) == list(range(400)) and most == max(int(lengths[w].sum()) for w in windows)
    assert sum(map(len, packing.pack_block(lengths, 2048))) == 400


def test_language_of_odd_documents(odd_documents, no_documents):
    found = langid.language_of_documents(odd_documents).collect()
    assert len(found) == odd_documents.count() and {r.lang_pred for r in found if r.doc_id in (3, 4, 7)} == {"und"}
    assert langid.language_of_documents(no_documents).count() == 0
    kept = langid.accepted_documents(odd_documents, least_score=0.0)
    assert kept.columns == odd_documents.columns and not {3, 4, 7} & {r.doc_id for r in kept.collect()}


def test_language_accuracy_on_held_out_documents(spark, small):
    found = langid.language_of_documents(spark.read.parquet(f"{small}/documents.parquet")).join(spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r.lang == r.lang_pred for r in found) > 0.95 * len(found) and all(0 <= r.score <= 1 for r in found)


def brute_targets(sizes, weights=(5, 2, 1), most=3):
    order = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    target, open_, left = {}, set(sizes), float(sum(sizes.values()))
    while open_:
        total = sum(weight[s] for s in open_)
        above = {s for s in open_ if left * weight[s] / total > most * sizes[s]}
        if not above:
            return target | {s: left * weight[s] / total for s in open_}
        for s in above:
            target[s] = most * sizes[s]
        open_, left = open_ - above, left - sum(target[s] for s in above)
    return target


@pytest.mark.parametrize("which", ["odd_documents", "no_documents", "documents"])
def test_mixing(which, request, spark, small):
    docs = spark.read.parquet(small.replace("0.001", "0.01") + "/documents.parquet") if which == "documents" else request.getfixturevalue(which)
    rows = docs.select("doc_id", "text", "source").collect()
    sizes, source = defaultdict(int), {}
    for r in rows:
        sizes[r.source] += len([w for w in SPACE.split(r.text or "") if w])
        source[r.doc_id] = r.source
    want, found = brute_targets(sizes), mixing.mix(docs).collect()
    assert len(found) == len(rows)
    taken, largest = defaultdict(int), defaultdict(int)
    for r in found:
        s = source[r.doc_id]
        assert r.source_size == sizes[s] and r.target == pytest.approx(want[s]) and r.taken <= 3 * r.size and r.taken == r.size * r.copies
        taken[s] += r.taken
        largest[s] = max(largest[s], r.size)
    if which == "documents":
        assert all(abs(taken[s] - want[s]) <= 0.02 * want[s] for s in want)
        assert sorted(map(tuple, found)) == sorted(map(tuple, mixing.mix(docs.repartition(5)).collect()))
    copies = mixing.mixed_documents(docs)
    assert copies.columns == docs.columns and copies.count() == sum(r.copies for r in found)


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 300), (300, 200), (7, 7)]
    found = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert found == {**{i: 0 for i in range(41)}, 100: 100, 200: 100, 300: 100}


def test_rows_that_share_an_id_all_stay(spark):
    from topicscope.llm import ngram_join

    rows = [(5, "one two three four five six"), (5, "seven eight nine ten eleven twelve"), (None, "a b c d e f"), (None, "g h i j k l"), (5, "one two three four five six"), (6, "a b c d e f")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted([rows[0], rows[1], rows[3], rows[5]], key=str)
    assert sorted(map(tuple, exact_dedup.keep_duplicates(docs).collect()), key=str) == want
    assert sorted(map(tuple, ngram_join.keep_one_of_each(docs).collect()), key=str) == want


def test_index_owners_have_ranges_of_keys(spark, small):
    _, index = exact_dedup.hash_index(spark.read.parquet(f"{small}/documents.parquet"), bits=6, capacity=8, owners=4)
    rows = index.collect()
    ends = {}
    for r in rows:
        key = r.key % (1 << 64)
        low, high = ends.get(r.owner, (key, key))
        ends[r.owner] = (min(low, key), max(high, key))
        assert r.chain == 1
    spans = [ends[o] for o in sorted(ends)]
    assert len(spans) == 4 and all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))


def test_most_frequent_fits_its_bound(spark):
    from topicscope.llm.common import most_frequent

    rows = spark.createDataFrame([(f"w{i}", 1 + i // 10) for i in range(500)], "w string, n long")
    found = [r.n for r in most_frequent(rows, "n", 100).collect()]
    assert 60 <= len(found) <= 100 and min(found) > 30
    assert most_frequent(rows, "n", 3).count() == 0 and most_frequent(rows.limit(0), "n", 3).count() == 0
