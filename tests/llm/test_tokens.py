import random
import zlib
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from trifold.llm import bpe, packing, token_counts, token_store
from trifold.scratch import new_path


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.vocabulary_path())
    return lambda text: t.encode(text or "", add_special_tokens=False).ids


PARTS = ["a", "the", " ", "  ", "\n", "\n\n", "\t", "'s", "'ll", "é", "１", "9", "12", "!", "<|endoftext|>", "日本", "😀", "_", "\x1c", "\r\n", "x"]


def test_word_memory_gives_the_library_ids(library, texts):
    random.seed(1)
    encoder = bpe.WordEncoder(bpe.vocabulary_path(), generation=50)
    for _ in range(60):
        some = ["".join(random.choices(PARTS, k=random.randint(0, 30))) for _ in range(20)]
        for got, text in zip(encoder.encode(some), some, strict=True):
            assert np.frombuffer(got, encoder.dtype).tolist() == library(text), text
    own = [t for _, t in texts]
    for got, text in zip(encoder.encode(own), own, strict=True):
        assert np.frombuffer(got, encoder.dtype).tolist() == library(text)


def test_cut():
    assert packing.cut(1, 4) == [(0, 1)]
    assert packing.cut(4, 4) == [(0, 4)]
    assert packing.cut(9, 4) == [(0, 1), (1, 4), (5, 4)]


@given(st.lists(st.integers(1, 99), max_size=80))
@settings(max_examples=50, deadline=None)
def test_best_fit_is_valid_and_within_its_bound(lengths):
    bins = packing.best_fit(np.array(lengths, dtype=np.int64), 100)
    filled = np.bincount(bins, weights=lengths) if lengths else np.zeros(0)
    assert (filled <= 100).all()
    assert len(filled) <= 11 / 9 * -(-sum(lengths) // 100) + 40 and (not lengths or len(filled) >= -(-sum(lengths) // 100))


def _check_packing(rows, capacity):
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


@pytest.mark.parametrize("group_items", [20_000, 25])
def test_packing_whole_table(spark, sf, texts, library, group_items):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    packed = packing.pack_documents(docs, bpe.vocabulary_path(), with_ids=True, group_items=group_items)
    rows = packed.collect()
    ids = {d: library(t) + [0] for d, t in texts}
    seen = defaultdict(int)
    for r in rows:
        own = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert np.frombuffer(r["ids"], "<u4").tolist() == own and r["ids_crc32"] == zlib.crc32(np.array(own, "<u4").tobytes())
        assert r["length"] == 2048 or r["piece"] == 0
        seen[r["doc_id"]] += r["length"]
    assert seen == {d: len(x) for d, x in ids.items()}
    used = _check_packing(rows, 2048)
    assert used <= 1.06 * -(-sum(seen.values()) // 2048) + 2
    if group_items == 25:
        assert packing.sequences(packed).filter("length <> octet_length(ids) / 4").count() == 0


def test_packing_odd_rows(spark, odd, nothing):
    rows = packing.pack_documents(odd, bpe.vocabulary_path()).collect()
    _check_packing(rows, 2048)
    assert sorted(r["length"] for r in rows if r["doc_id"] in (1, 2)) == [1, 1, 1]
    assert sum(r["doc_id"] is None for r in rows) == 1
    assert packing.pack_documents(nothing, bpe.vocabulary_path()).count() == 0


@given(st.lists(st.integers(0, 1 << 40), max_size=700), st.booleans())
@settings(max_examples=60, deadline=None)
def test_elias_fano_round_trip(values, dense):
    v = np.sort(np.array([x % 900 for x in values] if dense else values, dtype=np.uint64))
    e = token_store.EliasFano.from_bytes(token_store.EliasFano.encode(v).to_bytes())
    assert e.decode().tolist() == v.tolist()
    assert [e.select(i) for i in range(0, len(v), 7)] == v.tolist()[::7]
    for x in v.tolist()[::50]:
        assert e.rank(x) == int(np.searchsorted(v, x))
    if len(v) > 50 and not dense:
        assert len(e.low) + len(e.high) < 8 * len(v)


def test_store_round_trip(spark, sf, texts, library, tmp_path):
    path = f"file://{tmp_path}/store"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    token_store.write_store(docs, path, bpe.vocabulary_path(), segment_tokens=5_000)
    got = {r["doc_id"]: r for r in token_store.read_store(spark, path, with_ids=True).collect()}
    at = 0
    for d, text in sorted(texts):
        ids = np.array(library(text) + [0], dtype="<u4")
        r = got[d]
        assert (r["start"], r["n_tokens"], r["ids_crc32"], r["ids"]) == (at, len(ids), zlib.crc32(ids.tobytes()), ids.tobytes())
        at += len(ids)
    some = token_store.fetch(spark, path, [3, 77, 10**9])
    assert set(some) == {3, 77} and some[77].tolist() == library(dict(texts)[77]) + [0]


def test_store_odd_rows(spark, odd, nothing):
    rows = token_store.store_and_read(odd, bpe.vocabulary_path()).collect()
    assert len(rows) == 10 and sorted(r["n_tokens"] for r in rows if r["doc_id"] in (1, 2)) == [1, 1, 1]
    rows = sorted(rows, key=lambda r: r["start"])
    assert rows[0]["doc_id"] is None and all(a["start"] + a["n_tokens"] == b["start"] for a, b in zip(rows, rows[1:], strict=False))
    assert token_store.store_and_read(nothing, bpe.vocabulary_path()).count() == 0


def test_a_hot_doc_id_is_split_over_ranges_in_one_order(spark, library):
    rows = [(7, f"text number {k % 50}") for k in range(300)] + [(k, f"other {k}") for k in range(1, 13)] + [(None, f"none {k}") for k in range(100)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    found = {}
    for parts in (1, 6):
        path = new_path(spark, "test-store")
        token_store.write_store(docs, path, bpe.vocabulary_path(), segment_tokens=40, parts=parts)
        got = sorted(token_store.read_store(spark, path).collect(), key=lambda r: r["start"])
        found[parts] = [(r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in got]
        if parts == 6:
            assert spark.read.parquet(path).filter("first_doc = 7").select("part").distinct().count() > 1
    assert found[1] == found[6] and len(found[1]) == len(rows)
    assert sorted(c for d, _, _, c in found[6] if d == 7) == sorted(zlib.crc32(np.array(library(t) + [0], "<u4").tobytes()) for d, t in rows if d == 7)


def test_select_reads_stored_samples():
    e = token_store.EliasFano.encode(np.arange(0, 3_000_000, 3, dtype=np.uint64))
    back = token_store.EliasFano.from_bytes(e.to_bytes())
    assert len(back.sample) == -(-e.n // token_store.SAMPLE) and [back.select(i) for i in (0, 255, 256, 999_999)] == [0, 765, 768, 2_999_997]


@pytest.fixture(scope="module")
def unigram():
    from tokenizers import Tokenizer
    from tokenizers.models import Unigram
    from tokenizers.pre_tokenizers import Metaspace

    pieces = token_counts.pieces_of(token_counts.vocabulary_path())
    t = Tokenizer(Unigram(pieces, 0, False))
    t.pre_tokenizer = Metaspace(replacement=token_counts.MARK, prepend_scheme="always", split=True)
    return pieces, lambda text: len(t.encode(text or "", add_special_tokens=False).ids)


def test_counts_follow_the_library_unigram(unigram, texts):
    pieces, library_count = unigram
    own = token_counts.Counter(pieces)
    random.seed(2)
    parts = ["a", "the", " ", "  ", "\n", "é", "１", "9", "ing", "!", "日本", "😀", "_", "😀😀", " ▁x", "st", "tion"]
    for _ in range(1500):
        s = "".join(random.choices(parts, k=random.randint(0, 15)))
        assert own.text(s)[1] == library_count(s), s
    for _, t in texts:
        assert own.text(t)[1] == library_count(t)


def test_count_ties():
    """Equal scores: the path through the longer last piece is kept."""
    own = token_counts.Counter([("<unk>", 0.0), ("▁", -1.0), ("a", -1.0), ("b", -1.0), ("ab", -2.0), ("▁a", -2.0)])
    assert own.word("▁ab")[0] == -3.0
    from tokenizers import Tokenizer
    from tokenizers.models import Unigram

    t = Tokenizer(Unigram([("<unk>", 0.0), ("▁", -1.0), ("a", -1.0), ("b", -1.0), ("ab", -2.0), ("▁a", -2.0)], 0, False))
    for w in ("▁ab", "▁aab", "▁abab", "▁abcab", "▁ccab"):
        assert own.word(w)[1] == len(t.encode(w).ids), w


def test_counts_odd_rows(spark, odd, nothing, unigram):
    got = token_counts.token_counts(odd, token_counts.vocabulary_path()).collect()
    assert len(got) == 10 and all(r["n_tokens"] == 0 for r in got if r["doc_id"] in (1, 2))
    assert token_counts.token_counts(nothing, token_counts.vocabulary_path()).count() == 0


def test_long_words_keep_few_places(unigram, monkeypatch):
    pieces, library_count = unigram
    random.seed(4)
    words = ["".join(random.choices(["a", "th", "ing", "é", "日本", "😀", "9", "_", "tion"], k=random.randint(1, 60))) for _ in range(300)]
    own = token_counts.Counter(pieces)
    plain = [own.word(token_counts.MARK + w) for w in words]
    monkeypatch.setattr(token_counts, "LONG", 0)
    assert [token_counts.Counter(pieces).word(token_counts.MARK + w) for w in words] == plain
    assert own.text("x" * 50_000)[1] == library_count("x" * 50_000)
