"""Sharding against the exact least capacity; packing and token files against the tokenizer itself."""

import random
import zlib

import numpy as np
from semisort_engine import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from semisort_engine.llm import packing, sharding, token_files
from semisort_engine.llm.tokens import Encoder

SCHEMA = "doc_id bigint, text string"
ODD = ["", " ", "a  b", "a   b c", "x\n\ny  z", "a <|endoftext|> b", "it's we're I'LL  don't", "tab\tx y z", "日本語 テスト。", "a\x1cb c", "İstanbul ΣΑΣ ς", "a\r\nb", " lead and trail "]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 50), min_size=1, max_size=40), st.integers(1, 6))
def test_smallest_capacity(sizes, shards):
    capacity = sharding.smallest_capacity(sizes, shards)
    assert sharding.greedy_cuts(sizes, capacity, shards) is not None
    assert capacity == max(max(sizes), -(-sum(sizes) // shards)) or sharding.greedy_cuts(sizes, capacity - 1, shards) is None


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(1, 50), min_size=1, max_size=60), st.integers(1, 8))
def test_even_cuts_keep_the_capacity(sizes, shards):
    capacity = sharding.smallest_capacity(sizes, shards)
    cuts = sharding.even_cuts(sizes, capacity, shards)
    assert len(cuts) == shards - 1 and cuts == sorted(cuts)
    parts = [sum(sizes[a:b]) for a, b in zip([0, *cuts], [*cuts, len(sizes)])]
    assert sum(parts) == sum(sizes) and max(parts) <= capacity


def test_shards_are_even():
    rng = random.Random(5)
    sizes = [rng.randrange(50, 5000) for _ in range(4000)]
    capacity = sharding.smallest_capacity(sizes, 16)
    cuts = sharding.even_cuts(sizes, capacity, 16)
    parts = [sum(sizes[a:b]) for a, b in zip([0, *cuts], [*cuts, len(sizes)])]
    assert min(parts) > 0.98 * sum(sizes) / 16


def texts(n=400):
    rng = random.Random(9)
    out = [" ".join(rng.choice(["the", "and", "über", "ñandú", "x1"]) for _ in range(rng.randrange(0, 300))) for _ in range(n)]
    return [*out, None, "", *([out[3]] * 30), "long " * 20_000, *ODD]


@pytest.mark.parametrize("digits", [1, 2, 4])
def test_shards(spark, digits):
    rows = list(enumerate(texts()))
    old, sharding.CELL_DIGITS = sharding.CELL_DIGITS, digits
    try:
        got = sharding.shard_documents(spark.createDataFrame(rows, SCHEMA).withColumn("shard", F.lit("x"))).collect()
    finally:
        sharding.CELL_DIGITS = old
    assert len(got) == len(rows)
    text = dict(rows)
    where, total = {}, {}
    for r in got:
        raw = (text[r.doc_id] or "").encode()
        assert (r["size"], r.text_crc32, r.law, r.grown_shard) == (len(raw) + 1, zlib.crc32(raw), "bytes", None)
        assert where.setdefault(raw, r.shard) == r.shard
        total[r.shard] = total.get(r.shard, 0) + r["size"]
    for s in total:
        assert sorted(r.slot for r in got if r.shard == s) == list(range(sum(r.shard == s for r in got)))
    import hashlib

    groups = {}
    for _, t in rows:
        raw = (t or "").encode()
        k = hashlib.md5(raw).hexdigest()
        groups[k] = groups.get(k, 0) + len(raw) + 1
    own, left = [], sum(groups.values())
    for k in sorted(groups, key=groups.get, reverse=True):
        if groups[k] * (16 - len(own)) <= left:
            break
        own.append(k)
        left -= groups[k]
    assert own  # one group is larger than an even share
    even = sharding.smallest_capacity([groups[k] for k in sorted(groups) if k not in own], 16 - len(own))
    assert sorted(total.values())[-len(own) :] == sorted(groups[k] for k in own)
    assert sorted(total.values())[-len(own) - 1] == even < 1.2 * left / (16 - len(own))


def test_shards_of_small_tables(spark):
    assert sharding.shard_documents(spark.createDataFrame([], SCHEMA)).count() == 0
    got = sharding.shard_documents(spark.createDataFrame([(1, "a"), (1, "a"), (None, None)], SCHEMA)).collect()
    assert len(got) == 3


@pytest.mark.parametrize("file", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_cached_encoding_equals_the_library(file):
    path = _tokenizer_assets.path(file)
    library, ours = Tokenizer.from_file(path), Encoder(path)
    all_texts = [t or "" for t in texts(50)]
    want = [np.array(library.encode(t, add_special_tokens=False).ids, "<u4").tobytes() for t in all_texts]
    assert ours.many(all_texts) == want
    assert ours.many(all_texts) == want  # from the cache


@settings(max_examples=80, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("ab A1'.,<|>\n\t é日\x1c ")), max_size=40))
def test_cuts_are_safe(text):
    for file in ("byte_bpe_50k.json", "word_bpe_49k.json"):
        ours = _encoder(file)
        assert ours.many([text])[0] == ours.library(text)


_kept = {}


def _encoder(file):
    return _kept.setdefault(file, Encoder(_tokenizer_assets.path(file)))


@pytest.mark.parametrize("parts", [1, 7])
def test_packing_is_a_partition_of_all_tokens(spark, parts):
    rows = list(enumerate(texts()))
    got = packing.pack(spark.createDataFrame(rows, SCHEMA).repartition(parts)).collect()
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by_doc, by_seq = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    for i, t in rows:
        pieces = sorted(by_doc[i], key=lambda r: r.start)
        ids = b"".join(bytes(r.ids) for r in pieces)
        want = [*library.encode(t or "", add_special_tokens=False).ids, 0]
        assert ids == np.array(want, "<u4").tobytes()
        assert [r.start for r in pieces] == [sum(p.length for p in pieces[:k]) for k in range(len(pieces))]
        assert {r.doc_tokens for r in pieces} == {len(want)}
    padding = total = 0
    for pieces in by_seq.values():
        pieces.sort(key=lambda r: r.offset)
        assert [r.offset for r in pieces] == [sum(p.length for p in pieces[:k]) for k in range(len(pieces))]
        used = sum(r.length for r in pieces)
        assert 0 < used <= packing.LENGTH
        total += used
        padding += 0 if packing.is_full(used, packing.LENGTH) else packing.LENGTH - used
    assert padding <= 0.002 * total


def test_packing_small_tables(spark):
    assert packing.pack(spark.createDataFrame([], SCHEMA)).count() == 0
    got = packing.packed_pieces(spark.createDataFrame([(None, None), (2, ""), (2, "")], SCHEMA)).collect()
    assert sorted((r.doc_id is None, r.length, r.doc_tokens) for r in got) == [(False, 1, 1), (False, 1, 1), (True, 1, 1)]


def test_token_files_round_trip(spark):
    rows = [(5 * i, t) for i, t in enumerate(texts())]
    random.Random(1).shuffle(rows)
    got = {r.doc_id: r for r in token_files.round_trip(spark.createDataFrame(rows, SCHEMA).withColumn("start", F.lit(0))).collect()}
    library, before = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), 0
    assert len(got) == len(rows)
    for i, t in sorted(rows):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        r = got[i]
        assert (r.start, r.n_tokens, r.ids_crc32) == (before, len(ids), zlib.crc32(ids.tobytes()))
        before += len(ids)


def test_token_files_of_small_tables(spark):
    assert token_files.round_trip(spark.createDataFrame([], SCHEMA)).count() == 0
    got = token_files.round_trip(spark.createDataFrame([(None, "x"), (4, None), (4, "y")], SCHEMA)).collect()
    assert sorted(r.doc_id is None for r in got) == [False, False, True]
    assert [r.start for r in got if r.doc_id is None] == [0]
