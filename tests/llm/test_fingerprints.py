"""Closed syncmers against a plain version of the definition, and the edited-text query on odd inputs."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from semisort_engine.llm import syncmers

SCHEMA = "doc_id bigint, text string"


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def test_anchors_follow_the_definition(spark):
    rng = random.Random(1)
    words = [rng.choice("abcdefgh") + rng.choice("xyz") for _ in range(200)]
    df = frame(spark, [(1, " ".join(words))])
    pairs = spark.createDataFrame([(i, *words[i : i + 2]) for i in range(199)], "i int, a string, b string")
    s = [r.h for r in pairs.select("i", F.xxhash64("a", "b").alias("h")).orderBy("i").collect()]
    want = [i for i in range(len(s) - 3) if min(s[i : i + 4]) in (s[i], s[i + 3])]
    got = sorted(r.position for r in syncmers.anchors(df).collect())
    assert got == want
    assert 0.3 < len(got) / 196 < 0.7  # 2 of 4 places


def test_anchors_are_free_of_context(spark):
    passage = " ".join(f"w{i * 7919 % 101}" for i in range(60))
    df = frame(spark, [(1, "before one two " + passage), (2, passage + " after three four")])
    found = syncmers.positional_matches(syncmers.anchors(df.filter("doc_id = 1")), syncmers.anchors(df)).collect()
    assert [(r.query_id, r.doc_id, r["shift"]) for r in found] == [(1, 2, -3)]
    assert found[0].n_anchors >= 15


def brute(rows):
    rows = sorted(((i, t or "") for i, t in rows), key=lambda x: x[0])
    out = {}
    for k, (i, t) in enumerate(rows):
        nxt = rows[(k + 1) % len(rows)][1]
        q = len(t) // 4
        out[i] = t[: len(t) - q] + nxt[:q]
    return out


def test_edited_texts_and_odd_inputs(spark):
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choice(["lorem", "ipsum", "dolor", "sit", "amet", "über", "日本", "x𝄞y"]) + str(rng.randrange(50)) for _ in range(rng.randrange(1, 200)))) for i in range(300)]
    rows += [(1000, None), (1001, ""), (1002, "a"), (1003, rows[5][1]), (1004, rows[5][1]), (1005, "z" * 100_000), (1006, "   ")]
    rng.shuffle(rows)
    got = {r.doc_id: r for r in syncmers.edited_likeness(frame(spark, rows).withColumn("part", F.lit(1)).withColumn("next_text", F.lit("x"))).collect()}
    want = brute(rows)
    assert len(got) == len(rows)
    for i, t in rows:
        assert got[i].n_chars == len(t or "")
        assert got[i].edited_sha256 == hashlib.sha256(want[i].encode()).hexdigest()
        assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1
    assert got[1003].fingerprint == got[1004].fingerprint and got[1003].near_next == 1
    assert got[1000].fingerprint == got[1001].fingerprint == ""
    usual = [got[i] for i, t in rows if t and len(t) > 200 and i < 1000]
    assert sum(r.near_edited for r in usual) / len(usual) > 0.5
    assert sum(r.near_next for r in usual) / len(usual) < 0.1


@pytest.mark.parametrize("rows", [[], [(1, "only one here")], [(None, "no id"), (3, "three")], [(2, "same"), (2, "same"), (2, "other")]])
def test_small_tables(spark, rows):
    got = syncmers.edited_likeness(frame(spark, rows)).collect()
    assert len(got) == len(rows)


def hashes(spark, runs):
    """xxhash64 as the engine has it, of rows of columns."""
    runs = [tuple(r) for r in runs]
    if not runs:
        return []
    cols = [f"c{i}" for i in range(len(runs[0]))]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(runs)], ["i", *cols]).coalesce(1)
    return [r.h for r in df.select("i", F.xxhash64(*cols).alias("h")).orderBy("i").collect()]


def plain_kmers(spark, smers):
    n = syncmers.INNER
    kept = [smers[i : i + n] for i in range(len(smers) - n + 1) if min(smers[i : i + n]) in (smers[i], smers[i + n - 1])]
    return hashes(spark, kept)


def plain_char_kmers(spark, text):
    if not text:
        return []
    grams = [text[i : i + 3] for i in range(max(1, len(text) - 2))]
    return plain_kmers(spark, hashes(spark, [(bytearray(g.encode("utf-32-be")),) for g in grams]))


def plain_sketch(spark, found, text):
    if not found and text:
        found = hashes(spark, [(text,)])
    return sorted({(h & (1 << 64) - 1) >> 32 for h in found})[: syncmers.SKETCH]


def plain_sketches(spark, text):
    """(words, code points or None)"""
    words = text.split()
    pairs = hashes(spark, [(words[i], words[i + 1]) for i in range(len(words) - 1)])
    found = plain_kmers(spark, pairs) + [h for w in words if len(w) >= syncmers.LONG for h in plain_char_kmers(spark, w)]
    by_words = plain_sketch(spark, found, text)
    return by_words, plain_sketch(spark, plain_char_kmers(spark, text), text) if len(by_words) < syncmers.SKETCH else None


def plain_likeness(a, b):
    (aw, ac), (bw, bc) = a, b
    if not aw and not bw:
        return 1.0
    x, y = (ac, bc) if ac is not None and bc is not None else (aw, bw)
    low = sorted({*x, *y})[: syncmers.SKETCH]
    return len(set(low) & set(x) & set(y)) / len(low)


def test_fingerprints_and_likeness_equal_a_plain_version(spark):
    rng = random.Random(8)
    word = lambda n: "".join(rng.choice("abcdefghijklmnop日本語") for _ in range(n))
    texts = [" ".join(word(5) for _ in range(n)) for n in (3, 40, 130, 150, 600)] + [word(511), word(513), word(4000), f"{word(30)} {word(4)} {word(23)}", "ab", "", " ".join([word(24)] * 3)]
    rows = list(enumerate(texts))
    got = {r.doc_id: r for r in syncmers.edited_likeness(frame(spark, rows)).collect()}
    edited = brute(rows)
    for i, t in rows:
        own, other, nxt = (plain_sketches(spark, x) for x in (t, edited[i], texts[(i + 1) % len(texts)]))
        join = lambda x: "".join(f"{h:08x}" for h in x)
        assert got[i].fingerprint == (f"w{join(own[0])}c{join(own[1] or [])}" if t else "")
        assert got[i].near_edited == pytest.approx(plain_likeness(own, other))
        assert got[i].near_next == pytest.approx(plain_likeness(own, nxt))


@pytest.mark.parametrize("n", [512, 513, 60_000])
def test_texts_without_blanks_of_any_length(spark, n):
    rng = random.Random(n)
    rows = [(i, "".join(rng.choice("abcdefghijklmnop") for _ in range(n))) for i in range(2)] + [(2, " ".join("w" + str(rng.randrange(10**6)) for _ in range(n // 4)))]
    got = {r.doc_id: r for r in syncmers.edited_likeness(frame(spark, rows)).collect()}
    assert got[0].near_edited > 0.35 and got[1].near_edited > 0.25 and max(r.near_next for r in got.values()) < 0.2


def test_the_first_row_follows_the_last(spark):
    rows = [(None, "first of all, as nulls are"), (3, "three"), (5, "x" * 8)]
    got = {r.doc_id: r for r in syncmers.edited_likeness(frame(spark, rows)).collect()}
    assert got[5].edited_sha256 == hashlib.sha256(b"xxxxxxfi").hexdigest()
