"""SimHash components against all pairs, the pigeonhole plan, and components against union-find."""

import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from semisort_engine.llm import simhash
from semisort_engine.llm.components import connected_components

SCHEMA = "doc_id bigint, text string"


def plain_fp(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    runs = [b" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    ones = [0] * 64
    for r in runs:
        h = xxhash.xxh64_intdigest(r, 42)
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(runs))


def union_find(n, links):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return [root(i) for i in range(n)]


def texts(seed=3):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randrange(1, 6)))
    base = [" ".join(word() for _ in range(rng.randrange(1, 150))) for _ in range(60)]
    out = list(base)
    for t in base[:30]:
        w = t.split()
        for _ in range(4):
            v = list(w)
            for _ in range(rng.randrange(0, 3)):
                v[rng.randrange(len(v))] = word()
            out.append(" ".join(v))
    return out + [None, "", "  \t", "one", "ONE", "x" * 50_000, base[0], base[0].upper()]


def test_components_equal_all_pairs(spark):
    rows = list(enumerate(texts()))
    random.Random(1).shuffle(rows)
    rows = [(10 * i + 3, t) for i, (_, t) in enumerate(rows)]
    fps = [plain_fp(t) for _, t in rows]
    links = [(i, j) for i in range(len(rows)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4]
    roots = union_find(len(rows), links)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.components(spark.createDataFrame(rows, SCHEMA).withColumn("fp", F.lit(1))).collect()}
    assert got == {rows[i][0]: (f"{fps[i]:016x}", rows[roots[i]][0]) for i in range(len(rows))}


@pytest.mark.parametrize("rows", [[], [(1, "a b c d")], [(None, "a b c d"), (5, "a b c d")], [(7, "q"), (7, "q")]])
def test_small_tables(spark, rows):
    got = simhash.components(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(got) == len(rows)
    assert all(r.component_id in (None, *[i for i, _ in rows]) for r in got)


def test_dense_group_of_near_fingerprints(spark):
    """A chain and a ball, in which every bucket is full of links; and large buckets dealt out in blocks."""
    rng = np.random.default_rng(5)
    center = int(rng.integers(0, 1 << 62))
    near = {center ^ (1 << int(a)) ^ (1 << int(b)) for a, b in rng.integers(0, 64, (300, 2))}
    far = {int(x) for x in rng.integers(-(1 << 63), (1 << 63) - 1, 300)}
    fps = sorted({x - (1 << 64) if x >= 1 << 63 else x for x in near | far})
    u = [x & ((1 << 64) - 1) for x in fps]
    want = union_find(len(u), [(i, j) for i in range(len(u)) for j in range(i) if (u[i] ^ u[j]).bit_count() <= 4])
    df = spark.createDataFrame([(x,) for x in fps], "fp bigint")
    for limit in (200_000, 50):
        old, simhash.BUCKET_ROWS = simhash.BUCKET_ROWS, limit
        try:
            links = simhash.links(df, 4)
            got = {r.node: r.root for r in connected_components(links).collect()}
        finally:
            simhash.BUCKET_ROWS = old
        groups = lambda roots: sorted(sorted(g) for g in _groups(roots).values() if len(g) > 1)
        assert groups({fps[i]: r for i, r in enumerate(want)}) == groups(got)


def _groups(roots):
    out = {}
    for k, v in roots.items():
        out.setdefault(v, []).append(k)
    return out


def test_allocation_is_the_cheapest_split():
    rng = random.Random(1)
    from itertools import product

    for _ in range(20):
        costs = [[0.0, *sorted(rng.random() * 10 for _ in range(4))] for _ in range(3)]
        cost, split = simhash.allocate(costs, 5)
        best = min(sum(costs[i][u] for i, u in enumerate(s)) for s in product(range(5), repeat=3) if sum(s) == 5)
        assert sum(split) == 5 and abs(cost - best) < 1e-9


def test_pigeonhole_holds():
    """Whatever the split of units, two values within tau agree enough on some partition."""
    rng = random.Random(2)
    groups = [list(range(i, 64, 5)) for i in range(5)]
    for _ in range(300):
        units = [0] * 5
        for _ in range(5):
            units[rng.randrange(5)] += 1
        flips = set(rng.sample(range(64), 4))
        assert any(u and len(flips & set(g)) <= u - 1 for g, u in zip(groups, units))


def test_components_of_random_links(spark):
    rng = random.Random(7)
    links = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(0, i) for i in range(50, 90)]
    roots = union_find(200, links)
    seen = {x for a, b in links if a != b for x in (a, b)}
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    assert got == {i: roots[i] for i in seen}


def test_keep_first_keeps_clean_and_drops_copies(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    clean = [" ".join(word() for _ in range(150)) for _ in range(40)]
    rows = [(i, t, "en") for i, t in enumerate(clean)]
    near = []
    for i in range(10):
        w = clean[i].split()
        w[70] = word()
        near.append((100 + i, " ".join(w), "en"))
    exact = [(200 + i, clean[20], "en") for i in range(15)]
    df = spark.createDataFrame(rows + near + exact + [(0, clean[0], "en"), (None, clean[39], "en")], "doc_id bigint, text string, lang string")
    kept = simhash.keep_first(df)
    assert kept.columns == df.columns
    ids = [r.doc_id for r in kept.collect()]
    assert sorted(i for i in ids if i is not None and i < 100) == list(range(40))
    assert not [i for i in ids if i is not None and i >= 100]


def test_keep_first_links_by_the_jaccard_of_whole_sets(spark):
    """Against all pairs: texts of 5 to 10 words and of 200, alike by 0.5 to 1."""
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    rows = []
    for length in (5, 6, 7, 8, 9, 10, 14):
        for _ in range(6):
            w = [word() for _ in range(length)]
            rows += [" ".join(w), " ".join([*w, word()]), " ".join([*w[:-1], word()])]
    for _ in range(60):
        w = [word() for _ in range(204)]
        for likeness in (0.5, 0.7, 0.78, 0.8, 0.81, 0.85, 0.9):
            # A tail of x new words leaves 200 - x of 200 shingles.
            x = int(200 * (1 - likeness) / (1 + likeness))
            rows.append(" ".join([*w[: 204 - x], *[word() for _ in range(x)]]))
    rng.shuffle(rows)
    sets = [frozenset(simhash.shingle_hashes(t, 5).tolist()) for t in rows]
    holders = {}
    for i, s in enumerate(sets):
        for x in s:
            holders.setdefault(x, []).append(i)
    pairs = {(i, j) for h in holders.values() for i in h for j in h if i < j}
    roots = union_find(len(rows), [(i, j) for i, j in pairs if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])])
    got = simhash.keep_first(spark.createDataFrame(list(enumerate(rows)), "doc_id bigint, text string"))
    assert sorted(r.doc_id for r in got.collect()) == sorted(set(roots))


def test_keep_first_tells_rows_apart_by_id_and_text(spark):
    """Texts that share an id are all kept; copies without an id go."""
    rng = random.Random(12)
    text = lambda: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(60))
    a, b, c, d = (text() for _ in range(4))
    shared = [(7, text(), "en") for _ in range(30)]
    rows = [*shared, (1, a, "en"), (7, a, "en"), (None, b, "en"), (None, b, "fr"), (9, c, "fr"), (9, c, "en"), (9, c, "en"), (9, d, "en"), (None, d, "en"), (3, None, "en"), (4, "", "en")]
    got = simhash.keep_first(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).collect()
    want = [*shared, (1, a, "en"), (None, b, "en"), (9, c, "en"), (9, d, "en"), (3, None, "en")]
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))


def test_fingerprints_alone_find_candidates(spark):
    """Without a band, near copies still meet by their fingerprints, and each link is tested on the whole sets."""
    from functools import partial

    from semisort_engine.llm import shingle_sets
    from semisort_engine.llm.common import settled, text_rows

    rng = random.Random(21)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    clean = [[word() for _ in range(204)] for _ in range(30)]
    # A new word near the end leaves over 0.95 alike; a tail of 40 leaves 0.67, within the bits of some pairs.
    rows = [" ".join(w) for w in clean] + [" ".join([*w[:200], word(), *w[201:]]) for w in clean] + [" ".join([*w[:164], *[word() for _ in range(40)]]) for w in clean]
    hashes = partial(simhash.shingle_hashes, k=5)
    texts_ = text_rows(spark.createDataFrame([*enumerate(rows), (900, "")], "doc_id bigint, text string")).withColumn("th", F.xxhash64("text"))
    found = settled(shingle_sets.sketches(texts_, hashes, simhash.both_words).withColumn("bands", F.array().cast("array<bigint>")))
    roots = {r.node: r.root for r in shingle_sets.components(texts_, found, hashes, simhash.candidate_links).collect()}
    node = {r.doc_id: r.node for r in found.collect()}
    assert all(roots[node[i]] == roots[node[30 + i]] for i in range(30))
    assert len({roots[node[i]] for i in range(30)}) == 30 and not {node[60 + i] for i in range(30)} & set(roots)
