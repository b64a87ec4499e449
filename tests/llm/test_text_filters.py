"""Language, licences, leaks, URL lists and main text, on fixtures whose answers are known."""

import random

import pytest
from pyspark.sql import functions as F

from semisort_engine.llm import decontamination, html_text, language, licences, url_filters
from semisort_engine.llm.common import table


def test_language_is_learnt(spark, medium):
    docs = table(spark, medium, "documents")
    found = language.predictions(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out")
    n, right = found.count(), found.filter("lang = lang_pred").count()
    assert n > 200 and right / n > 0.98
    kept = language.accepted(docs)
    assert kept.columns == docs.columns and kept.count() >= 0.99 * docs.count()


@pytest.mark.parametrize("unlearned", ["de", "en", "es", "fr"])
def test_unlearned_languages_are_rejected(spark, medium, unlearned):
    docs = table(spark, medium, "documents")
    model = language.train(docs.filter(F.col("lang") != unlearned))
    found = language.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").filter(language.held_out())
    strange, known = found.filter(F.col("lang") == unlearned), found.filter(F.col("lang") != unlearned)
    assert strange.filter("rejected").count() >= 0.8 * strange.count() > 0
    assert known.filter("not rejected").count() >= 0.98 * known.count()


def test_language_threshold_needs_no_third_language():
    model = language.fit([("abc def " * 20, "a"), ("xyz uvw " * 20, "b")] * 15)
    assert not language.scores_of_unlearned([("abc", "a"), ("xyz", "b")], ["a", "b"], 0)
    assert 0 < model.reject_below <= 1 and not model.predict("abc def " * 20)[2]
    assert language.fit([("abc def " * 20, "a")] * 30).predict("abc def")[2] is False


def test_language_odd_rows(spark):
    schema = "doc_id bigint, text string, lang string, lang_pred string"
    rows = [(1, "hello there my friend", "en", "x"), (3, "bonjour mon ami cher", "fr", "x"), (8, None, "en", "x"), (9, "12 3!", "fr", "x"), (10, "ami", None, "x"), (None, "hello", None, "x"), (11, "hello " * 100_000, None, "x")]
    got = {r.doc_id: r for r in language.predictions(spark.createDataFrame(rows, schema)).collect()}
    assert len(got) == len(rows)
    assert got[8].lang_pred == got[9].lang_pred == "und" and got[9].score == 0 and got[8].rejected
    assert all(r.lang_pred in ("en", "fr", "und") and 0 <= r.score <= 1 for r in got.values())
    none = language.predictions(spark.createDataFrame([(1, "text", None, "x")], schema)).collect()
    assert none[0].lang_pred == "und"
    assert language.predictions(spark.createDataFrame([], schema)).count() == 0


def test_long_texts_are_scored_whole():
    model = language.fit([("abc def " * 20, "a"), ("xyz uvw " * 20, "b")] * 15)
    old = language.PIECE
    text = "abc def xyz " * 3000
    whole = model.logits(text)
    try:
        language.PIECE = 1000
        assert abs(model.logits(text) - whole).max() < 1e-4
    finally:
        language.PIECE = old


def test_licences(spark):
    prose = "erly that inreth anen the of heing by orreth and ndble the enth under version work"
    rows = [
        (1, f"{prose}\nReleased under the MIT License.\n{prose}"),
        (2, "This work is licensed under the GNU General Public License, version 3."),
        (3, "Licensed under CC BY-NC 4.0."),
        (4, f"{prose}\nLicensed under the Apache License, Version 2.0."),
        (5, prose),
        (6, "You need a driving license before you may drive a car."),
        (7, None),
        (8, ""),
        (9, prose * 2000),
        (2, "Released under the MIT License."),
    ] + [(100 + i, " ".join(random.Random(i).choices(prose.split(), k=60))) for i in range(150)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("line", F.lit(9)).withColumn("family", F.lit("x"))
    got = sorted((r.doc_id, r.line, r.family) for r in licences.licence_lines(df).collect() if r.confirmed)
    assert got == [(1, 1, "mit"), (2, 0, "gpl"), (2, 0, "mit"), (3, 0, "cc-by-nc"), (4, 1, "apache-2.0")]
    assert licences.licence_lines(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0


def test_wrapped_licences(spark):
    rng = random.Random(8)
    prose = [" ".join(words(rng, 60)) for _ in range(150)]
    gpl = next(t for t in licences.TEMPLATES["gpl"] if t.startswith("This program is free software")).split()
    mit = next(t for t in licences.TEMPLATES["mit"] if t.startswith("Permission is hereby granted")).split()
    wrap = lambda w: "\n".join(" * " + " ".join(w[i : i + 7]) for i in range(0, len(w), 7))
    rows = [(1, f"{prose[0]}\n\n{wrap(gpl)}\n\n{prose[1]}"), (2, wrap(mit)), (3, f"{prose[2]}\n{prose[3]}\n\nReleased under the MIT License.")]
    df = spark.createDataFrame(rows + [(100 + i, t) for i, t in enumerate(prose)], "doc_id bigint, text string")
    got = sorted((r.doc_id, r.line, r.family) for r in licences.licence_lines(df).collect() if r.confirmed)
    assert got == [(1, 2, "gpl"), (2, 0, "mit"), (3, 3, "mit")]


def words(rng, n):
    return ["".join(rng.choice("abcdefghijk") for _ in range(5)) for _ in range(n)]


def plain_leaks(docs, items):
    def shingles(t):
        w = "".join(c if c.isalnum() else " " for c in (t or "").lower()).split()
        return w, {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    out = set()
    for i, t in docs:
        words_, d = shingles(t)
        for j, x in items:
            w, s = shingles(x)
            if (s and len(s & d) >= 0.8 * len(s)) or (0 < len(w) < 5 and any(words_[k : k + len(w)] == w for k in range(len(words_)))):
                out.add((i, j))
    return out


def test_leaks_equal_brute_force(spark):
    rng = random.Random(6)
    items = [(j, " ".join(words(rng, rng.randrange(5, 70)))) for j in range(60)] + [(100, None), (101, "two words"), (102, "")]
    docs = []
    for i in range(300):
        w = words(rng, rng.randrange(0, 400))
        if i % 3 == 0:
            x = items[rng.randrange(60)][1].split()
            if i % 2:
                x[rng.randrange(len(x))] = "changed"
            at = rng.randrange(len(w) + 1)
            w[at:at] = [v.upper() if i % 5 == 0 else v for v in x]
        docs.append((i, " ".join(w)))
    long = words(rng, 30_000)
    long[20_000:20_000] = items[7][1].split()
    docs += [(1000, " ".join(long)), (1001, None), (1002, ""), (1003, "Two, words!"), (1004, items[3][1]), (1004, items[4][1])]
    d = spark.createDataFrame(docs, "doc_id bigint, text string").withColumn("row", F.lit(1)).withColumn("hits", F.lit(1))
    b = spark.createDataFrame(items, "item_id bigint, text string").withColumn("set", F.lit(1))
    want = plain_leaks(docs, items)
    assert {(r.doc_id, r.item_id) for r in decontamination.leaks(d, b).collect()} == want
    assert {(r.doc_id, r.item_id) for r in decontamination.leaks(d, b, items_at_once=25).collect()} == want
    kept = decontamination.clean(d, b)
    assert kept.columns == d.columns
    assert sorted((r.doc_id, r.text or "") for r in kept.collect()) == sorted((i, t or "") for i, t in docs if not plain_leaks([(i, t)], items))
    assert decontamination.leaks(d.limit(0), b).count() == decontamination.leaks(d, b.limit(0)).count() == 0


@pytest.mark.parametrize("n", [1, 2, 3, 4, 5, 6])
def test_short_items_inside_texts(spark, n):
    """Items around the width of a shingle, inside a text, as the whole of one, and with a word changed."""
    rng = random.Random(n)
    w, around = words(rng, n), words(rng, 14)
    docs = [(1, " ".join([*around[:7], *w, *around[7:]])), (2, " ".join(w).upper()), (3, " ".join([*around[:5], *w[:-1], "other", *around[5:]])), (4, " ".join(around)), (5, " ".join(reversed(w + around)))]
    items = [(7, " ".join(w)), (8, " ".join(words(rng, 30)))]
    d, b = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r.doc_id, r.item_id) for r in decontamination.leaks(d, b).collect()}
    assert got == plain_leaks(docs, items) and {(1, 7), (2, 7)} <= got


def test_clean_drops_rows_and_not_ids(spark):
    rng = random.Random(5)
    item, a, b = (" ".join(words(rng, 40)) for _ in range(3))
    rows = [(3, a), (3, f"{a} {item}"), (None, f"{b} {item}"), (None, b), (4, None), (5, ""), (3, a)]
    got = decontamination.clean(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame([(1, item)], "item_id bigint, text string"))
    assert sorted(map(str, map(tuple, got.collect()))) == sorted(map(str, [(3, a), (3, a), (None, b), (4, None), (5, "")]))


def test_repeated_rows_are_separate_notices(spark):
    rng = random.Random(4)
    prose = [(100 + i, " ".join(words(rng, 50))) for i in range(120)]
    df = spark.createDataFrame([(1, "Released under the MIT License.")] * 3 + prose, "doc_id bigint, text string")
    for frame in (df, df.repartition(3)):
        got = [r for r in licences.licence_lines(frame).collect() if r.confirmed]
        assert len(got) == 3 and len({r.chance for r in got}) == 1


def test_language_sample_is_bounded(spark):
    rows = [(None, "hello there " + str(i % 3), "en") for i in range(3000)] + [(None, f"bonjour {i}", "fr") for i in range(3000)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    seen, real = [], language.fit
    try:
        language.fit = lambda rows, seed=0: seen.append(len(rows)) or real(rows, seed)
        language.train(df)
    finally:
        language.fit = real
    assert 300 < seen[0] <= language.PER_LANGUAGE + 3


def test_url_lists(spark):
    log = spark.createDataFrame(
        [("2024-01-05", "add", "host", "Bad.com", "x"), ("2024-02-01", "remove", "host", "bad.com", "x"), ("2024-03-01", "add", "host", "bad.com", "x"), ("2024-03-01", "add", "host", "bad.com", "x"),
         ("2024-01-01", "add", "path", "ok.org/ads", "y"), (None, "add", "host", "zzz.com", "y"), ("2024-04-01", "add", "host", "q.com", "x"), ("2024-04-01", "remove", "host", "q.com", "x")],
        "day string, action string, kind string, pattern string, category string",
    ).withColumn("day", F.to_date("day"))
    rows = [
        (1, "http://bad.com/a", "2024-01-04", ""), (2, "http://bad.com/a", "2024-01-05", "x"), (3, "https://www.BAD.com:8080/", "2024-01-31", "x"), (4, "http://bad.com", "2024-02-01", ""),
        (5, "http://bad.com./b?q#f", "2024-12-31", "x"), (6, "http://notbad.com/", "2024-06-01", ""), (7, "http://a.ok.org/ads/1.html", "2024-06-01", "y"), (8, "http://ok.org/adsx", "2024-06-01", ""),
        (9, None, "2024-06-01", ""), (10, "not a url", "2024-06-01", ""), (11, "http://user@bad.com/", None, ""), (12, "http://q.com", "2024-05-01", ""), (2, "http://bad.com/a", "2024-01-05", "x"),
    ]
    df = spark.createDataFrame(rows, "page_id bigint, url string, fetched string, category string").withColumn("fetched", F.to_date("fetched"))
    got = {(r.page_id, r.url): (r.categories, r.blocked) for r in url_filters.evaluate(df, log).collect()}
    assert got == {(i, u): (c, bool(c)) for i, u, _, c in rows}
    assert {r.categories for r in url_filters.evaluate(df, log.limit(0)).collect()} == {""}
    assert url_filters.evaluate(df.limit(0), log).count() == 0


def test_url_lists_of_any_depth_and_repeated_captures(spark):
    log = spark.createDataFrame([("2024-01-01", "add", "path", "a.org/1/2/3/4/5", "x")], "day string, action string, kind string, pattern string, category string").withColumn("day", F.to_date("day"))
    rows = [(1, "http://a.org/1/2/3/4/5/6", "x"), (2, "http://a.org/1/2/3/4", ""), (1, "http://a.org/1/2/3/4/5/6", "x"), (None, "http://www.a.org/1/2/3/4/5", "x"), (3, None, ""), (3, None, "")]
    df = spark.createDataFrame([(i, u) for i, u, _ in rows], "page_id bigint, url string").withColumn("fetched", F.to_date(F.lit("2024-05-01")))
    got = [(r.page_id, r.url, r.categories) for r in url_filters.evaluate(df, log).collect()]
    assert sorted(got, key=str) == sorted(rows, key=str)


ARTICLE = "<p>Some long paragraph of text, with &amp; and &eacute;, that goes on for quite a while.</p>"


@pytest.mark.parametrize(
    ("html", "want"),
    [
        (None, ""),
        ("", ""),
        ("plain words  only", "plain words only"),
        (f"<body><nav><a href=x>Menu</a></nav><article><h1>T</h1>{ARTICLE}<p>Sh.</p></article><footer>foot</footer>", "T Some long paragraph of text, with & and é, that goes on for quite a while. Sh."),
        (f"<div class='comments'><p>What a long and thoughtful reader comment this is, really.</p></div><article>{ARTICLE}</article>", "Some long paragraph of text, with & and é, that goes on for quite a while."),
        (f"<article>{ARTICLE}<form><label>Mail</label><input></form><div class='ad'>Buy</div><aside>More</aside></article>", "Some long paragraph of text, with & and é, that goes on for quite a while."),
        (f"<div id='cookie-notice'>We use cookies</div><main>{ARTICLE}<script>var a='</p>'</script><style>p{{}}</style></main>", "Some long paragraph of text, with & and é, that goes on for quite a while."),
        ("<article><p><b>One two.<br><p>Three  four", "One two. Three four"),
        (f"<div>{ARTICLE}{ARTICLE}</div>", " ".join(["Some long paragraph of text, with & and é, that goes on for quite a while."] * 2)),
        ("</div></p>broken <b>mark</i>up", "broken markup"),
    ],
)
def test_main_text(html, want):
    assert html_text.main_text(html) == want


def test_main_text_follows_the_ratios():
    """Content beside a marked article stays, and a marked container of short linked lines goes."""
    long = "A long paragraph that goes on and on, so that its ratio of text to tags is a high one. " * 3
    links = "<article>" + "<p><a href=x><b>Go</b></a></p>" * 12 + "</article>"
    paragraphs = f"<p>{long}</p>" * 8
    assert html_text.main_text(f"<div>{paragraphs}</div>{links}") == " ".join([long.strip()] * 8)
    beside = f"<article><p>{long * 9}</p></article><div><p>{long}</p></div>"
    assert html_text.main_text(beside).endswith(long.strip() * 1) and len(html_text.main_text(beside)) > 9 * len(long)
    small = f"<article><p>{long * 9}</p></article><article><p>{long * 2}</p></article>"
    assert len(html_text.main_text(small)) > 10 * len(long)


def test_main_text_of_given_pages(spark, medium):
    import html as h
    import re

    for r in html_text.extract(table(spark, medium, "pages")).join(table(spark, medium, "pages").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*?)(</article>|$)", r.html, re.S)[1]
        plain = re.sub(r"\s+", " ", h.unescape(re.sub(r"<(?!/?b>)[^>]+>", " ", inner).replace("<b>", "").replace("</b>", ""))).strip()
        assert r.text == plain and r.n_chars == len(plain)
