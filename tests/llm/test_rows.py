"""Rows that share ids or texts are judged, kept and counted one by one."""

from __future__ import annotations

from collections import Counter

from kcds.llm import bag_minhash, exact_dedup, fair_mix, host_extract, pii, robust_quality

SCHEMA = "doc_id long, text string, lang string, source string, row string"
ROWS = [
    (1, "a", "en", "x", "r1"), (2, "a", "en", "x", "r2"), (2, "b", "en", "x", "r3"), (None, "a", "en", "y", "r4"), (None, "c d", "en", "y", "r5"),
    (None, "c d", "en", "y", "r5"), (5, None, "en", None, "r6"), (6, "", "en", "x", "r7"), (7, "q r s", "en", "z", "r8"), (7, "q r s", "en", "z", "r8"),
]


def test_exact_copies_keep_one_row_of_each_text(spark):
    df = spark.createDataFrame(ROWS, SCHEMA)
    got = exact_dedup.drop_exact_copies(df)
    assert got.columns == df.columns
    assert sorted((r.text or "", r.doc_id or -1) for r in got.collect()) == [("", 5), ("a", 1), ("b", 2), ("c d", -1), ("q r s", 7)]
    assert sorted((r.text or "", r.doc_id or -1) for r in exact_dedup.drop_exact_copies(df, keep="max").collect()) == [("", 6), ("a", 2), ("b", 2), ("c d", -1), ("q r s", 7)]


def test_near_copies_keep_one_row_of_each_class(spark):
    base = [f"w{i}" for i in range(60)]
    close = [*base[:-1], "end"]
    rows = [(4, " ".join(base), "en", "x", "a"), (4, " ".join(close), "en", "x", "b"), (4, "other text", "en", "x", "c"), (None, " ".join(base), "en", "x", "d"), (9, "other text", "en", "x", "e"), (None, "last", "en", "x", "f")]
    got = bag_minhash.keep_one_of_each(spark.createDataFrame(rows, SCHEMA)).collect()
    assert sorted((r.doc_id or -1, len(r.text.split())) for r in got) == [(-1, 1), (4, 2), (4, 60)]
    found = bag_minhash.near_duplicates(spark.createDataFrame(rows, SCHEMA)).collect()
    assert Counter((r.doc_id, r.class_id, r.class_size) for r in found) == Counter({(4, 4, 3): 2, (4, 4, 2): 1, (None, 4, 3): 1, (9, 4, 2): 1, (None, None, 1): 1})


def test_mix_takes_rows_one_by_one(spark):
    df = spark.createDataFrame(ROWS, SCHEMA)
    taken = fair_mix.fair_mix(df).collect()
    assert len(taken) == len(ROWS) and all(r.taken in (0, r.size, 2 * r.size, 3 * r.size) for r in taken)
    mixed = fair_mix.mixed_documents(df)
    assert mixed.columns == df.columns
    assert sum(len((r.text or "").split()) for r in mixed.collect()) == sum(r.taken for r in taken)


def test_quality_judges_texts_not_ids(spark):
    import numpy as np

    rng = np.random.default_rng(8)
    prose = lambda: " ".join("".join(rng.choice(list("abcdefgh"), int(rng.integers(3, 8)))) for _ in range(90))
    rows = [(i, prose(), "en", "x", "") for i in range(100)] + [(3, "too short", "en", "x", ""), (None, prose(), "en", "x", "")]
    kept = robust_quality.keep_good(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(kept) == 101 and all(r.text != "too short" for r in kept) and sum(r.doc_id is None for r in kept) == 1


def test_article_parts_go_by_the_votes_of_their_host(spark):
    rows = [(1, "http://a/x", '<article><h2 id="search">Search</h2><p>one two</p><section id="discussion"><p>three four</p></section><div class="comments"><p>nay</p></div></article>')]
    rows += [(10 + i, f"http://b/{i}", f'<article><p>text of {i} and more</p><div class="share">tell your friends</div><div class="related-work">own part {i}</div></article>') for i in range(6)]
    got = {r.page_id: r.text for r in host_extract.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {1: "Search\n\none two\n\nthree four"} | {10 + i: f"text of {i} and more\n\nown part {i}" for i in range(6)}


def test_many_spans_in_one_text(spark):
    n = 40_000
    text = " ".join(f"10.0.{i % 256}.{i % 251} x" for i in range(n))
    got = pii.find_base(spark.createDataFrame([(1, text), (2, "call +49 (30) 1234567 or 4111 1111 1111 1111, 12345x")], "doc_id long, text string")).collect()
    by_id = {r.doc_id: r for r in got}
    assert len(by_id[1].ip) == n and all(text[s.start : s.end].startswith("10.0.") for s in by_id[1].ip[:: n // 50]) and by_id[1].candidate == []
    assert [c.value for c in by_id[2].candidate] == ["12345x"]
