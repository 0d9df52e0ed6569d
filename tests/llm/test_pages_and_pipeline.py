from __future__ import annotations

from kcds.llm.host_extract import extract, extract_main_text

import corpus_pipeline

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body class="has-sidebar">
<nav><ul><li><a href="/a">menu</a></li></ul></nav><div class="ad">buy now</div><div class="cookie-notice">we use cookies</div>
<div class="content"><article><header><h1>Title &amp; more</h1></header><p><b>First&nbsp;line<br><p>Second   <i>in</i>line
text.</p><form><p>your mail</p></form><aside>see also</aside><ul><li>one<li>two</ul><!-- hidden --><footer>by me</footer></article></div>
<div id="comments"><p>a reader says something long enough to matter here</p></div><footer>&copy; us</footer></body></html>"""
WANT = "Title & more\n\nFirst line\n\nSecond inline text.\n\none\n\ntwo"


def test_extract():
    assert extract(PAGE, None) == WANT
    assert extract("", None) == "" and extract("just text", None) == "just text" and extract("<p>cut <b>off", None) == "cut off"
    assert extract("<div><p>unclosed &lt;b&gt; <script>x", None) == "unclosed <b>"


def test_host_consensus(spark):
    odd = '<body><div class="post"><p>' + "short text of the post. " * 2 + '</p></div><div class="box"><p>' + "a longer box that shows the same thing on one page only. " * 3 + "</p></div></body>"
    usual = '<body><div class="post"><p>' + "the post itself is long on most pages of this host. " * 9 + '</p></div><div class="box"><p>tiny</p></div></body>'
    rows = [(i, "http://h.example/x", usual, "e") for i in range(5)] + [(9, "http://h.example/y", odd, "e"), (10, None, None, "e"), (10, None, None, "e"), (None, "", PAGE, "e")]
    got = extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string, text string")).collect()
    assert len(got) == len(rows)
    by = {r.page_id: r for r in got}
    assert by[9].text.startswith("short text") and by[10].text == "" and by[None].text == WANT and by[None].n_chars == len(WANT)
    assert extract_main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pipeline_keeps_clean_documents(spark, tmp_path):
    import random

    rng = random.Random(5)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randrange(2, 9))) for _ in range(600)]
    rows = [(i, " ".join(rng.choice(words) for _ in range(90)), "en", f"s{i % 3}", 1) for i in range(200)]
    rows += [(300, rows[7][1], "en", "s1", 1), (301, rows[8][1] + " extra", "en", "s2", 1), (302, "short one", "en", "s0", 1), (303, " ".join(w + "###" for w in rows[3][1].split()), "en", "s0", 1), (304, None, None, None, None)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    kept = docs
    for _, stage in corpus_pipeline.STAGES[:3]:
        kept = stage(spark, kept, str(tmp_path))
        assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == set(range(200))
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in out} <= set(range(200)) and len(out) >= 190
