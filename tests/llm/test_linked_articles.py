"""Articles that are mostly links, and links that are never closed, keep their text."""

from __future__ import annotations

from kcds.llm.host_extract import extract


def test_article_of_links_is_kept():
    items = "".join(f'<li><a href="/{i}">entry number {i}</a></li>' for i in range(20))
    want = "\n\n".join(["Index", *[f"entry number {i}" for i in range(20)]])
    assert extract(f"<body><nav><a href='/'>home</a></nav><article><h1>Index</h1><ul>{items}</ul></article></body>", None) == want


def test_open_link_ends_with_its_block():
    text = "a sentence of the article that is long enough to count. " * 3
    page = f"<body><div class='list'><p><a name='top'>top</p></div><article><p>{text}</p><p>{text}</p></article><div class='box'><a href='/x'>y</a><p>{text[:60]}</p></div></body>"
    assert extract(page, None) == "\n\n".join([text.strip()] * 2)
