"""Main-text extraction by consensus host paths.

Every page's containers are scored on their own, each page votes for the generalised
tag-class path of its best container, Spark counts the votes per host, and the pages are
then extracted again along the path their host agreed on.  A host also votes on parts of the
article whose class or id may or may not mean boilerplate: they go where pages of the host
repeat the same text on that path.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kcds.llm.arrow import slices
from kcds.llm.rows import BROADCAST_ROWS
from kcds.session import durable

#: Parts into which the pages of a host are dealt where the agreed paths are too many to broadcast.
SALTS = 32

_RAW = "script|style|noscript|template|textarea|title|iframe|svg|math|select|object|xmp"
_TOKEN = re.compile(
    rf"<!--.*?(?:-->|\Z)|<({_RAW})\b(?:\"[^\"]*\"|'[^']*'|[^'\">])*>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*)(?:>|\Z)|<[!?/][^>]*(?:>|\Z)",
    re.S | re.I,
)
_ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden)\b(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?", re.I)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split()
)
#: Elements that hold text blocks but are never themselves the container of an article.
_LEAF = frozenset("p h1 h2 h3 h4 h5 h6 li ul ol dl dt dd blockquote pre figure figcaption table thead tbody tfoot tr td th caption center address details summary".split())
#: Elements of one text block.
_TEXT = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd blockquote pre figcaption td th caption center address summary".split())
#: A start tag of the key ends an open element of the value.
_ENDS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
_DROP_TAG = frozenset("nav header footer aside form button menu dialog head".split())
_DROP_NAME = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|advertising|sponsor(?:ed)?|promo(?:tion)?|banner|cookies?|consent|gdpr|notices?|alert|popup|modal|overlay|newsletter|subscribe|signup|login|"
    r"nav|navbar|navigation|menu|breadcrumbs?|pagination|pager|toc|header|masthead|footer|copyright|sidebar|side|aside|widget|related|recommended|trending|share|sharing|social|"
    r"comments?|commentlist|respond|reply|replies|discussion|disqus|form|search)(?=$|[\s_-]|\d)",
    re.I,
)
#: Names that inside an article are as likely part of it; the host's pages decide.
_DOUBTFUL = re.compile(r"(?:^|[\s_-])(?:notices?|alert|banner|overlay|toc|header|footer|copyright|side|aside|widget|discussion|form|search|share|sharing|related|recommended|trending|promo(?:tion)?|reply|replies)(?=$|[\s_-]|\d)", re.I)
#: Layout classes that only tell of a neighbour.
_BESIDE = re.compile(r"\b(?:has|with|no|without|hide|toggle)[-_]\S+", re.I)
_DROP_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
_LIKELY = re.compile(r"(?:^|[\s_-])(?:article|content|main|post|entry|story|body|text)(?=$|[\s_-]|\d)", re.I)
_DIGITS = re.compile(r"\d+")


@dataclass
class _Element:
    tag: str
    path: str
    dropped: bool
    prior: float
    parent: int
    doubtful: bool = False
    score: float = 0.0
    size: float = 0.0


@dataclass
class Page:
    """Elements of one page and its text blocks in order: (text, link characters, container element)."""

    elements: list[_Element] = field(default_factory=list)
    blocks: list[tuple[str, int, int]] = field(default_factory=list)


def parse(source: str) -> Page:
    """One pass over the tags.  Unclosed and misnested tags are closed as browsers mostly do; raw-text elements and comments vanish."""
    page = Page([_Element("", "", False, 1.0, -1)])
    elements, stack = page.elements, [0]
    pieces: list[str] = []
    links = 0
    in_link = 0

    def flush() -> None:
        nonlocal links
        if pieces:
            text = " ".join(html.unescape("".join(pieces)).split())
            top = elements[stack[-1]]
            if text and not top.dropped:
                page.blocks.append((text, links, stack[-1]))
            pieces.clear()
        links = 0

    def data(text: str) -> None:
        nonlocal links
        pieces.append(text)
        if in_link:
            links += len(text)

    at = 0
    for m in _TOKEN.finditer(source):
        if m.start() > at:
            data(source[at : m.start()])
        at = m.end()
        name = m[3]
        if name is None:
            continue
        name = name.lower()
        if name in _INLINE:
            if name == "a":
                in_link = 0 if m[2] else 1
            elif name == "br":
                pieces.append(" ")
            continue
        flush()
        if name in _VOID:
            continue
        if m[2]:
            for depth in range(len(stack) - 1, 0, -1):
                if elements[stack[depth]].tag == name:
                    del stack[depth:]
                    in_link = 0  # a link left open ends with its block
                    break
            continue
        closing = _ENDS.get(name, ())
        for depth in range(len(stack) - 1, 0, -1):
            tag = elements[stack[depth]].tag
            if tag == "p" or tag in closing:
                del stack[depth:]
                in_link = 0
                break
            if tag not in _LEAF or tag in ("ul", "ol", "dl", "table"):
                break
        up = elements[stack[-1]]
        attrs = {k.lower(): v.strip("\"'") for k, v in _ATTR.findall(m[4])} if m[4] else {}
        names = f"{attrs.get('class', '')} {attrs.get('id', '')}".strip()
        classes = ".".join(sorted(_DIGITS.sub("#", attrs.get("class", "").lower()).split()))
        inside = any(elements[i].tag in ("article", "main") for i in stack[1:])
        # a name says little on an element that holds a single block of text, as a heading's id does
        named = bool(names and name not in _TEXT and name not in ("html", "body", "article", "main") and _DROP_NAME.search(_BESIDE.sub("", names)))
        sure = named and not (inside and not _DROP_NAME.search(_DOUBTFUL.sub(" ", _BESIDE.sub("", names))))
        dropped = (
            up.dropped
            or name in _DROP_TAG
            and not (name == "header" and inside)
            or sure
            or attrs.get("role", "").lower() in _DROP_ROLE
            or "hidden" in attrs
            or attrs.get("aria-hidden", "") == "true"
        )
        prior = 3.0 if name in ("article", "main") or attrs.get("role") in ("main", "article") else 1.5 if names and _LIKELY.search(names) else 1.0
        elements.append(_Element(name, f"{up.path}/{name}{'.' + classes if classes else ''}", dropped, prior, stack[-1], named and not dropped))
        stack.append(len(elements) - 1)
    if at < len(source):
        data(source[at:])
    flush()
    return page


def score(page: Page) -> list[int]:
    """Score the containers; their indices, best first.

    A block gives its characters less twice its link characters to its nearest container and,
    with decay, to the containers above it.  Containers that are mostly links come last, the
    largest of them first.
    """
    elements = page.elements
    seen: set[int] = set()
    for text, links, at in page.blocks:
        worth, share = len(text) - 2.0 * links, 1.0
        while at >= 0 and share > 0.2:
            e = elements[at]
            if e.tag not in _LEAF:
                e.score += worth * share * e.prior
                e.size += len(text) * share * e.prior
                share *= 0.7
                seen.add(at)
            at = e.parent
    return sorted(seen, key=lambda i: (elements[i].score <= 0, -elements[i].score if elements[i].score > 0 else -elements[i].size, i))


def text_under(page: Page, root: int, without: frozenset = frozenset()) -> str:
    """The blocks inside element root, in page order, joined by an empty line; doubtful elements on a path of ``without`` are left out."""
    inside = {root}
    for i, e in enumerate(page.elements):  # parents come before their children
        if e.parent in inside and not (e.doubtful and e.path in without):
            inside.add(i)
    return "\n\n".join(text for text, _, at in page.blocks if at in inside)


def extract(source: str, agreed: dict[str, int] | None, without: frozenset = frozenset()) -> str:
    """Text of the best container on the first of the host's agreed paths that the page has, or of the page's own best one where it lacks them all."""
    page = parse(source)
    ranked = score(page)
    agreed = agreed or {}
    on_path = [(agreed[page.elements[i].path], n, i) for n, i in enumerate(ranked) if page.elements[i].path in agreed]
    root = min(on_path)[2] if on_path else ranked[0] if ranked else None
    return "" if root is None else text_under(page, root, without)


def ballots(pages: DataFrame, html_col: str = "html", url_col: str = "url") -> DataFrame:
    """(host, path, mark, weight): for each page its best container's path (mark null), and its doubtful elements' paths with a hash of their text."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "html"):
                rows = []
                for host, source in zip(batch.column("host").to_pylist(), batch.column("html").to_pylist()):
                    page = parse(source or "")
                    rows += [(host, page.elements[i].path, None, max(0, int(page.elements[i].score))) for i in score(page)[:1]]
                    rows += [(host, e.path, xxhash.xxh3_64_intdigest(text_under(page, i).encode()) - 2**63, 0) for i, e in enumerate(page.elements) if e.doubtful]
                cols = list(zip(*rows)) if rows else [[]] * 4
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.string(), pa.string(), pa.int64(), pa.int64()))], names=["host", "path", "mark", "weight"])

    cast = pages.select(_host(url_col).alias("host"), F.col(html_col).cast("string").alias("html"))
    return cast.mapInArrow(run, "host string, path string, mark long, weight long").groupBy("host", "path", "mark").agg(F.count("*").alias("votes"), F.sum("weight").alias("weight"))


def _host(url_col: str):
    return F.lower(F.coalesce(F.regexp_extract(F.col(url_col).cast("string"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))


def extract_main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``page_id, url, text, n_chars`` for every row.

    * null html is empty and gives an empty text; a page without any text outside dropped
      elements gives an empty text; null urls share the empty host; null ids stay null;
    * repeated rows are extracted each on their own; an empty table gives an empty result;
      further columns are ignored; ties between paths go to the heavier, then the smaller path;
    * a host hands back every path that at least two of its pages voted for; a doubtful element
      goes where at least two pages of the host have it on that path and half of them repeat a text.

    Ballots are grouped counts, combined before the shuffle.  What hosts agreed on is broadcast
    within a counted bound; beyond it the pages meet it by host and one of SALTS numbers, so a
    host with a third of all pages is spread out.
    """
    counted = durable(ballots(pages, html_col, url_col))
    order = Window.partitionBy("host").orderBy(F.desc("votes"), F.desc("weight"), "path")
    agreed = counted.where("mark IS NULL AND votes > 1").withColumn("place", F.row_number().over(order)).select("host", "path", "place")
    repeated = counted.where("mark IS NOT NULL").groupBy("host", "path").agg(F.sum("votes").alias("n"), F.count("*").alias("texts")).where("n > 1 AND 2 * texts <= n")
    both = durable(agreed.union(repeated.select("host", "path", F.lit(0).alias("place"))))
    by_host = both.groupBy(F.col("host").alias("host2")).agg(F.collect_list(F.struct("path", "place")).alias("agreed"))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"), _host(url_col).alias("host"))
    if both.count() <= BROADCAST_ROWS:
        joined = rows.join(F.broadcast(by_host), F.col("host") == F.col("host2"), "left")
    else:
        salted = by_host.withColumn("salt2", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int"))
        joined = rows.join(salted, (F.col("host") == F.col("host2")) & (F.col("salt") == F.col("salt2")), "left")

    def again(batches):
        known: tuple = (None, {}, frozenset())
        for whole in batches:
            for batch in slices(whole, "html"):
                texts = []
                for host, source, agreed in zip(*(batch.column(c).to_pylist() for c in ("host", "html", "agreed"))):
                    if host != known[0]:
                        known = (host, {x["path"]: x["place"] for x in agreed or () if x["place"]}, frozenset(x["path"] for x in agreed or () if not x["place"]))
                    texts.append(extract(source or "", *known[1:]))
                yield pa.RecordBatch.from_pydict(
                    {"page_id": batch.column("page_id"), "url": batch.column("url"), "text": pa.array(texts, pa.string()), "n_chars": pa.array([len(t) for t in texts], pa.int64())}
                )

    return joined.select("page_id", "url", "host", "html", "agreed").mapInArrow(again, "page_id long, url string, text string, n_chars long")


def op7_host_extract(spark, sf_dir: str) -> DataFrame:
    return extract_main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
