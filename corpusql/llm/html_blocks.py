"""HTML extraction: flat text blocks classified by a small decision tree.

A page is cut into blocks at block-level tags. Each block has its word count and link density, those
of its neighbours, and whether it lies in a marked container (navigation, adverts, comments and such,
by tag, role or class) or in a marked article. A tree grown on a small labelled table of such
features decides which blocks are main text; decoded blocks are joined in page order.

Defined cases: null or empty html gives an empty text; unclosed and unknown tags are tolerated, a tag
with an unclosed quote ends at its first ">", an unfinished tag at the end is dropped; broken character references stay as they are; pages of any
length are read whole; repeated rows are extracted one by one; an empty table gives an empty result.
"""

from __future__ import annotations

import html as htmllib
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

#: Tags by their part in a page.
RAW = "script|style|noscript|template|svg|iframe|object|head|select|textarea|canvas|math|audio|video"
BLOCK = set(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure "
    "footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre "
    "search section summary table tbody td tfoot th thead tr ul".split()
)
CONTAINER = set(
    "address article aside blockquote body center details dialog div dl fieldset figure footer form header main menu "
    "nav ol pre search section table ul".split()
)
BOILER_TAGS = set("nav header footer aside form menu dialog search button".split())
MAIN_TAGS = {"article", "main"}
BOILER_ROLES = set("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Parts of class names and ids, between the ends, spaces, hyphens and underscores.
BOILER_NAMES = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|adslot|banner|sponsor\w*|promo\w*|cookie\w*|consent|gdpr|notice\w*|alert\w*|popup|"
    r"modal|newsletter|subscri\w*|sidebar\w*|side|widget\w*|related(?![-_]works?)|recommend\w*|comment\w*|repl(?:y|ies)|discussion|"
    r"disqus|respond|nav\w*|menu\w*|breadcrumbs?|header|masthead|footer|copyright|share|sharing|social|login|signup|"
    r"search|pagination|pager|toolbar|skip)(?:$|[\s_-])",
    re.I,
)
MAIN_NAMES = re.compile(r"(?:^|[\s_-])(?:article|content|post|entry|story|main|body)(?:$|[\s_-])", re.I)
SOFT = {"html", "body", "main", "article", "blockquote", "pre"}  # their class names tell nothing about the text inside
TOKEN = re.compile(
    rf"<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?\]\]>|<[!?][^>]*>|<({RAW})\b[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)([^>\"']*(?:(?:\"[^\"]*\"|'[^']*')[^>\"']*)*|[^>]*)>|<[/a-zA-Z!?][^<>]*\Z",
    re.S | re.I,
)
ATTR = re.compile(r"(?:class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?", re.I)
FEATURES = ["words", "links", "prev_words", "prev_links", "next_words", "next_links", "marked", "article"]
#: Labelled blocks: the features, then 1 for main text.
LABELLED = [
    # in an article, unmarked: text whatever its length
    (1, 0.0, 40, 0.0, 55, 0.0, 0, 1, 1), (3, 0.0, 2, 0.0, 80, 0.0, 0, 1, 1), (8, 0.0, 0, 0.0, 120, 0.0, 0, 1, 1),
    (60, 0.0, 8, 0.0, 45, 0.1, 0, 1, 1), (150, 0.05, 60, 0.0, 2, 0.0, 0, 1, 1), (25, 0.2, 30, 0.0, 30, 0.0, 0, 1, 1),
    (2, 0.0, 3, 1.0, 1, 1.0, 0, 1, 1), (12, 0.4, 50, 0.0, 44, 0.0, 0, 1, 1), (5, 0.0, 0, 0.0, 0, 0.0, 0, 1, 1),
    (40, 0.9, 80, 0.0, 75, 0.0, 0, 1, 1), (1, 0.0, 1, 0.0, 1, 0.0, 0, 1, 1), (300, 0.0, 1, 0.0, 1, 0.0, 0, 1, 1),
    (1, 0.0, 0, 0.0, 4, 1.0, 0, 1, 1), (6, 1.0, 70, 0.0, 64, 0.0, 0, 1, 1), (4, 1.0, 30, 0.0, 90, 0.1, 0, 1, 1),
    (4, 0.0, 1, 0.0, 3, 0.4, 0, 1, 1), (7, 0.3, 3, 0.9, 5, 0.8, 0, 1, 1), (30, 0.0, 5, 1.0, 6, 0.6, 0, 1, 1),
    (3, 0.0, 2, 1.0, 1, 1.0, 0, 1, 1), (5, 0.6, 4, 0.7, 9, 0.9, 0, 1, 1), (14, 0.8, 2, 1.0, 2, 1.0, 0, 1, 1),
    (2, 1.0, 3, 1.0, 4, 1.0, 0, 1, 1), (9, 0.0, 60, 0.0, 3, 1.0, 0, 1, 1), (3, 0.5, 8, 0.6, 30, 0.0, 0, 1, 1),
    (6, 0.0, 4, 1.0, 50, 0.0, 0, 1, 1), (5, 1.0, 6, 1.0, 25, 0.0, 0, 1, 1), (4, 0.7, 30, 0.5, 3, 0.7, 0, 1, 1),
    # in a marked container: none, inside an article or not
    (1, 1.0, 1, 1.0, 1, 1.0, 1, 0, 0), (2, 1.0, 0, 0.0, 1, 1.0, 1, 0, 0), (9, 0.0, 1, 1.0, 70, 0.0, 1, 0, 0),
    (30, 0.0, 90, 0.0, 25, 0.0, 1, 0, 0), (12, 0.1, 40, 0.0, 0, 0.0, 1, 0, 0), (80, 0.0, 60, 0.0, 75, 0.0, 1, 1, 0),
    (20, 0.0, 100, 0.0, 100, 0.0, 1, 1, 0), (3, 0.0, 50, 0.0, 60, 0.0, 1, 1, 0), (150, 0.0, 30, 0.0, 20, 0.0, 1, 0, 0),
    (1, 0.0, 25, 0.0, 30, 0.0, 1, 1, 0), (6, 0.0, 0, 0.0, 8, 0.0, 1, 0, 0), (45, 0.3, 2, 1.0, 3, 1.0, 1, 0, 0),
    (5, 1.0, 4, 1.0, 6, 1.0, 1, 1, 0), (260, 0.0, 200, 0.0, 0, 0.0, 1, 0, 0), (10, 0.0, 10, 0.0, 10, 0.0, 1, 1, 0),
    # unmarked, outside any article: by words and links, and the neighbours'
    (45, 0.0, 30, 0.0, 60, 0.0, 0, 0, 1), (22, 0.1, 40, 0.0, 35, 0.0, 0, 0, 1), (120, 0.05, 3, 1.0, 4, 1.0, 0, 0, 1),
    (18, 0.0, 25, 0.0, 90, 0.1, 0, 0, 1), (7, 0.0, 50, 0.0, 48, 0.0, 0, 0, 1), (4, 0.0, 33, 0.0, 70, 0.0, 0, 0, 1),
    (16, 0.0, 0, 0.0, 0, 0.0, 0, 0, 1), (200, 0.2, 0, 0.0, 20, 0.0, 0, 0, 1), (3, 0.0, 2, 0.0, 61, 0.0, 0, 0, 1),
    (2, 1.0, 2, 1.0, 3, 1.0, 0, 0, 0), (5, 1.0, 1, 1.0, 40, 0.0, 0, 0, 0), (12, 0.9, 3, 1.0, 5, 1.0, 0, 0, 0),
    (30, 0.8, 6, 1.0, 9, 0.9, 0, 0, 0), (4, 0.0, 2, 1.0, 3, 1.0, 0, 0, 0), (6, 0.0, 1, 1.0, 0, 0.0, 0, 0, 0),
    (3, 0.5, 40, 0.0, 2, 1.0, 0, 0, 0), (8, 0.6, 4, 0.0, 5, 0.5, 0, 0, 0), (2, 0.0, 4, 1.0, 2, 0.0, 0, 0, 0),
]


@dataclass(frozen=True)
class TreeParams:
    depth: int = 6
    min_rows: int = 2


@dataclass
class Block:
    text: str
    links: float
    marked: int
    article: int
    words: int = 0


def grow(rows: np.ndarray, y: np.ndarray, params: TreeParams, depth: int = 0):
    """A tree as nested tuples (feature, bound, low, high), or a leaf's share of main text."""
    share = float(y.mean())
    if depth >= params.depth or share in (0.0, 1.0) or len(y) < params.min_rows:
        return share
    best = None
    for f in range(rows.shape[1]):
        values = np.unique(rows[:, f])
        for bound in (values[1:] + values[:-1]) / 2:
            low = rows[:, f] <= bound
            gini = sum(len(s) * s.mean() * (1 - s.mean()) for s in (y[low], y[~low]))
            if best is None or gini < best[0] - 1e-12:
                best = (gini, f, float(bound), low)
    if best is None:
        return share
    _, f, bound, low = best
    return (f, bound, grow(rows[low], y[low], params, depth + 1), grow(rows[~low], y[~low], params, depth + 1))


def train(labelled=LABELLED, params: TreeParams = TreeParams()):
    table = np.array(labelled, dtype=float)
    return grow(table[:, :-1], table[:, -1], params)


def decide(tree, row) -> bool:
    while isinstance(tree, tuple):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree >= 0.5


def _marks(tag: str, attrs: str) -> tuple[bool, bool]:
    marked, main = tag in BOILER_TAGS, tag in MAIN_TAGS
    if attrs and tag not in SOFT:
        for m in ATTR.finditer(attrs):
            name, _, value = m[0].partition("=")
            value, name = value.strip().strip("\"'"), name.strip().lower()
            if name == "role":
                marked |= value.lower() in BOILER_ROLES
                main |= value.lower() in ("main", "article")
            elif name == "hidden" or name == "aria-hidden":
                marked |= name == "hidden" or value.lower() == "true"
            else:
                marked |= bool(BOILER_NAMES.search(value))
                main |= bool(MAIN_NAMES.search(value))
    return marked, main


def blocks(page: str) -> list[Block]:
    """The page's text blocks in order, text decoded and with single spaces."""
    out: list[Block] = []
    stack: list[tuple[str, int, int]] = []  # open containers with what they inherit
    depth: Counter[str] = Counter()  # of each tag on the stack
    parts: list[str] = []
    marked = article = 0
    linked = total = 0
    in_link = False

    def flush():
        nonlocal parts, linked, total
        if total:
            text = " ".join(htmllib.unescape("".join(parts)).split())
            if text:
                out.append(Block(text, linked / total, marked, article, text.count(" ") + 1))
        parts, linked, total = [], 0, 0

    def take(piece: str):
        nonlocal linked, total
        n = len(piece.strip())
        parts.append(piece)
        total += n
        if in_link:
            linked += n

    def enter(tag: str, marked: int, article: int):
        stack.append((tag, marked, article))
        depth[tag] += 1

    at = 0
    for m in TOKEN.finditer(page):
        if m.start() < at:  # inside a marked block that is already read
            continue
        if m.start() > at:
            take(page[at : m.start()])
        at = m.end()
        tag = m[3]
        if tag is None:
            continue
        tag = tag.lower()
        attrs = m[4]
        if tag == "a":
            in_link = not m[2]
            continue
        inline = tag not in BLOCK
        if inline and tag == "br":
            parts.append(" ")
            continue
        if m[2]:
            if not inline:
                flush()
            if depth[tag]:
                flush()
                last = None
                while last != tag:
                    last = stack.pop()[0]
                    depth[last] -= 1
                marked, article = stack[-1][1:] if stack else (0, 0)
            continue
        if inline:
            own = _marks(tag, attrs)[0] if attrs or tag == "button" else False
            if own and not attrs.endswith("/"):  # a marked inline element is cut out
                flush()
                enter(tag, 1, article)
                marked = 1
            elif depth[tag]:
                enter(tag, marked, article)
            continue
        flush()
        in_link = False if tag in CONTAINER else in_link
        if tag in CONTAINER:
            own, main = _marks(tag, attrs)
            marked, article = int(marked or own), int(article or main)
            if not attrs.endswith("/"):
                enter(tag, marked, article)
        elif attrs and tag in ("p", "li", "td", "tr", "th", "h1", "h2", "h3", "h4", "h5", "h6") and _marks(tag, attrs)[0]:
            # These may stay unclosed: the mark holds for the block itself.
            end = TOKEN.search(page, at)
            while end and (end[3] is None or end[3].lower() not in BLOCK):
                end = TOKEN.search(page, end.end())
            was, marked = marked, 1
            stop = end.start() if end else len(page)
            take(re.sub(r"<[^>]*>", " ", page[at:stop]))
            flush()
            marked, at = was, stop
    if at < len(page):
        take(page[at:])
    flush()
    return out


def extract(page: str | None, tree) -> str:
    found = blocks(page or "")
    edge = Block("", 0.0, 0, 0)
    kept = []
    for i, b in enumerate(found):
        p = found[i - 1] if i else edge
        n = found[i + 1] if i + 1 < len(found) else edge
        if decide(tree, (b.words, b.links, p.words, p.links, n.words, n.links, b.marked, b.article)):
            kept.append(b.text)
    return "\n".join(kept)


def extract_pages(pages: DataFrame, labelled=LABELLED, params: TreeParams = TreeParams()) -> DataFrame:
    """page_id, url, text, n_chars: one row per row of pages."""
    tree = train(labelled, params)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                texts = [extract(x.as_py(), tree) for x in part.column("html")]
                yield pa.RecordBatch.from_arrays(
                    [part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
                    ["page_id", "url", "text", "n_chars"],
                )

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
