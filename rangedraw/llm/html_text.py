"""Main text of web pages: flat text blocks, classified by a decision tree over a block and its neighbours.

A page is one pass over its tags: text between block-level tags is a block; inline tags do not break it. A block knows
its words, its link density, those of the blocks before and after it, whether it stands inside an article element,
whether inside one that is not shown or is never main text (nav, footer, form and the like), and how strongly the class,
id or role of an element around it says menu, advert, notice, comment and the like. All are features of the tree, which
is grown here from the small table of labelled pages below: a weak cue inside an article does not outweigh the text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rangedraw.session import ship

# Elements by their role in a page.
BLOCK = frozenset("address article aside blockquote body br center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul".split())
RAW = frozenset("script style noscript template textarea iframe svg math object canvas audio video button select title".split())
BESIDE = frozenset("nav header footer aside form menu dialog fieldset head".split())
WITHIN = frozenset("article main".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
# What class, id and role say of an element. Strong words tell wherever they stand, weak ones only alone.
STRONG = frozenset("ad ads advert advertisement adverts breadcrumb breadcrumbs comment comments complementary consent contentinfo cookie cookies copyright disqus footer login menu modal nav navbar navigation newsletter pagination popup promo promoted reply replies respond sharing sidebar signup sponsor sponsored subscribe toolbar widget".split())
WEAK = frozenset("banner byline dialog header meta notice related search share social tags toc".split())

#: Labelled pages: the blocks of each in page order, as (element path, words, words in links, content 0/1).
PAGES = (
    (("nav a", 2, 2, 0), ("nav a", 1, 1, 0), ("nav a", 2, 2, 0), ("div.ad", 9, 0, 0), ("article h1", 6, 0, 1), ("article p", 64, 2, 1), ("article p", 3, 0, 1), ("article p", 118, 0, 1), ("footer", 8, 3, 0)),
    (("header a", 2, 2, 0), ("main h1", 9, 0, 1), ("main p", 24, 1, 1), ("main ul li", 4, 0, 1), ("main ul li", 7, 2, 1), ("main p", 40, 6, 1), ("main div.share", 3, 3, 0), ("main div.related-links a", 6, 6, 0), ("aside", 30, 0, 0), ("footer p", 14, 0, 0)),
    (("div#top-menu a", 3, 3, 0), ("div.content h2", 7, 0, 1), ("div.content p", 55, 3, 1), ("div.content p", 12, 0, 1), ("div.content p", 80, 4, 1), ("div.comments h3", 2, 0, 0), ("div.comments p", 35, 0, 0), ("div.comments p", 70, 0, 0), ("form", 5, 0, 0)),
    (("body p", 2, 1, 0), ("body p", 4, 4, 0), ("body h1", 8, 0, 1), ("body p", 46, 0, 1), ("body p", 31, 2, 1), ("body p", 17, 0, 1), ("body p", 3, 2, 0), ("body p", 1, 1, 0)),
    (("article.post.social-science div.entry-header h1", 9, 0, 1), ("article.post.social-science div.entry-header p", 5, 0, 1), ("article.post.social-science p", 90, 5, 1), ("article.post.social-science p", 7, 0, 1), ("article.post.social-science p", 15, 6, 1), ("article.post.social-science div.share-buttons", 4, 4, 0), ("article.post.social-science div.cookie-notice p", 20, 2, 0)),
    (("div#search-results h1", 3, 0, 0), ("div#search-results p", 40, 1, 1), ("div#search-results p", 33, 0, 1), ("div#search-results a", 5, 5, 0), ("div.header-bar p", 3, 1, 0), ("div.notice p", 26, 0, 0), ("div.tags a", 4, 4, 0)),
    (("main#search-results h1", 4, 0, 1), ("main#search-results p", 30, 2, 1), ("main#search-results p", 6, 0, 1), ("main#search-results a", 3, 3, 0), ("main div.sidebar-left p", 45, 0, 0), ("main p", 22, 0, 1), ("main a", 2, 2, 0)),
    (("article p", 1, 0, 1), ("article p", 2, 0, 1), ("article p", 1, 0, 1), ("article p", 30, 12, 1), ("article p", 12, 12, 0), ("article p", 8, 7, 0), ("article p", 200, 20, 1), ("article div.newsletter p", 18, 0, 0), ("article aside p", 60, 0, 0), ("article section.comments p", 90, 0, 0)),
    (("div.nav-main a", 4, 4, 0), ("div p", 18, 0, 1), ("div p", 150, 9, 1), ("div p", 25, 0, 1), ("div p", 45, 9, 1), ("div ul li a", 8, 8, 0), ("div ul li a", 9, 8, 0), ("div p", 35, 25, 0), ("div p", 50, 40, 0), ("div p", 6, 0, 0), ("div p", 5, 2, 0)),
    (("section.comments article.comment p", 44, 0, 0), ("section.comments article.comment p", 6, 0, 0), ("div.comment-list article p", 60, 1, 0), ("article.share-news h1", 5, 0, 1), ("article.share-news p", 70, 0, 1), ("article.notice h1", 4, 0, 1), ("article.notice p", 33, 1, 1)),
)
DEPTH = 6

TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^"'>]|"[^"]*"|'[^']*')*)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)>""", re.S)
ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")
UNSEEN = re.compile(r"(?:^|;)\s*(?:display\s*:\s*none|visibility\s*:\s*hidden)\b", re.I)


def cue(name: str, value: str) -> int:
    """What a class, id or role says: 2 that the element is beside the text, 1 that it may be, 0 nothing."""
    found = 0
    for token in value.lower().split():
        parts = [w for w in re.split(r"[^a-z]+", re.sub(r"(?<=[a-z])(?=[A-Z])", "-", token)) if w]
        if not STRONG.isdisjoint(parts) or parts and WEAK.issuperset(parts) and name not in WITHIN:
            return 2
        if not WEAK.isdisjoint(parts):
            found = 1
    return found


def read_attributes(name: str, attributes: str) -> tuple[bool, int]:
    """Whether the element is not shown, and its cue. Only the attributes named hidden, aria-hidden, style, class, id
    and role are read; html and body have no cue."""
    unseen, found = False, 0
    for key, value in ATTRIBUTE.findall(attributes):
        key, value = key.lower(), value[1:-1] if value[:1] in ("'", '"') else value
        if key == "hidden" or key == "aria-hidden" and value.strip().lower() == "true" or key == "style" and UNSEEN.search(unescape(value)):
            unseen = True
        elif key in ("class", "id", "role") and name not in ("html", "body"):
            found = max(found, cue(name, unescape(value)))
    return unseen, found


def labelled_rows() -> list[tuple]:
    """The blocks of PAGES as the tree sees them, with their labels."""
    out = []
    for page in PAGES:
        shape = [(0, 0.0)] + [(w, min(1.0, l / w)) for _, w, l, _ in page] + [(0, 0.0)]
        for i, (path, _, _, label) in enumerate(page):
            beside, found, within = False, 0, False
            for step in path.split():
                name, *classes = re.split(r"[.#]", step)
                beside |= name in BESIDE and not (name == "header" and within)
                found = max([found, *[cue(name, c) for c in classes]])
                within |= name in WITHIN
            out.append((*shape[i + 1], *shape[i], *shape[i + 2], int(beside), found, int(within), label))
    return out


def grow(rows: list[tuple], depth: int = DEPTH):
    """A decision tree by Gini impurity: a leaf's share of content, or (feature, cut, below, above)."""
    ones = sum(r[-1] for r in rows)
    if not depth or ones in (0, len(rows)):
        return ones / len(rows)
    impurity = lambda part: len(part) - (sum(r[-1] for r in part) ** 2 + sum(1 - r[-1] for r in part) ** 2) / len(part)
    best = None
    for f in range(len(rows[0]) - 1):
        values = sorted({r[f] for r in rows})
        for a, b in zip(values, values[1:]):
            cut = (a + b) / 2
            low, high = [r for r in rows if r[f] <= cut], [r for r in rows if r[f] > cut]
            cost = impurity(low) + impurity(high)
            if best is None or cost < best[0] - 1e-9:
                best = (cost, f, cut, low, high)
    if best is None or best[0] >= impurity(rows) - 1e-9:
        return ones / len(rows)
    return (best[1], best[2], grow(best[3], depth - 1), grow(best[4], depth - 1))


def decide(tree, row: tuple) -> bool:
    while isinstance(tree, tuple):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree >= 0.5


def blocks(html: str) -> list[tuple[str, int, int, bool, int, bool]]:
    """(text, words, words in links, beside, cue, within) of the non-empty text blocks in page order."""
    out: list[tuple[str, int, int, bool, int, bool]] = []
    stack: list[tuple[str, bool, int, bool]] = []  # (element, beside, cue, within) of open elements that matter
    parts: list[str] = []
    linked, at, anchor = [], 0, False
    beside, told, within = False, 0, False

    def close() -> None:
        nonlocal parts, linked
        if parts:
            text = " ".join(unescape("".join(parts)).split())
            if text:
                out.append((text, text.count(" ") + 1, len(unescape("".join(linked)).split()), beside, told, within))
        parts, linked = [], []

    def take(text: str) -> None:
        if text:
            parts.append(text)
            if anchor:
                linked.append(text + " ")

    n = len(html)
    while at < n:
        m = TOKEN.search(html, at)
        if not m:
            take(html[at:])
            break
        take(html[at : m.start()])
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        ends, attributes = bool(m[1] or m[4]), m[3] or m[6] or ""
        if name in BLOCK or name in RAW:
            close()
            if stack and stack[-1][0] == "p" and not ends:  # a block ends an open paragraph
                del stack[-1]
                beside, told, within = any(s[1] for s in stack), max((s[2] for s in stack), default=0), any(s[3] for s in stack)
        if name == "a":
            anchor = not ends
        if ends:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    del stack[i:]
                    beside, told, within = any(s[1] for s in stack), max((s[2] for s in stack), default=0), any(s[3] for s in stack)
                    break
        elif name in RAW and not attributes.endswith("/"):
            stop = re.compile(rf"</{name}\b[^>]*>?", re.I).search(html, at)
            at = stop.end() if stop else n
        elif name not in VOID and not attributes.endswith("/"):
            side, said = name in BESIDE and not (name == "header" and within), 0
            if attributes:
                unseen, said = read_attributes(name, attributes)
                side |= unseen
            inside = name in WITHIN
            if name in BLOCK and name != "p" or side or said:
                stack.append((name, side, said, inside))
                beside, told, within = beside or side, max(told, said), within or inside
    close()
    return out


def main_text(html: str | None, tree) -> str:
    found = blocks(html or "")
    shape = [(0, 0.0)] + [(w, min(1.0, l / w)) for _, w, l, *_ in found] + [(0, 0.0)]
    kept = [b[0] for i, b in enumerate(found) if decide(tree, (*shape[i + 1], *shape[i], *shape[i + 2], int(b[3]), b[4], int(b[5])))]
    return " ".join(kept)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row of pages (page_id, url, html).

    A null or empty page, and one without content blocks, gives an empty text; nothing is capped. Repeated rows give
    repeated results.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tree = grow(labelled_rows())
        for batch in batches:
            texts = [main_text(h, tree) for h in batch.html]
            yield batch.assign(text=texts, n_chars=[len(t) for t in texts]).drop(columns="html")

    ship(pages.sparkSession)
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html")
    return rows.mapInPandas(lambda b: run(x.astype({"page_id": "Int64"}) if x.page_id.isna().any() else x for x in b), "page_id long, url string, text string, n_chars long")
