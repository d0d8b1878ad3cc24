"""HTML main text: flat text blocks classified by a decision tree over their own and their neighbours' features.

A page is cut at block-level tags into flat blocks. A block's features are its word count and link density, those of the
blocks before and after it, and where it stands: in an article, in a page part such as a menu or footer, under a class,
id or role name that marks page furniture, as a heading or list item. A small decision tree, grown by Gini impurity on
the labelled pages below, tells main text from the rest.
"""

from __future__ import annotations

import html as html_lib
import re
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from density_release.llm.common import map_batches, table

#: Tag names and the words in class, id and role names that mark furniture of a page.
BLOCK_TAGS = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html iframe legend li main menu nav ol optgroup option p pre search section select summary table tbody td textarea tfoot th thead title tr ul".split())
SCOPE_TAGS = frozenset("address article aside blockquote body button center details dialog div dl fieldset figure footer form header main menu nav ol search section select table ul".split())
PART_TAGS = frozenset("aside button dialog footer form header menu nav search select".split())
RAW_TAGS = frozenset("script style noscript template title textarea iframe svg xmp".split())
CODE_TAGS = frozenset("script style".split())
FURNITURE = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense alert banner breadcrumb breadcrumbs bottombar byline comment comments complementary consent contentinfo cookie cookies copyright disclaimer disqus dialog footer form gdpr header legal links login masthead menu menubar modal nav navbar navigation navlinks newsletter notice notices notification overlay pager pagination paywall popup privacy promo promoted promotion recommended recommendations related replies reply respond search share sharing sidebar signup skip social sponsor sponsored subscribe subscription tagcloud tags toolbar topbar trending widget widgets".split()
)
#: Of these, words that also name plain things: on a paragraph or an item they only hint.
WEAK = frozenset("alert byline dialog footer form header legal links login menu notice notices overlay pager popup privacy promoted related replies reply respond search signup skip social tags".split())
#: Words of a name that only say where or what kind of box: the word before them names the thing.
PLACES = frozenset("area bar block body bottom box column container content group holder inner item items left list panel part place region right row section slot top unit wrap wrapper zone".split())
_TOKEN = re.compile(r"<(?:!--(?:.*?-->|.*\Z)|[!?][^>]*>|(/?)([a-zA-Z][^\s/>]*)((?>[^>\"']*(?:\"[^\"]*\"[^>\"']*|'[^']*'[^>\"']*)*)|[^>]*)>)", re.S)
_NAMES = re.compile(r"(?<![\w-])(class|id|role|data-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_WORDS = re.compile(r"[A-Za-z]+")
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
_ENDS = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I) for name in RAW_TAGS}
FEATURES = ("words", "link_density", "words_before", "links_before", "words_after", "links_after", "in_article", "in_part", "furniture", "heading", "item", "page_has_article")


class Block:
    __slots__ = ("text", "words", "linked", "article", "part", "furniture", "heading", "item", "label")

    def __init__(self, text, linked, article, part, furniture, heading, item, label):
        self.text, self.words = text, len(text.split())
        self.linked = min(1.0, linked / max(1, self.words))
        self.article, self.part, self.furniture, self.heading, self.item, self.label = article, part, furniture, heading, item, label


@lru_cache(maxsize=4096)
def furniture_of(names: str, paragraph: bool) -> float:
    """How surely a class, id or role value marks furniture: 1 if the thing that one of its names names does, 1/2 if a word only hints.

    The thing is the last word of a name that is not a place: a ``site-footer`` or ``ad-box`` is furniture, a ``login-guide`` a guide.
    """
    out = 0.0
    for name in names.split():
        words = [w.lower() for w in _WORDS.findall(_CAMEL.sub(" ", name))]
        while len(words) > 1 and words[-1] in PLACES:
            words.pop()
        if words and words[-1] in FURNITURE:
            out = max(out, 0.5 if paragraph and words[-1] in WEAK else 1.0)
        elif any(w in FURNITURE for w in words):
            out = max(out, 0.5)
    return out


def blocks(page: str | None, labelled: bool = False) -> list[Block]:
    """Flat text blocks of a page in order; null and empty pages have none.

    Unclosed and stray tags are tolerated; only an unclosed script or style runs to the page's end, as in a browser. Labels are
    read from the pages of the labelled table alone.
    """
    out: list[Block] = []
    page = page or ""
    scopes: list[tuple[str, float, int | None]] = []  # tag, furniture, label
    parts: list[str] = []
    state = {"links": 0, "tag": "", "furniture": 0.0, "label": None}
    anchor, at, end = False, 0, len(page)

    def flush():
        text = " ".join("".join(parts).split())
        parts.clear()
        linked, state["links"] = state["links"], 0
        if not text:
            return
        names = [s[0] for s in scopes]
        article = "article" in names or "main" in names
        inner = names[max((i for i, x in enumerate(names) if x in ("article", "main")), default=-1) + 1 :]
        part = any(n in PART_TAGS for n in inner) or (article and any(n in PART_TAGS - {"form"} for n in names[: len(names) - len(inner)]))
        if part and article and state["tag"] in ("h1", "h2") and set(inner) & PART_TAGS == {"header"}:
            part = False
        furniture = max([state["furniture"], *(s[1] for s in scopes)])
        label = state["label"] if state["label"] is not None else next((s[2] for s in reversed(scopes) if s[2] is not None), None)
        tag = state["tag"]
        out.append(Block(text, linked, article, part, furniture, len(tag) == 2 and tag[0] == "h" and tag[1].isdigit(), tag in ("li", "dd", "dt", "td", "th", "option"), label))

    def put(raw):
        if raw:
            text = html_lib.unescape(raw) if "&" in raw else raw
            parts.append(text)
            if anchor:
                state["links"] += len(text.split())

    while at < end:
        m = _TOKEN.search(page, at)
        if m is None:
            put(page[at:])
            break
        put(page[at : m.start()])
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name, closing = name.lower(), bool(m[1])
        if name in RAW_TAGS:
            if not closing and not (name == "svg" and (m[3] or "").rstrip().endswith("/")):
                if name in ("title", "textarea", "iframe"):
                    flush()
                stop = _ENDS[name].search(page, at)
                at = stop.end() if stop else end if name in CODE_TAGS else at
            continue
        if name == "a":
            anchor = not closing
            continue
        if name == "br":
            parts.append(" ")
            continue
        if name not in BLOCK_TAGS:
            if name in ("img", "input", "wbr"):
                parts.append("" if name == "wbr" else " ")
            continue
        flush()
        state["tag"], state["furniture"], state["label"] = "", 0.0, None
        if closing:
            if name in SCOPE_TAGS and any(s[0] == name for s in scopes):
                while scopes.pop()[0] != name:
                    pass
            anchor = False
            continue
        furniture, label = 0.0, None
        if m[3]:
            for kind, x, y, z in _NAMES.findall(m[3]):
                value = x or y or z
                if kind.lower() == "data-label":
                    label = int(value) if labelled else None
                elif name not in ("html", "body", "article", "main"):
                    furniture = max(furniture, furniture_of(value, name not in SCOPE_TAGS))
        if name in SCOPE_TAGS:
            scopes.append((name, furniture, label))
        else:
            state["tag"], state["furniture"], state["label"] = name, furniture, label
    flush()
    return out


def features(found: list[Block]) -> list[tuple[float, ...]]:
    """A row of ``FEATURES`` for each block; beyond the page's ends stand empty blocks."""
    has = float(any(b.article for b in found))
    pairs = [(0.0, 0.0), *((float(b.words), b.linked) for b in found), (0.0, 0.0)]
    return [(*pairs[i + 1], *pairs[i], *pairs[i + 2], float(b.article), float(b.part), float(b.furniture), float(b.heading), float(b.item), has) for i, b in enumerate(found)]


#: The labelled table: pages whose elements carry ``data-label`` 1 for main text and 0 for the rest.
_LONG = "The river rose through the night and by morning the lower streets of the town stood under water as people carried what they could"
_MORE = "Work on the bridge began in spring and went on for three years until the last stone was set in place before a large crowd"
LABELLED_PAGES = (
    f"<nav data-label=0><ul><li><a>Home</a></li><li><a>News</a></li></ul></nav><div class=ad data-label=0>Buy two pay one today only</div><article data-label=1><h1>Flood in town</h1><p>{_LONG}</p><p>Nobody was hurt.</p><p>{_MORE}</p><p>The end.</p></article><footer data-label=0>Copyright of the paper, all rights reserved</footer>",
    f"<header data-label=0><a>Logo</a> The Daily Paper of the whole county since long ago</header><main data-label=1><h2>Bridge</h2><p>{_MORE}</p><p><a>Read it</a></p><p>Yes.</p><ul><li>One stone</li><li>{_LONG}</li></ul></main><aside data-label=0><p>{_LONG}</p><a>More</a></aside>",
    f"<div id=menu data-label=0><a>A</a> <a>B</a> <a>C</a></div><div data-label=1><h1>A new bridge</h1><p>{_LONG}</p><p>{_MORE}</p></div><div class=comments data-label=0><p>{_LONG}</p><p>Nice.</p></div><div data-label=0>All rights reserved</div>",
    f"<div data-label=0><a>Home</a> <a>Sport</a> <a>Local</a></div><div data-label=1><p>{_LONG}</p><p>{_MORE} {_LONG}</p></div><div data-label=0><a>Terms</a> <a>Contact us</a></div>",
    f"<form data-label=0><p>Sign up for our letter and get the news each day</p><button>Send</button></form><article data-label=1><header><h1>Report</h1></header><p>{_MORE}</p><blockquote><p>We saw it.</p></blockquote><table><tr><td>Stones</td><td>40</td></tr></table></article><section id=comments data-label=0><p>{_MORE}</p></section>",
    f"<article><h1 data-label=1>Two towns</h1><p data-label=1>{_LONG}</p><div class=share data-label=0><a>Post</a></div><div class=related data-label=0><p>{_MORE}</p></div><nav data-label=0><a>Next</a></nav><p data-label=1>{_MORE}</p><aside data-label=0>{_LONG}</aside><form data-label=0>Your mail</form><p data-label=1>So it was.</p></article>",
    f"<div class=cookie-notice data-label=0><p>{_LONG}</p></div><table><tr><td data-label=1>{_LONG} {_MORE}</td></tr></table><ul data-label=0><li><a>Jobs</a></li><li><a>Press</a></li></ul>",
    f"<div class=sidebar data-label=0><h3>Popular</h3><p>{_MORE}</p></div><h1 data-label=1>Water</h1><p data-label=1>{_LONG}</p><p data-label=1>{_MORE}</p><p data-label=1>It was late in the year and cold.</p><p data-label=1>{_LONG}</p><p data-label=0>Log in</p>",
    f"<article><p data-label=1>Short.</p><p data-label=1>Two words.</p><ul data-label=0><li><a>First of the other pages</a></li><li><a>Second of the other pages</a></li></ul><p data-label=1>{_MORE}</p></article><div data-label=0>Short line here</div><div data-label=0><p>{_LONG}</p></div>",
    "<div data-label=0><a>Home</a></div><div data-label=0>Page not found</div>",
    f"<article data-label=1><p>A <a>linked word</a> stands here.</p><p>See <a>this long link of many words</a> too.</p><p>{_MORE} <a>and more</a></p><p>By <a>one</a>, <a>two</a> and <a>three</a>.</p><p>{_LONG}</p><p><a>A whole line that is a link</a></p></article>",
    f"<main><p data-label=1>The <a>old mill</a> burnt.</p><ul data-label=0><li><a>One more page</a></li><li><a>Other pages of ours</a></li></ul><p data-label=1>{_LONG}</p><ul data-label=1><li>Bring <a>water</a></li><li>Bring food and warm clothes</li></ul></main>",
    f"<article><div class=login-guide data-label=1><p>{_LONG}</p><p>{_MORE}</p></div><p class=legal data-label=1>{_MORE}</p><ul class=menu-notes data-label=0><li><a>First of ours</a></li><li><a>Second of ours</a></li></ul><p data-label=1>{_LONG}</p><p class=share-price data-label=1>It rose.</p></article>",
    f"<div class=header-links data-label=0><a>Home</a> <a>Sport</a></div><div><h1 data-label=1>Banner year</h1><p class=banner-year data-label=1>{_LONG}</p><p data-label=1>{_MORE} {_LONG}</p></div><div class=search-tips data-label=0><a>All tips</a></div>",
    f"<article><p data-label=1>{_LONG}</p><div class=ad-box data-label=0><p>{_MORE}</p></div><section class=reader-comments data-label=0><p>{_LONG}</p><p>Well said.</p></section><p data-label=1>{_MORE}</p><p class=ad data-label=0>Buy two and pay for one today</p></article>",
    f"<div data-label=1><p>{_LONG}</p><p>The <a>old mill</a> burnt down in the same night and was never built again.</p></div><p data-label=0><a>Older</a> <a>Newer</a></p>",
)


def grow(rows: list[tuple], labels: list[int], depth: int = 12):
    """Decision tree by Gini impurity: a leaf is 0 or 1, a node ``(feature, split, low, high)``. Ties go to the earlier feature."""
    ones = sum(labels)
    if depth == 0 or ones in (0, len(labels)):
        return int(2 * ones >= len(labels))

    def impurity(own):
        return 0.0 if not own else 2.0 * sum(own) * (len(own) - sum(own)) / len(own)

    best = None
    for f in (6, 8, 7, 1, 0, 10, 9, 11, 2, 4, 3, 5):
        values = sorted({r[f] for r in rows})
        for a, b in zip(values, values[1:]):
            split = (a + b) / 2
            low = [y for r, y in zip(rows, labels) if r[f] <= split]
            high = [y for r, y in zip(rows, labels) if r[f] > split]
            score = impurity(low) + impurity(high)
            if best is None or score < best[0] - 1e-12:
                best = (score, f, split)
    if best is None:
        return int(2 * ones >= len(labels))
    _, f, split = best
    parts = [[(r, y) for r, y in zip(rows, labels) if (r[f] > split) == side] for side in (False, True)]
    return (f, split, *(grow([r for r, _ in p], [y for _, y in p], depth - 1) for p in parts))


@lru_cache(maxsize=1)
def trained():
    """The tree grown on the labelled pages."""
    rows, labels = [], []
    for page in LABELLED_PAGES:
        found = blocks(page, labelled=True)
        rows += features(found)
        labels += [b.label for b in found]
    return grow(rows, labels)


def is_main(tree, row) -> bool:
    while not isinstance(tree, int):
        tree = tree[3] if row[tree[0]] > tree[1] else tree[2]
    return bool(tree)


def main_text(page: str | None, tree=None) -> str:
    """Main blocks of the page joined by blank lines; empty if there are none."""
    tree = trained() if tree is None else tree
    found = blocks(page)
    return "\n\n".join(b.text for b, row in zip(found, features(found)) if is_main(tree, row))


def extract(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` of every row of ``pages(page_id, url, html)``; null html counts as empty.

    Repeated rows give repeated rows, other columns are left out, an empty table gives an empty one.
    """
    tree = trained()

    def step(batch):
        texts = [main_text(h, tree) for h in batch["html"]]
        return {"page_id": batch["page_id"], "url": batch["url"], "text": texts, "n_chars": list(map(len, texts))}

    return map_batches(pages.select("page_id", "url", "html"), lambda: step, f"page_id {dict(pages.dtypes)['page_id']}, url string, text string, n_chars long")


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))


QUERIES = {"op9_html_text": op9_html_text}
