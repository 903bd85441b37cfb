"""Main text of web pages by a maximum-scoring subsequence.

A page becomes a row of tokens: runs of words and tags, each in a context (boilerplate container, link,
main container, plain, or plain beside a main container). A word scores the log odds of its context being content, a tag the log odds of
its name standing inside content, with add-one smoothing; so words come out positive and tags mostly negative. Both are
learned from labelled pages: those below and a bounded sample of the table's own pages that mark one article
themselves. One linear scan finds the contiguous run with the
largest sum. Tokens inside boilerplate containers score nothing and are left out of that run, blocks are split at block
tags, white space is folded and character references are decoded.

A container is boilerplate by its element, its role or a class or id that is made of such words and words of
layout only ("cookie-notice", "ad_slot-2", but not "legal-news"). A form that holds headings, paragraphs or an article,
and a header of a section that holds its heading and no menu, are content like any other.

Defined cases: null and empty pages and pages without words give an empty text; unclosed or crossed
tags close with their container, an omitted end of the head too; unclosed comments and scripts run to the end of the page; ties take the
earlier run; repeated rows get equal results; an empty table gives an empty result; other columns are
ignored. Nothing is cut by length.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterable
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import runtime

# Element names by role
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("title script style noscript template iframe svg textarea select object canvas".split())
BOILER = frozenset("nav footer aside form button dialog menu header".split())
MAIN = frozenset("article main".split())
BLOCK = frozenset("address article aside blockquote br body dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
# Words of class and id names, by what they say of a container
ASIDE_WORDS = frozenset("comment comments reply replies respond disqus related recommended promo promos promotion promotions sponsor sponsored teaser teasers ad ads advert adverts advertisement advertising adsense outbrain taboola".split())
BOILER_WORDS = ASIDE_WORDS | frozenset(
    "banner breadcrumb breadcrumbs cookie cookies consent gdpr foot footer menu menus nav navbar navigation sidebar side widget widgets share sharing social subscribe newsletter signup popup modal overlay notice alert masthead toolbar pagination pager login search topbar copyright legal skip hidden".split()
)
LAYOUT_WORDS = frozenset(
    "area article articles bar block blog body bottom box button buttons center col column container content entry fixed footer form group head header holder icons inner item items left level link links list main mobile outer page pages panel post posts primary row right secondary section sections site slot sticky stories sub tertiary text thread top unit wrap wrapper".split()
)
_BOILER_ROLE = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog form menu menubar toolbar".split())
_MAIN_NAME = re.compile(r"(?:^|[\s_-])(?:article|content|post|entry|story|main)(?:$|[\s_-]|body|text)", re.I)

_PARTS = re.compile(r"[-_:\d]+|(?<=[a-z])(?=[A-Z])")

_TOKEN = re.compile(r"<!--(?:.*?-->|.*)|<[!?][^>]*>?|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)(?:>|$)", re.S)
_ATTRIBUTE = re.compile(r"([a-zA-Z_:-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))|\b(hidden)\b")

# Labelled pages for the weights. Between [[ and ]] stands content.
LABELLED = (
    '<html><body><nav><ul><li><a href="/a">Home</a></li><li><a href="/b">World news</a></li><li><a href="/c">About us</a></li></ul></nav><div class="ad">Buy two get one free today only.</div>[[<article><h1>River levels fall after a dry spring</h1><p>Water levels in the upper valley fell for the third month in a row.</p><p>Farmers along the <a href="/x">eastern bank</a> have begun to share their wells, and the council met on Monday to discuss limits.<br>A second meeting follows.</p></article>]]<footer>Copyright notice. All rights reserved. <a href="/t">Terms</a></footer></body></html>',
    '<html><body><header><div class="logo">The Daily</div><ul class="menu"><li><a>Sport</a></li><li><a>Culture</a></li></ul></header><div id="content">[[<h2>How to prune an apple tree</h2><p>Start with the dead wood and work towards the crown of the tree.</p><ul><li>Cut above an outward bud.</li><li>Keep the blade clean and dry.</li></ul><blockquote>A tree remembers every cut that you make.</blockquote>]]</div><div class="sidebar"><h3>Popular</h3><ul><li><a>Ten best spades</a></li><li><a>Which soil</a></li></ul></div><div class="comments"><p>Great post, thank you!</p><p>I disagree with this.</p></div></body></html>',
    '<html><body><div class="cookie-notice">We use cookies. <button>Accept</button></div><div class="topbar"><a>Login</a> <a>Register</a></div><main>[[<p>The committee published its findings late on Friday evening.</p><p>It lists nine causes of the delay and proposes a timetable for the repair of the bridge, which carries most of the traffic to the north.</p><table><tr><td>Cost</td><td>Four million</td></tr></table><p>Work begins in June.</p>]]</main><form><label>Email</label><input><button>Subscribe</button></form><footer><ul><li><a>Imprint</a></li><li><a>Contact</a></li></ul></footer></body></html>',
    '<html><body><div><a>Start</a> | <a>Archive</a> | <a>Links</a></div><div>[[<h1>Notes on bread</h1><div>Flour and water are enough, given time and a warm corner of the kitchen.</div><div>Fold the dough four times in the first two hours and let it rest over night.</div><p>Bake it hot, with steam, until the crust is dark.</p>]]</div><div><a>Older</a> <a>Newer</a></div><div class="footer">Made by hand</div></body></html>',
    '<html><head><title>Shop</title><body><form id="page"><div>Open daily until six. <a href="/h">Hours</a></div>[[<article><header><h1>Choosing a kettle</h1></header><p>A heavy base keeps the water hot for longer.</p><p>Look for a lid that opens wide, so that the inside can be wiped.</p><p>Steel lasts; glass shows scale.</p></article>]]<div>Prices may change. Ask in store.</div><input><button>Send</button></form></body></html>',
    '<html><body><div>Monday edition <a href="/s">Subscribe</a></div><main>[[<h1>Ferries resume</h1><p>Boats leave the old harbour every hour from seven in the morning.</p><p>Tickets are sold on board, and bicycles travel free of charge outside the summer months.</p>]]</main><div>More from this region <a href="/1">Roads</a> <a href="/2">Weather</a></div><div>Printed on paper from managed forests.</div></body></html>',
)


def named(value: str, words: frozenset[str]) -> bool:
    """Whether some class or id name is made of these words and words of layout only, one of these at least."""
    for name in value.split():
        parts = [p.lower() for p in _PARTS.split(name) if p]
        if any(p in words for p in parts) and all(p in words or p in LAYOUT_WORDS for p in parts):
            return True
    return False


def _holds_content(page: str, at: int, name: str, parent: str | None) -> bool:
    """Whether a form or header that opens before `at` holds what a reader came for."""
    end = page.lower().find(f"</{name}", at) if name == "header" else page.lower().rfind(f"</{name}", at)
    inside = page[at : end if end >= 0 else len(page)].lower()
    if name == "form":
        return "<article" in inside or "<main" in inside or "<h1" in inside or inside.count("<p") >= 3
    return parent not in (None, "body", "html") and re.search("<h[1-6]", inside) is not None and not re.search("<(nav|ul|form|menu)", inside)


def _context(name: str, attributes: str, outer: str, content: bool = False) -> str:
    """Context of an element's text: boiler, link, main or plain. content: a form or header known to hold some."""
    if outer == "boiler":
        return outer
    if attributes:
        for m in _ATTRIBUTE.finditer(attributes):
            key, value = (m[1] or m[5]).lower(), m[2] or m[3] or m[4] or ""
            if key == "hidden" or (key == "aria-hidden" and value.lower() == "true") or (key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I)):
                return "boiler"
            if key == "role" and value.lower() in _BOILER_ROLE and name not in MAIN:
                return "boiler"
            if key in ("class", "id") and name not in ("body", "html"):
                if named(value, ASIDE_WORDS if name in MAIN else BOILER_WORDS):
                    return "boiler"
                if _MAIN_NAME.search(value) and outer == "plain":
                    outer = "main"
    if name in BOILER and not content:
        return outer if name == "header" and outer == "main" else "boiler"
    if name in MAIN:
        return "main"
    return outer


def tokens(page: str):
    """(kind, value, context): kind 'text' has the raw text, kind 'tag' the name with / before an end tag."""
    stack: list[tuple[str, str]] = []
    at, n = 0, len(page)
    inside_link = 0
    while at < n:
        cut = page.find("<", at)
        context = stack[-1][1] if stack else "plain"
        shown = "link" if inside_link and context == "plain" else context
        if cut < 0:
            yield "text", page[at:], shown
            return
        m = _TOKEN.match(page, cut)
        if m is None:  # a bare < is text
            following = page.find("<", cut + 1)
            following = n if following < 0 else following
            yield "text", page[at:following], shown
            at = following
            continue
        if cut > at:
            yield "text", page[at:cut], shown
        at = m.end()
        name = m[2] or m[5]
        if name is None:
            continue
        name, closing, attributes = name.lower(), m[1] or m[4], m[3] or m[6] or ""
        if closing:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    inside_link -= sum(t == "a" for t, _ in stack[k:])
                    del stack[k:]
                    break
            yield "tag", "/" + name, context
        elif name in RAW:
            if not attributes.rstrip().endswith("/"):
                end = _raw_end(name).search(page, at)
                at = end.end() if end else n
            yield "tag", name, context
        else:
            yield "tag", name, context
            if name not in VOID:
                if name in ("p", "li", "tr", "td", "th", "dt", "dd", "option") and stack and stack[-1][0] == name:
                    stack.pop()
                content = name in ("form", "header") and _holds_content(page, at, name, stack[-1][0] if stack else None)
                stack.append((name, _context(name, attributes, stack[-1][1] if stack else "plain", content)))
                inside_link += name == "a"


@lru_cache(maxsize=64)
def _raw_end(name: str):
    return re.compile(rf"</{name}\s*>", re.I)


def token_row(page: str) -> list[tuple[str, str, str]]:
    """The page's tokens; plain text of a page that has a main container stands beside it."""
    row = [*tokens(page)]
    n = Counter()
    for kind, value, context in row:
        if kind == "text":
            n[context] += len(value.split())
    if n["main"] and 4 * n["main"] >= n["plain"]:
        row = [(kind, value, "beside" if context == "plain" else context) for kind, value, context in row]
    return row


CONTEXTS = ("boiler", "link", "main", "plain", "beside")
Weights = tuple[dict[str, float], dict[str, float]]


def fit_weights(labelled: Iterable[str] = LABELLED) -> Weights:
    """Log odds of word contexts and of tags, from pages with [[ and ]] around their content.

    Words of pages with and without a main container are counted apart, each context against its own kind of page."""
    words, tags = Counter(), Counter()
    for page in labelled:
        level = 0
        row = token_row(page.replace("[[", "\x01").replace("]]", "\x02"))
        whole = any(context in ("main", "beside") for _, _, context in row)
        for kind, value, context in row:
            if kind == "text":
                for piece in re.split("([\x01\x02])", value):
                    if piece in ("\x01", "\x02"):
                        level = int(piece == "\x01")
                    else:
                        words[whole, level, context] += len(piece.split())
            else:
                tags[level, value.lstrip("/")] += 1

    def odds(counts: Counter, kinds: list) -> dict:
        inside, outside = (sum(counts[(*k[0], level, k[1])] for k in kinds) + len(kinds) for level in (1, 0))
        return {k: math.log((counts[(*k[0], 1, k[1])] + 1) / inside) - math.log((counts[(*k[0], 0, k[1])] + 1) / outside) for k in kinds}

    with_main = odds(words, [((True,), c) for c in CONTEXTS])
    without = odds(words, [((False,), c) for c in CONTEXTS])
    by_context = {c: (without if c in ("plain", "link") else with_main)[(c in ("main", "beside", "boiler"),), c] for c in CONTEXTS}
    by_tag = {t: min(0.0, v) - 0.05 for (_, t), v in odds(tags, [((), t) for t in sorted({t for _, t in tags})]).items()}
    return by_context, by_tag


_ARTICLE = re.compile(r"<(article|main)\b[^>]*>", re.I)


def self_labelled(page: str) -> str | None:
    """The page with its own one article (or main element) marked as content; None where it has none or several."""
    opens = [*_ARTICLE.finditer(page)]
    if len(opens) != 1 or "[[" in page or "]]" in page:
        return None
    end = page.lower().rfind(f"</{opens[0][1].lower()}")
    return page[: opens[0].end()] + "[[" + page[opens[0].end() : end] + "]]" + page[end:] if end >= opens[0].end() else None


def without_main(page: str) -> str:
    """The page with plain containers for its main ones."""
    return re.sub(r"<(/?)(?:article|main)\b[^>]*>", r"<\1div>", page, flags=re.I)


def learn(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", bound: int = 200) -> Weights:
    """Weights from the module's labelled pages and from at most `bound` pages of the table, in hash order, that label themselves.

    These count twice, as they are and with plain containers for their main ones, to tell what plain words are worth."""
    marked = F.regexp_count(F.col(html_col), F.lit("(?i)<(?:article|main)[ >]")) == 1
    sample = pages.where(marked).select(F.col(html_col).alias("html"), F.xxhash64(id_col, html_col).alias("place")).orderBy("place", "html").limit(bound)
    found = [p for p in (self_labelled(r["html"]) for r in sample.toLocalIterator()) if p]
    return fit_weights([*LABELLED, *found, *map(without_main, found)])


@lru_cache(maxsize=1)
def weights() -> Weights:
    return fit_weights()


def best_run(scores: list[float]) -> tuple[int, int]:
    """First and last place of the contiguous run with the largest sum, the earlier of equals; (-1, -1) if no sum is positive."""
    best = total = 0.0
    start = first = last = -1
    for k, score in enumerate(scores):
        if total <= 0:
            total, start = 0.0, k
        total += score
        if total > best:
            best, first, last = total, start, k
    return first, last


def extract(page: str | None, learned: Weights | None = None) -> str:
    """The page's main text, blocks joined by a line break."""
    if not page:
        return ""
    by_context, by_tag = learned or weights()
    row = token_row(page)
    scores = []
    for kind, value, context in row:
        if context == "boiler":  # left out anyway, so its length must not cut the text around it
            scores.append(0.0)
        elif kind == "text":
            scores.append(len(value.split()) * by_context[context])
        else:
            scores.append(by_tag.get(value.lstrip("/"), -0.05))
    first, last = best_run(scores)
    if first < 0:
        return ""
    blocks, now = [], []
    for kind, value, context in row[first : last + 1]:
        if kind == "text":
            if context != "boiler":
                now.append(value)
        elif value.lstrip("/") in BLOCK and now:
            blocks.append("".join(now))
            now = []
    blocks.append("".join(now))
    clean = (" ".join(html.unescape(b).split()) for b in blocks)
    return "\n".join(b for b in clean if b)


def extract_main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", learned: Weights | None = None) -> DataFrame:
    """page_id, url, text, n_chars for every page."""
    runtime.bound_batches(pages.sparkSession)
    learned = learned or learn(pages, id_col, html_col)
    slim = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 64):
                part = b.slice(at, 64)
                text = [extract(h, learned) for h in part.column("html").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    types = {c: slim.schema[c].dataType.simpleString() for c in ("page_id", "url")}
    return slim.mapInArrow(run, f"page_id {types['page_id']}, url {types['url']}, text string, n_chars long")
