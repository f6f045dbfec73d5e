"""HTML extraction by the maximum-scoring subsequence of a page's tokens.

A page is read once into a row of tokens: words score positive, tags negative, and the weights are log-odds of
each token class inside against outside the content region of labelled pages. One linear scan over all tokens finds
the contiguous region of the largest score; its blocks, less what stands in menus, forms, adverts, comments and the
like, are the page's text. On a page that has an article, tokens outside of it are a class with a weight of its own,
learned like the others, and the region found is widened to the whole of each article that it meets.

Defined cases: null, empty and tag-free pages (plain text counts as content); of regions with equal scores the
first; unclosed comments and scripts run to the end of what contains them, an unclosed tag to the next angle
bracket; rows with equal page_id are each extracted; other columns are ignored; an empty table gives no rows. Text is
never capped, and time grows in proportion to a page's length.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked

#: Bounds of the training sample: pages, and characters of one.
TRAIN_PAGES, TRAIN_CHARS = 200, 100_000



def _pattern(attr: str) -> re.Pattern:
    """Tokens of a page; ``attr`` matches what stands between a tag's name and its end."""
    return re.compile(
        r"<!--(?:.*?-->|.*\Z)"
        r"|<!\[CDATA\[(?:.*?\]\]>|.*\Z)"
        rf"|<(?P<raw>script|style|textarea|noscript|template|svg|iframe|title|select|object|canvas|math)\b{attr}>(?:.*?</(?P=raw)\s*+>|.*\Z)"
        rf"|<(?P<end>/?)(?P<name>[a-zA-Z][\w:-]*+)(?P<attr>{attr})>"
        r"|<[!?][^>]*+(?:>|\Z)"
        r"|(?P<open></?[a-zA-Z][^<>]*+(?:>|(?=<)|\Z))"
        r"|(?P<text>[^<]++|<)",
        re.S | re.I,
    )


#: The second one is for what follows a tag or quote that no end follows: there a tag ends at the next angle bracket,
#: so that no part of a page is read more than twice.
_TOKEN, _AFTER = _pattern(r"(?:[^>\"']|\"[^\"]*+\"|'[^']*+')*+"), _pattern(r"[^<>]*+")
_ARTICLE = re.compile(r"<article\b[^>]*+>(.*?)</article\s*+>", re.S | re.I)
_CLASS = re.compile(r"\b(?:class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_HIDDEN = re.compile(r"(?:\bhidden\b(?!\s*=\s*[\"']?(?:false|until))|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true)", re.I)

# Elements whose text is inline, elements without an end tag, and boilerplate elements and names.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BOILER = frozenset("nav aside footer form head dialog menu button fieldset".split())
FLAGS = frozenset(
    "ad ads adv advert adverts advertisement advertising adbox banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices alert newsletter subscribe subscription signup login share sharing social related recommended sidebar side rail widget widgets comment comments respond reply replies discussion disqus nav navbar navigation menu menus breadcrumb breadcrumbs footer masthead popup modal overlay toolbar pagination pager search skip outbrain taboola complementary contentinfo".split()
)
#: Words that may stand beside those without naming anything else, and those that take their meaning away.
BESIDE = frozenset("bar bars block blocks bottom box boxes column container col div first form global group header holder inner item items js last layer left link links list outer page panel post posts right row section site slot stories story top unit wrap wrapper zone".split())
NOT = frozenset("has with no without".split())
EXCEPT = NOT | frozenset("main content article post entry".split())
SAID = frozenset("comments replies discussion".split())
ROOTS = frozenset(("article", "main"))


def flagged(attr: str) -> bool:
    """Whether an element's class, id or role names it as boilerplate (and nothing else), or it is hidden."""
    if not attr or "=" not in attr and "hidden" not in attr.lower():
        return False
    if _HIDDEN.search(attr):
        return True
    for m in _CLASS.finditer(attr):
        for name in (m[1] or m[2] or m[3] or "").lower().split():
            parts = re.split(r"[^a-z0-9]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", name))
            if parts[-1] in SAID and not NOT.intersection(parts):
                return True
            if FLAGS.intersection(parts) and not EXCEPT.intersection(parts) and all(p in FLAGS or p in BESIDE or not p or p.isdigit() for p in parts):
                return True
    return False


def tokens(page: str | None) -> list[tuple[str, str, bool]]:
    """(class, text, starts a block) of each token; words of a text run stay one token and score by their number.

    Edges are the two ends of an outermost article that is not boilerplate, so they come in turn; the second one is
    missing where the article runs to the end of the page.
    """
    out: list[tuple[str, str, bool]] = []
    stack: list[tuple[str, bool, bool]] = []  # open containers: whether they are boilerplate, and articles outside of it
    held, held_bad = Counter(), Counter()  # names on the stack, and those of boilerplate
    deep = root = link = 0
    put = out.append

    def push(name: str, bad: bool, own: bool) -> None:
        stack.append((name, bad, own))
        held[name] += 1
        held_bad[name] += bad

    def pop() -> tuple[str, bool, bool]:
        top = stack.pop()
        held[top[0]] -= 1
        held_bad[top[0]] -= top[1]
        return top

    for m in matches(page or ""):
        if (text := m["text"]) is not None:
            put(("boiler" if deep else "link" if link else "word", html.unescape(text) if "&" in text else text, False))
            continue
        if (name := m["name"]) is None:
            if m["raw"]:
                put(("tag", "", m["raw"].lower() not in ("svg", "math")))
            continue
        name, ends = name.lower(), bool(m["end"])
        if name in ("html", "body"):
            put(("tag", "", True))
        elif name == "a":
            link = max(0, link - 1) if ends else 1
            put(("linktag", "", False))
        elif name in INLINE and not (not ends and flagged(m["attr"])) and not held[name]:
            put(("inline", "", False))
        elif name in VOID:
            put(("tag", "", name in ("br", "hr")))
        elif ends:
            if held[name]:
                was, last = root, ""
                while last != name:
                    last, bad, own = pop()
                    deep -= bad
                    root -= own
                link = 0
                if was and not root:
                    put(("edge", "", True))
                    continue
            put(("boilertag" if deep or name in BOILER else "tag", "", True))
        else:
            if name not in INLINE and stack and stack[-1][0] == "p":
                deep -= pop()[1]
            bad = name in BOILER or name == "header" and not root or flagged(m["attr"])
            if bad or name not in ("li", "tr", "td", "th", "dt", "dd", "h1", "h2", "h3", "h4", "h5", "h6"):
                if name not in ("p",) or bad:
                    own = name in ROOTS and not bad and not deep
                    push(name, bad, own)
                    deep += bad
                    root += own
                    if own and root == 1:
                        put(("edge", "", True))
                        continue
            elif held_bad[name]:
                push(name, False, False)
            put(("boilertag" if deep else "tag", "", True))
    return out


def matches(page: str) -> Iterator[re.Match]:
    """Matches of ``_TOKEN``, and of ``_AFTER`` once a tag has no end."""
    at = 0
    for m in _TOKEN.finditer(page):
        yield m
        if m["open"] is not None:
            at = m.end()
            break
    else:
        return
    yield from _AFTER.finditer(page, at)


# Labelled pages: (page, its content region). Small on purpose; more can be given to learn_weights().
def labelled_pages() -> list[tuple[str, str]]:
    lead = "<html><head><title>A long enough title of the page</title><style>p{}</style></head><body>"
    menu = '<nav><ul><li><a href="/a">Home</a></li><li><a href="/b">News of today</a></li><li><a href="/c">About us</a></li></ul></nav>'
    ad = '<div class="ad">Buy two of these and get a third one free today only</div>'
    side = '<aside><h3>Most read</h3><ul><li><a href="/x">One more story here</a></li><li><a href="/y">And yet another one</a></li></ul></aside>'
    form = '<form><label>Your mail</label><input name="m"><button>Send it now</button></form>'
    said = '<div class="comments"><p>I do not agree with any of this at all.</p><p>Well said, thank you very much.</p></div>'
    foot = "<footer>&copy; the site, all rights reserved. <a href='/t'>Terms</a> <a href='/p'>Privacy</a></footer></body></html>"
    prose = "The first words of the story run on for a while and tell what came to pass that day before they end in a full stop. "
    body = f"<h1>What came to pass</h1><p>{prose * 3}</p><p>{prose * 2}<b>with some weight</b> and a <a href='/z'>link</a> in it.</p><p>{prose * 4}</p>"
    short = f"<h1>Short note</h1><p>{prose}</p>"
    listed = f"<h1>A list</h1><p>{prose}</p><ul><li>{prose}</li><li>{prose}</li></ul><p>{prose}</p>"
    out = []
    for text in (body, short, listed, body + short, short + listed):
        out.append((f"{lead}{menu}{ad}<article>{text}</article>{foot}", text))
        out.append((f"{lead}<header><a href='/'>The site</a>{menu}</header><main>{text}</main>{side}{form}{foot}", text))
        out.append((f"{lead}{menu}<div id='content'>{text}</div>{said}{side}{foot}", text))
        out.append((f"{lead}{ad}<div class='cookie-notice'>We use cookies to serve you better every day.</div><div>{text}</div>{foot}", text))
    return out


def beyond(toks: list) -> list[bool]:
    """Of each token, whether it lies outside of all articles of a page that has one."""
    out, inside = [], not any(k == "edge" for k, _, _ in toks)
    for kind, _, _ in toks:
        if kind == "edge":
            inside = not inside
        out.append(not inside and kind != "edge")
    return out


def learn_weights(pages: list[tuple[str, str]]) -> dict[str, float]:
    """Log-odds of each token class inside against outside the labelled regions; words count one by one."""
    inside, outside = Counter(), Counter()

    def add(to: Counter, part: str) -> None:
        toks = tokens(part)
        for (kind, text, _), out in zip(toks, beyond(toks)):
            n = len(text.split()) if kind in ("word", "link", "boiler") else 1
            to[kind] += n
            to["beyond"] += n * out

    for page, region in pages:
        whole: Counter = Counter()
        add(whole, page)
        own: Counter = Counter()
        add(own, region)
        inside.update(own)
        outside.update(whole - own)
    kinds = ("word", "link", "boiler", "tag", "inline", "linktag", "boilertag", "edge", "beyond")
    n_in, n_out = sum(inside.values()) + len(kinds), sum(outside.values()) + len(kinds)
    odds = {k: math.log((inside[k] + 1) / n_in) - math.log((outside[k] + 1) / n_out) for k in kinds}
    # Words score positive and tags negative, whatever the sample; the edge of an article weighs a paragraph.
    signs = {"word": max(0.2, odds["word"]), "inline": min(-0.05, -abs(odds["inline"]) / 10), "tag": min(-0.3, -abs(odds["tag"])), "link": min(-0.1, -abs(odds["link"])), "linktag": min(-0.3, -abs(odds["linktag"]))}
    return odds | signs | {"boiler": min(-0.2, odds["boiler"]), "boilertag": min(-0.5, odds["boilertag"]), "edge": min(-10.0, 6 * odds["edge"]), "beyond": min(-0.5, odds["beyond"])}


def best_region(scores: list[float]) -> tuple[int, int]:
    """Start and end of the first contiguous run of the largest sum; empty if no score is positive."""
    best, span, run, start = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if run <= 0:
            run, start = 0.0, i
        run += s
        if run > best:
            best, span = run, (start, i + 1)
    return span


def region(toks: list, weights: dict[str, float]) -> tuple[list, int, int]:
    """The tokens, less those beyond a page's articles, and the start and end of their region of content."""
    out = beyond(toks)
    scores = []
    for (kind, text, _), far in zip(toks, out):
        n = text.count(" ") + 1 if text and not text.isspace() else 0
        scores.append(weights["beyond" if far else kind] * (n if kind in ("word", "link", "boiler") else 1))
    a, b = best_region(scores)
    if not any(k == "edge" for k, _, _ in toks):
        return toks, *_whole_blocks(toks, a, b)
    if a == b:  # no article has a word: the page is read as if it had none
        plain = [("tag", "", True) if t[0] == "edge" else t for t in toks]
        return region(plain, weights)
    # The region's own tokens, to the edges of the articles that it cuts.
    while a > 0 and not out[a - 1] and toks[a][0] != "edge":
        a -= 1
    while b < len(toks) and not out[b] and toks[b - 1][0] != "edge":
        b += 1
    return [("tag", "", True) if far else t for t, far in zip(toks, out)], a, b


def main_text(page: str | None, weights: dict[str, float]) -> str:
    toks, a, b = region(tokens(page), weights)
    blocks: list[list[str]] = [[]]
    for kind, text, fresh in toks[a:b]:
        if kind in ("word", "link"):
            blocks[-1].append(text)
        elif fresh and blocks[-1]:
            blocks.append([])
    return " ".join(t for t in (" ".join("".join(x).split()) for x in blocks) if t)


def _whole_blocks(toks: list, a: int, b: int) -> tuple[int, int]:
    """Widen a region to the ends of the blocks that it cuts."""
    while a > 0 and not toks[a - 1][2]:
        a -= 1
    while b < len(toks) and not toks[b][2]:
        b += 1
    return a, b


def labelled_sample(pages: DataFrame, most: int = TRAIN_PAGES, chars: int = TRAIN_CHARS) -> list[tuple[str, str]]:
    """(page, its article) of up to ``most`` pages of the table that hold one plain ``article`` element and have up to
    ``chars`` characters: of each of ``most`` hash classes of page_id the page of the smallest hash, and of its rows the
    smallest."""
    mark = F.xxhash64(F.lit("html"), F.col("page_id"))
    own = pages.filter(F.length("html") <= chars).filter(F.expr("size(split(lower(html), '<article')) = 2"))
    marks = [r.mark for r in own.groupBy(F.pmod(mark, F.lit(most)).alias("class")).agg(F.min(mark).alias("mark")).collect()]
    if not marks:
        return []
    rows = own.select(mark.alias("mark"), "html").filter(F.col("mark").isin(marks)).groupBy("mark").agg(F.min("html").alias("html")).orderBy("mark").collect()
    found = ((r.html, _ARTICLE.search(r.html)) for r in rows)
    return [(page, m[1]) for page, m in found if m]


def extract_text(pages: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """page_id, url, text and n_chars (code points) of every page of ``pages`` (page_id, url, html).

    Weights that are not given are learned from a bounded sample of the table's pages that mark their article, and a
    few pages that come with this module.
    """
    weights = weights or learn_weights(labelled_pages() + labelled_sample(pages))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "html", 16_000_000):
            texts = [main_text(x.as_py(), weights) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
