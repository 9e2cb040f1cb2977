"""Main-text extraction by the maximum-scoring subsequence of words and tags.

A page is scanned once into words and tags. Words score for and tags against; a linear scan finds the contiguous region with
the highest sum, and the words of that region whose own evidence is not against them are the text.

All weights come from labelled pages, which mark their article themselves: how often each tag stands outside articles
is its cost in the scan, and how often words under a tag, or under a word of a class, id or role, are outside is the evidence
on words there, as log odds against the page's average. Evidence of enclosing elements is summed, but for elements around
one that has evidence against it, which do not speak for what is inside; words with evidence
against them cost a little, so that the region reaches across an advert, and are not in the text. Names known for
furniture or content start with a prior worth a number of words, which the pages outweigh; only markup that is never
text (scripts, styles, form controls, hidden elements) is left out whatever the pages say. Marks of a page under
extraction are evidence like any other name.

Blocks are joined in page order by one space, white space inside a block is one space, character references are
decoded. Defined results: null or empty html gives the empty text; pages without a positive word give the empty text;
repeated rows give repeated results; unclosed elements end with the element around them; quotes that open no value are
part of their tag; other columns are ignored.
"""

from __future__ import annotations

import html as html_lib
import math
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.llm.common import load

#: About so many labelled pages are read to learn the weights; the bound is on a hash sample, not on the result.
LABELLED_PAGES = 2000
#: Names that weights are read for.
NAMES = 20_000

# Fixed values of the HTML language.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = ("script", "style", "textarea", "title", "noscript", "iframe", "template", "xmp", "noframes")
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong "
    "sub sup time tt u var wbr".split()
)
#: Never text.
BARRED_TAGS = frozenset("script style noscript template iframe object svg canvas math select button textarea input option head title audio video map".split())
FURNITURE_TAGS = frozenset("nav header footer aside form menu dialog".split())
KNOWN_TAGS = INLINE | BARRED_TAGS | FURNITURE_TAGS | VOID | frozenset(
    "html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption "
    "blockquote pre figure figcaption details summary address center hgroup fieldset legend".split()
)
#: Names that start with a prior, as (words seen inside articles, words seen outside).
PRIORS = {
    **dict.fromkeys(("tag", t) for t in FURNITURE_TAGS) | dict.fromkeys(("mark", m) for m in (
        "ad ads adv advert adverts advertisement advertising adsense banner sponsor sponsored nav navbar navigation menu menubar "
        "breadcrumb breadcrumbs masthead footer sidebar aside complementary cookie cookies consent gdpr comment comments disqus "
        "login signup newsletter subscribe subscription sharing toolbar pagination pager contentinfo"
    ).split()),
}
PRIORS = dict.fromkeys(PRIORS, (20, 800)) | {
    ("mark", m): (20, 90)
    for m in "promo promotion promoted header notice notices alert popup modal overlay reply replies respond form search share social related "
    "recommended recommendations widget skip tags dialog".split()
}
PRIORS |= {("mark", m): (400, 20) for m in "article main content post entry story articlebody".split()} | {("tag", t): (400, 20) for t in ("article", "main", "p")}
NEUTRAL = (20, 20)
#: Bounds of the evidence that one name gives; tags that are no furniture by name give little against.
LEAST, LEAST_OF_TAG, MOST = -4.0, -0.25, 2.0
#: Evidence from here down is against words.
AGAINST = -1.0
BARRED = -1000.0
ARTICLE_WORDS = ("article", "main")
#: What a word with evidence against it costs the region.
FURNITURE_WORD = -0.1
#: Elements whose start ends an open paragraph (and list items and cells end their like).
_ENDS_P = KNOWN_TAGS - INLINE - VOID - frozenset("script style noscript template iframe object svg audio video map".split())
_ENDS_LIKE = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
_SCOPE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(?P<cdata>.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(?P<end>/)?(?P<name>[a-zA-Z][^\s/>]*)(?P<attrs>(?:=\s*\"[^\"]*\"|=\s*'[^']*'|[^>])*)(?:>|\Z)",
    re.DOTALL,
)
_ATTR = re.compile(r"\b(class|id|role|hidden|style|aria-hidden|itemprop)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_PARTS = re.compile(r"[^a-zA-Z]+|(?<=[a-z])(?=[A-Z])")
_RAW_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>|\Z", re.I) for name in RAW}


def _marks(attrs: str) -> set[str]:
    """Lower-case words of class, id and role; ``hidden`` for hidden elements."""
    found: set[str] = set()
    for name, a, b, c in _ATTR.findall(attrs):
        value, name = a or b or c, name.lower()
        if name == "hidden" or (name == "aria-hidden" and value == "true"):
            found.add("hidden")
        elif name == "style":
            if re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
                found.add("hidden")
        elif name == "itemprop":
            if value == "articleBody":
                found.add("article")
        else:
            found.update(p.lower() for p in _PARTS.split(value) if p)
    return found


def events(page: str, weights: dict | None = None, counts: Counter | None = None) -> list[tuple[str, str, float, bool]]:
    """(kind, value, evidence, in_article) in page order: kind is ``t`` for text, ``o``/``c`` for tags.

    ``counts`` takes the words seen under each enclosing name, inside and outside of articles.
    """
    weights = weights or {}
    out: list[tuple[str, str, float, bool]] = []
    stack: list[tuple[str, tuple, float, bool]] = []
    active: Counter = Counter()
    total, good = 0.0, 0

    def drop(i: int) -> None:
        nonlocal total, good
        _, names, change, g = stack.pop(i)
        total -= change
        good -= g
        active.subtract(names)

    def pop_to(depth: int) -> None:
        while len(stack) > depth:
            drop(-1)

    def words(text: str) -> None:
        out.append(("t", text, total, good > 0))
        if counts is not None and total > BARRED / 2 and (n := len(text.split())):
            counts["all", "", good > 0] += n
            for kind, name in [key for key, open_ in active.items() if open_ > 0]:
                counts[kind, name, good > 0] += n

    at, n = 0, len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        text = page[at : m.start()] if m else page[at:]
        if text:
            words(text)
        if not m:
            break
        at = m.end()
        if m["cdata"] is not None:
            words(m["cdata"])
        if not m["name"]:
            continue
        name = m["name"].lower()
        if m["end"]:
            out.append(("c", name, total, good > 0))
            depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None)
            if depth is not None:
                # a stray inline end tag does not close blocks opened inside it
                if name in INLINE and any(s[0] not in INLINE for s in stack[depth + 1 :]):
                    drop(depth)
                else:
                    pop_to(depth)
            continue
        if name in _ENDS_P:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == "p":
                    pop_to(i)
                    break
                if stack[i][0] not in INLINE:
                    break
        if name in _ENDS_LIKE:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] in _ENDS_LIKE[name]:
                    pop_to(i)
                    break
                if stack[i][0] in _SCOPE[name]:
                    break
        marks = _marks(m["attrs"]) if m["attrs"].strip("/ ") else set()
        names = tuple(key for key in (("tag", tag_key(name)), *(("mark", x) for x in marks)) if active[key] <= 0)
        change = sum(weights.get(key, 0.0) for key in names)
        if name in BARRED_TAGS or "hidden" in marks:
            change += BARRED
        if change <= AGAINST:
            change -= max(total, 0.0)  # what stands around a menu or comments does not speak for them
        is_good = name in ARTICLE_WORDS or "article" in marks
        out.append(("o", name, total + change, good > 0 or is_good))
        if name in _RAW_END and not m["attrs"].endswith("/"):
            at = _RAW_END[name].search(page, at).end()
        elif name not in VOID and not m["attrs"].endswith("/"):
            stack.append((name, names, change, is_good))
            total += change
            good += is_good
            active.update(names)
    return out


def tag_key(name: str) -> str:
    return name if name in KNOWN_TAGS else "other"


def label_counts(page: str) -> Counter:
    """(kind, name, in article?) counts of a page that marks its article: tags, and words under names; empty for others."""
    counts: Counter = Counter()
    found = events(page, counts=counts)
    if not any(good for _, _, _, good in found):
        return Counter()
    for kind, value, evidence, good in found:
        if kind != "t" and evidence > BARRED / 2:
            counts["cost", tag_key(value), good] += 1
    return counts


def learn_weights(pages: DataFrame, labelled: int = LABELLED_PAGES) -> dict:
    """Weights from a hash sample of about ``labelled`` pages; see :func:`weights_of`.

    Counts are by name. Names of classes are as many as pages have, so the commonest ``NAMES`` are read, which bounds the
    model; a name beyond them has too little evidence to matter.
    """
    total = pages.count()
    share = min(1.0, labelled / max(1, total))
    chosen = pages.filter(F.pmod(F.xxhash64("page_id"), F.lit(1 << 20)) < F.lit(math.ceil(share * (1 << 20)))).select("html")

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            counts: Counter = Counter()
            for page in pdf["html"]:
                counts.update(label_counts(page or ""))
            yield pd.DataFrame([(*key, n) for key, n in counts.items()], columns=["kind", "name", "inside", "n"])

    rows = chosen.mapInPandas(count, "kind string, name string, inside boolean, n long").groupBy("kind", "name").agg(
        F.sum(F.when(F.col("inside"), F.col("n")).otherwise(0)).alias("inside"), F.sum(F.when(F.col("inside"), 0).otherwise(F.col("n"))).alias("outside")
    )
    top = rows.orderBy((F.col("inside") + F.col("outside")).desc(), "kind", "name").limit(NAMES).collect()
    return weights_of({(r["kind"], r["name"]): (r["inside"], r["outside"]) for r in top})


def weights_of(seen: dict[tuple[str, str], tuple[int, int]]) -> dict[tuple[str, str], float]:
    """Evidence of names, and costs of tags, from counts (inside articles, outside).

    Evidence is the log odds of words under a name being inside against those of all words, priors counted in. A tag
    costs half a word if it is always inside articles, and up to four the more it stands outside.
    """
    inside, outside = seen.get(("all", ""), (0, 0))
    average = math.log((inside + 20) / (outside + 20))
    weights = {}
    for key in seen.keys() | PRIORS.keys():
        if key[0] in ("tag", "mark"):
            (i, o), (pi, po) = seen.get(key, (0, 0)), PRIORS.get(key, NEUTRAL)
            # priors are odds against an even page, counts against an average one
            odds = math.log((i * math.exp(-average) + pi) / (o + po))
            least = LEAST if key[0] == "mark" or key[1] in FURNITURE_TAGS else LEAST_OF_TAG
            weights[key] = min(MOST, max(least, odds))
    for tag in KNOWN_TAGS | {"other"}:
        i, o = seen.get(("cost", tag), (0, 0))
        weights["cost", tag] = -0.5 - 3.5 * (o + 0.2) / (i + o + 1)
    return weights


def score(event: tuple[str, str, float, bool], weights: dict) -> float:
    """What a word run or a tag adds to a region. Tags cost the less, the more the names around them speak for content."""
    kind, value, evidence, _ = event
    if kind == "t":
        return (FURNITURE_WORD if evidence <= AGAINST else 1) * len(value.split())
    return weights["cost", tag_key(value)] / (1 + max(0.0, evidence)) ** 2 if evidence > AGAINST else 0.0


def region(found: list[tuple[str, str, float, bool]], weights: dict) -> tuple[int, int]:
    """First event and the one past the last of the best contiguous region."""
    best, best_at, total, start = 0.0, (0, 0), 0.0, 0
    for i, event in enumerate(found):
        total += score(event, weights)
        if total <= 0:
            total, start = 0.0, i + 1
        elif total > best:
            best, best_at = total, (start, i + 1)
    return best_at


def extract(page: str | None, weights: dict) -> str:
    """Main text of one page."""
    if not page:
        return ""
    found = events(page, weights)
    first, past = region(found, weights)
    blocks, here = [], []
    for kind, value, evidence, _ in found[first:past]:
        if kind == "t":
            if evidence > AGAINST:
                here.append(value)
        elif value not in INLINE:
            blocks.append("".join(here))
            here = []
    blocks.append("".join(here))
    return " ".join(t for b in blocks if (t := " ".join(html_lib.unescape(b).split())))


def main_text(pages: DataFrame, weights: dict | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""
    weights = weights or learn_weights(pages)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            texts = [extract(page, weights) for page in pdf["html"]]
            yield pd.DataFrame(
                {"page_id": pdf["page_id"], "url": pdf["url"], "text": texts, "n_chars": [len(t) for t in texts]}
            )

    slim = pages.select("page_id", "url", "html")
    return slim.mapInPandas(run, f"page_id {slim.schema['page_id'].dataType.simpleString()}, url string, text string, n_chars long")


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of all ``pages``."""
    return main_text(load(spark, sf_dir, "pages"))
