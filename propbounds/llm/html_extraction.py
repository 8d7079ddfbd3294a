"""Main text of web pages as the maximum-scoring contiguous region.

A page is read as a sequence of words and tags. Words score positive where words of their
kind of block belong to articles, tags score negative, and both weights are log odds learned
from labelled pages: pages that mark their article with exactly one ``article`` element say
which tokens lie inside. One linear scan finds the contiguous run of tokens with the largest
sum.

Inside the run some elements are left out with all they hold. Elements whose very name says
that they are no text of an article (``NEVER``: menus, footers, sidebars, forms, and headers of
the page) always are. Other elements are judged by the words of their class, id and role: each
such word has log odds from the words of text that lie below it inside and outside of labelled
articles, and ``LEAVE`` or less leaves the element out. Only for words that training has not seen
does a short list of customary names stand in (``CUSTOMARY``, matched as a whole or as the last
part of a compound: ``page-sidebar`` is a sidebar, ``share-price`` is a price). An element around
the article, or around most of the text of a page without one, is never left out for its words,
nor is a form.

Training reads at most ``SAMPLE_PAGES`` labelled pages, picked by a seeded hash of the id.
Weights are kept for features seen at least ``MIN_SEEN`` times.

Defined results: null or empty html, and pages without any positive run, give an empty text;
unclosed elements end with their parent or the page; a character reference that names
nothing stays as it is; of equal runs the first one counts; rows that repeat are extracted each
for itself; other columns are not read; an empty table gives an empty result. The work is
linear in the length of a page, however deep its elements are nested.
"""

from __future__ import annotations

import html as html_lib
import math
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.llm.texts import table

SAMPLE_PAGES = 4000
MIN_SEEN = 5
SEED = 8
CLIP = 8.0
#: Log odds of a class word at which its element is left out, and those of a customary name.
LEAVE, USUAL = -2.0, -4.0

SCHEMA = "page_id long, url string, text string, n_chars long"

#: Fixed values of HTML: elements without content, raw text elements, elements that stay
#: inside a line, and elements that hold no article text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title svg math iframe object canvas xmp".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q ruby rt rp s samp small span "
    "strike strong sub sup time tt u var wbr".split()
)
NEVER = frozenset("nav footer aside form button select dialog menu".split())
#: Customary class words, ids and roles of parts that are no article (used only where training saw none).
CUSTOMARY = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice "
    "popup modal newsletter subscribe sidebar widget related-posts related-articles recommendations share-buttons social-links "
    "comments comment comment-list replies respond disqus disqus_thread nav navbar navigation menu breadcrumb breadcrumbs pagination pager "
    "toolbar footer masthead login signup search skip-link copyright complementary contentinfo".split()
)
#: As the names of elements, these are parts of the page outside of an article only.
OUTER = frozenset(["header"])
WHOLE = frozenset("html body article main".split())
_TOKEN = re.compile(
    r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|</?[a-zA-Z](?:[^>\"']|\"[^\"]*\"|'[^']*')*(?:>|$)|[^<]+|<", re.S
)
_NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
_MARKS = re.compile(r"(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_BLANK = re.compile(r"\s+")
#: An opening tag of the left kind ends an open element of the right kinds (fixed values of HTML).
CLOSES = {
    "li": ("li", "p"),
    "dt": ("dt", "dd", "p"),
    "dd": ("dt", "dd", "p"),
    "tr": ("tr", "td", "th", "p"),
    "td": ("td", "th", "p"),
    "th": ("td", "th", "p"),
    "option": ("option",),
}
SCOPE = frozenset("ul ol dl table article section div main aside nav form blockquote body".split())


class Element:
    """An open element: what it is called, what marks it, and how many words it holds."""

    __slots__ = ("tag", "marks", "parent", "kind", "inside", "words", "holds", "out")

    def __init__(self, tag: str, marks: tuple[str, ...], parent: Element | None):
        self.tag, self.marks, self.parent = tag, marks, parent
        self.kind = tag if parent is None or tag not in INLINE or tag == "a" else parent.kind
        self.inside = tag == "article" or (parent is not None and parent.inside)
        self.words, self.holds, self.out = 0, False, False


class Token:
    """A run of text or a tag, with its feature, its block and the element it stands in."""

    __slots__ = ("feature", "n", "text", "block", "element")

    def __init__(self, feature: str, n: int, text: str | None, block: int, element: Element):
        self.feature, self.n, self.text, self.block, self.element = feature, n, text, block, element


def _marks(tag: str) -> tuple[str, ...]:
    if "=" not in tag:
        return ()
    return tuple({w.lower()[:40]: None for a, b, c in _MARKS.findall(tag) for w in (a or b or c).split()})


class _Open:
    """The stack of open elements, with the places of each name, so that nothing is searched for."""

    def __init__(self, page: Element):
        self.stack, self.places, self.scopes = [page], {}, []

    def push(self, element: Element) -> None:
        self.places.setdefault(element.tag, []).append(len(self.stack))
        if element.tag in SCOPE:
            self.scopes.append(len(self.stack))
        self.stack.append(element)

    def place(self, tag: str) -> int:
        return self.places[tag][-1] if self.places.get(tag) else -1

    def cut(self, place: int) -> None:
        """Close everything from a place on."""
        while len(self.stack) > place:
            element = self.stack.pop()
            self.places[element.tag].pop()
            if element.tag in SCOPE:
                self.scopes.pop()


def tokens_of(page: str) -> tuple[list[Token], list[Element]]:
    """Words and tags in page order, and the elements, parents first. Raw elements and comments of the page are tags."""
    out: list[Token] = []
    top = Element("body", (), None)
    elements, held = [top], _Open(top)
    block, at, end = 0, 0, len(page)
    unclosed: set[str] = set()
    while at < end:
        m = _TOKEN.match(page, at)
        piece, at = m.group(), m.end()
        here = held.stack[-1]
        if piece[0] != "<" or len(piece) == 1:
            n = len(piece.split())
            here.words += n
            out.append(Token("w@" + here.kind, n, piece, block, here))
            continue
        if piece.startswith("<![CDATA["):
            continue
        name = _NAME.match(piece)
        if not name:
            if piece.startswith("<!--"):
                out.append(Token("<!--", 1, None, block, here))
            continue
        tag = name[1].lower()
        if tag not in INLINE:
            block += 1
        if piece[1] == "/":
            out.append(Token("/" + tag, 1, None, block, here))
            if (place := held.place(tag)) > 0:
                held.cut(place)
            continue
        if tag not in INLINE:
            ended = max(held.place(t) for t in CLOSES.get(tag, ("p",)))
            if ended > (held.scopes[-1] if held.scopes else 0):
                held.cut(ended)
                here = held.stack[-1]
        if tag in RAW:
            close = None if tag in unclosed else re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            if close:
                at = close.end()
            else:
                unclosed.add(tag)
                at = end if tag in ("script", "style") else at
            out.append(Token(tag, 1, None, block, here))
            block += 1
            continue
        element = Element(tag, _marks(piece), here)
        out.append(Token(tag, 1, None, block, element))
        if tag not in VOID:
            elements.append(element)
            if not piece.endswith("/>"):
                held.push(element)
    for element in reversed(elements):
        if element.tag in ("article", "main"):
            element.holds = True
        if element.parent is not None:
            element.parent.words += element.words
    return out, elements


def settle(elements: list[Element], weights: dict[str, float]) -> None:
    """Which elements are left out, for their names, their marks or the element around them."""
    texts = [e for e in elements if e.holds]
    total = elements[0].words
    for e in texts:  # the largest text of an element around it, each element once a text that grows
        up = e.parent
        while up is not None and not up.holds and 2 * e.words >= up.words:
            up.holds, up = True, up.parent
    for e in elements:
        around = e.holds or (not texts and 2 * e.words > total)
        named = e.tag in NEVER and not (e.tag == "form" and around)
        if e.tag in OUTER and not e.inside:
            named = True
        e.out = (
            (e.parent is not None and e.parent.out)
            or named
            or (bool(e.marks) and e.tag not in WHOLE and not around and min(mark_weight(w, e.inside, weights) for w in e.marks) <= LEAVE)
        )


def mark_weight(word: str, inside: bool, weights: dict[str, float]) -> float:
    """Learned log odds of a class word; without any, what is customary."""
    learned = weights.get("m@" + word)
    if learned is not None:
        return learned
    last = re.split(r"[-_]+", word)[-1]
    known = word in CUSTOMARY or last in CUSTOMARY or (not inside and last in OUTER)
    return USUAL if known else 0.0


def count_features(page: str) -> Counter:
    """How often each feature lies inside and outside of the article.

    A class word counts the words of text below it. Words and tags below an element that is out
    by its name, or outside below a marked one, say nothing about their own kind.
    """
    tokens, elements = tokens_of(page)
    settle(elements, {})
    seen: Counter = Counter()
    marked = {}
    for e in elements:
        marked[id(e)] = bool(e.marks and e.tag not in WHOLE) or (e.parent is not None and marked[id(e.parent)])
        for w in e.marks if e.tag not in WHOLE else ():
            seen["m@" + w, e.inside] += e.words
    for t in tokens:
        if not t.element.out and (t.element.inside or not marked.get(id(t.element), False)):
            seen[t.feature, t.element.inside] += t.n
        elif t.text is not None:
            seen["", t.element.inside] += t.n  # for the totals alone
    return seen


def weights_from(counts: dict[tuple[str, bool], int]) -> dict[str, float]:
    """Log odds of lying inside an article; tags never above zero, words of seen blocks within bounds."""
    total = {side: sum(n for (f, s), n in counts.items() if s == side and not f.startswith("m@")) for side in (True, False)}
    if not total[True] or not total[False]:
        return {}
    odds = {}
    for feature in {f for f, _ in counts if f}:
        a, b = counts.get((feature, True), 0), counts.get((feature, False), 0)
        if a + b < MIN_SEEN:
            continue
        x = math.log((a + 0.5) / (total[True] + 1)) - math.log((b + 0.5) / (total[False] + 1))
        x = max(-CLIP, min(CLIP, x))
        if feature.startswith("w@"):
            x = max(0.05, min(x, 2.0)) if x > 0 else min(x, -0.05)
        elif not feature.startswith("m@"):
            x = min(x, -0.05)
        odds[feature] = x
    return odds


def labelled_counts(pages: DataFrame) -> dict[tuple[str, bool], int]:
    """Feature counts over the bounded sample; as many rows as its pages have kinds of tags and marks."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: Counter = Counter()
        for pdf in batches:
            for page in pdf["html"]:
                seen.update(count_features(page))
        rows = [(f, side, n) for (f, side), n in seen.items()]
        yield pd.DataFrame(rows, columns=["feature", "inside", "n"])

    marked = pages.where(F.lower("html").rlike(r"(?s)<article.*</article"))
    n = marked.count()
    if not n:
        return {}
    near = (
        marked.withColumn("_h", F.xxhash64(F.lit(SEED), F.col("page_id")))
        .where(F.pmod("_h", F.lit(1_000_000)) < F.lit(4e6 * SAMPLE_PAGES / n))
        .where(
            (F.regexp_count(F.lower("html"), F.lit("<article")) == 1)
            & (F.regexp_count(F.lower("html"), F.lit("</article")) == 1)
        )
    )
    # Only hashes are ranked; the pages themselves stay where they are read.
    last = near.select("_h").orderBy("_h").limit(SAMPLE_PAGES).agg(F.max("_h")).first()[0]
    sample = near.where(F.col("_h") <= F.lit(last)).select("html")
    found = (
        sample.mapInPandas(run, "feature string, inside boolean, n long")
        .groupBy("feature", "inside")
        .agg(F.sum("n").alias("n"))
        .where(F.col("n") >= 1)
        .collect()
    )
    return {(r["feature"], r["inside"]): r["n"] for r in found}


def best_region(scores: list[float]) -> tuple[int, int]:
    """Ends of the contiguous run with the largest positive sum; the first one on ties."""
    best, run, start, found = 0.0, 0.0, 0, (0, 0)
    for i, x in enumerate(scores):
        if run <= 0:
            run, start = 0.0, i
        run += x
        if run > best:
            best, found = run, (start, i + 1)
    return found


#: Scores of what training has not seen: a word, a tag; and of words and tags that are left out
#: of the text anyway, which may be crossed at little cost but never lengthen a region.
NEW_WORD, NEW_TAG, LEFT_OUT = 1.0, -0.1, -0.25


def score(token: Token, weights: dict[str, float]) -> float:
    if token.element.out:
        return LEFT_OUT * token.n
    w = weights.get(token.feature)
    if token.text is None:
        return NEW_TAG if w is None else w
    return (NEW_WORD if w is None else w) * token.n


def extract(page: str | None, weights: dict[str, float]) -> str:
    if not page:
        return ""
    tokens, elements = tokens_of(page)
    settle(elements, weights)
    a, b = best_region([score(t, weights) for t in tokens])
    blocks: dict[int, list[str]] = {}
    for t in tokens[a:b]:
        if t.text is not None and not t.element.out:
            blocks.setdefault(t.block, []).append(t.text)
        elif t.feature in ("br", "wbr"):
            blocks.setdefault(t.block, []).append(" ")
    done = (_BLANK.sub(" ", html_lib.unescape("".join(parts))).strip() for parts in blocks.values())
    return "\n\n".join(x for x in done if x)


def extract_pages(pages: DataFrame, weights: dict[str, float]) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            texts = [extract(h if isinstance(h, str) else None, weights) for h in pdf["html"]]
            yield pd.DataFrame(
                {"page_id": pdf["page_id"], "url": pdf["url"], "text": texts, "n_chars": [len(t) for t in texts]}
            )

    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInPandas(run, SCHEMA)


def op8_html_extraction(spark, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return extract_pages(pages, weights_from(labelled_counts(pages)))
