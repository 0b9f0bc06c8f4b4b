"""Main text of web pages by a maximum-scoring subsequence of words and tags.

A page becomes a sequence of tags and words. A word is worth its prior and what the features around it add: the names,
classes, ids and roles of the elements that it stands in, its block, and whether the page marks an article that it lies in or
out of. Tags cost. Weights are log odds of lying inside the article, over labelled pages (those that mark an article or main
part), added to priors for usual names; evidence moves a prior and never turns round one that speaks against an element.

Two sums decide. An element whose own features speak against it is hidden if what it holds adds up to less than nothing: no single class hides
words that outweigh it. Then one scan finds the contiguous stretch of largest sum, in which a hidden element is one cost; its words
without the hidden ones are the main text. Features of layout wrappers do not reach into an article that stands in them.

A page is read once: every search for an end remembers that there is none, so broken markup costs no more than sound markup.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, tidied

#: Labelled pages that weights are taken from, at most about so many, and features that are kept.
FIT_PAGES, FIT_FEATURES = 4000, 5000
#: Elements whose content is no text of the page, elements that begin a block, elements without an end, elements that are no article text.
RAW = frozenset("script style title textarea noscript template iframe select button".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "head header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
ASIDE = frozenset("nav header footer aside form menu head dialog".split())
#: Parts of class names and ids, and roles, that usually speak against article text, that do so weakly, and that speak for it.
AGAINST = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion sidebar menu nav navbar navigation breadcrumb breadcrumbs header footer comment comments "
    "disqus cookie cookies consent notice popup modal overlay share sharing related recommended newsletter subscribe signup login widget pagination pager toolbar masthead copyright".split()
)
WEAKLY = frozenset("social side search legal alert banner reply replies respond notices".split())
FOR = frozenset("article content entry post story main body text page wrap wrapper container layout has".split())
READERS = frozenset("comment comments disqus respond replies".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert".split())
_WORD, _TAG, _NAME_PRIOR, _AGAINST, _WEAKLY, _FOR = 1.0, -1.0, -3.0, -2.0, -0.8, 2.0
_INSIDE, _OUTSIDE, _BETWEEN, _MOST_HIDDEN = 1.0, -3.0, -20.0, 8.0
_TAG_NAME = re.compile(r"[a-zA-Z][\w:.-]*")
_QUOTE_OR_END = re.compile("[\"'>]")
_ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PART = re.compile(r"[\s_-]+")
_RAW_END = {name: re.compile(f"</{name}(?![\\w:.-])", re.I) for name in RAW}


def markup(page: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name, content) in page order: ``text``, ``open`` with attributes, ``close``. Comments and raw elements give nothing.

    Each search starts where an earlier one ended or is answered from memory, so the page is read a bounded number of times.
    """
    n = len(page)
    known: dict[str, int] = {}

    def find(what: str, start: int) -> int:
        at = known.get(what, -1)
        if at < start:
            at = page.find(what, start)
            known[what] = at = n if at < 0 else at
        return at

    def find_end(name: str, start: int) -> int:
        at = known.get("</" + name, -1)
        if at < start:
            m = _RAW_END[name].search(page, start)
            known["</" + name] = at = m.start() if m else n
        return at

    quoted = True  # quotes are heeded until one is found that never ends

    def tag_end(start: int) -> int:
        nonlocal quoted
        end = find(">", start)
        at = start
        while quoted and end < n:
            m = _QUOTE_OR_END.search(page, at)
            if m is None:
                quoted = False
            elif m[0] == ">":
                return m.start()
            else:
                at = page.find(m[0], m.end()) + 1
                quoted = at > 0
        return end

    text = pos = 0
    while (at := find("<", pos)) < n:
        nxt = page[at + 1 : at + 2]
        pos = at + 1
        if nxt in ("!", "?", "/") and nxt:
            if page.startswith("<!--", at):
                end = min(n, find("-->", at + 2) + 3)
            elif page.startswith("<![CDATA[", at) and find("]]>", at) < n:
                end = find("]]>", at) + 3
            else:
                end = min(n, find(">", at) + 1)
            name = _TAG_NAME.match(page, at + 2) if nxt == "/" else None
            if text < at:
                yield "text", "", page[text:at]
            if name:
                yield "close", name[0].lower(), ""
            text = pos = end
        elif nxt.isascii() and nxt.isalpha():
            if find(">", at) >= n:
                if find("<", at + 1) >= n:  # the page ends within a tag
                    if text < at:
                        yield "text", "", page[text:at]
                    return
                continue
            name = _TAG_NAME.match(page, at + 1)
            end = tag_end(name.end())
            low = name[0].lower()
            if text < at:
                yield "text", "", page[text:at]
            if low in RAW:
                close = find_end(low, end)
                end = find(">", close) if close < n else n
            else:
                yield "open", low, page[name.end() : end]
            text = pos = min(n, end + 1)
    if text < n:
        yield "text", "", page[text:]


def prior(feature: str) -> float:
    """What a feature is worth before any evidence; features are ``name:``, ``class:`` (classes and ids), ``role:`` and a value."""
    kind, _, value = feature.partition(":")
    if kind == "name":
        return _NAME_PRIOR if value in ASIDE else 0.0
    if kind == "role":
        return _AGAINST if value in ROLES else 0.0
    total = sum(_AGAINST if p in AGAINST else _WEAKLY if p in WEAKLY else _FOR if p in FOR else 0.0 for p in _PART.split(value))
    return max(_AGAINST, min(_FOR, total))


class Page:
    """A page's tokens and elements. Token: (key, text, element); ``<name`` and ``</name`` are the keys of tags, the nearest block that of text."""

    def __init__(self, page: str, weight: dict[str, float], known: dict | None = None):
        self.weight, self.known = weight, {} if known is None else known
        self.tokens: list[tuple[str, str, int]] = []
        # of each element: parent, features, sum of its own weights, of those that an article inside shakes off and of those that it does not, block, article, main, token span
        self.parent, self.features, self.own, self.soft, self.hard = [-1], [()], [0.0], [0.0], [0.0]
        self.block, self.article, self.main, self.begin, self.end = [""], [False], [False], [0], [0]
        self._read(page)
        self.end[0] = len(self.tokens)

    def _own(self, name: str, attributes: str) -> tuple[tuple[str, ...], float, float]:
        """Features of an element itself, their weights' sum, and the part that speaks of readers' comments or comes from its name."""
        found = self.known.get((name, attributes))
        if found is None:
            features = ["name:" + name] if name in ASIDE else []
            for key, a, b, c in _ATTRIBUTE.findall(attributes) if attributes else ():
                kind = "role:" if key.lower() == "role" else "class:"
                features += [kind + v for v in (a or b or c).lower().split()]
            total = firm = 0.0
            for f in dict.fromkeys(features):
                p, learnt = prior(f), self.weight.get(f, 0.0)
                w = min(p / 2, p + learnt) if p < 0 else p + learnt
                total += w
                if f.startswith("name:") or (w < 0 and not READERS.isdisjoint(_PART.split(f.partition(":")[2]))):
                    firm += w
            found = tuple(dict.fromkeys(features)), total, firm
            if len(self.known) > 20_000:
                self.known.clear()
            self.known[name, attributes] = found
        return found

    def _read(self, page: str) -> None:
        tokens = self.tokens
        stack: list[tuple[str, int, int]] = []  # name, element, place of the open paragraph that no block has interrupted
        open_names: Counter[str] = Counter()

        def shut(depth: int) -> None:
            while len(stack) > depth:
                name, element, _ = stack.pop()
                open_names[name] -= 1
                self.end[element] = len(tokens)

        for kind, name, content in markup(page):
            top = stack[-1][1] if stack else 0
            if kind == "text":
                tokens.append((self.block[top], content, top))
                continue
            if kind == "close":
                if open_names[name]:
                    depth = len(stack) - 1
                    while stack[depth][0] != name:
                        depth -= 1
                    outer = self.parent[stack[depth][1]]
                    shut(depth)
                    tokens.append(("</" + name, "", outer))
                else:
                    tokens.append(("</" + name, "", top))
                continue
            if name in BLOCKS and stack and stack[-1][2] >= 0:  # a paragraph ends where a block begins
                shut(stack[-1][2])
            if name in ("li", "dt", "dd", "tr", "td", "th", "option") and stack and stack[-1][0] == name:
                shut(len(stack) - 1)
            top = stack[-1][1] if stack else 0
            tokens.append(("<" + name, "", top))
            if name in VOID or content.endswith("/"):
                continue
            element = len(self.parent)
            features, own, firm = self._own(name, content)
            if name in ("html", "body") or (name in ("article", "main") and own > -_FOR):
                own = max(own, 0.0)
            marked = name in ("article", "main") and own >= 0
            self.parent.append(top)
            self.features.append(features)
            self.own.append(own)
            firm = max(own, firm) if own < 0 else 0.0
            self.hard.append(self.hard[top] + firm)
            self.soft.append((0.0 if marked else self.soft[top]) + own - firm)
            self.block.append(name if name in BLOCKS else self.block[top])
            inside = self.hard[top] > _AGAINST / 2
            self.article.append(self.article[top] or (name == "article" and inside))
            self.main.append(self.main[top] or (name == "main" and inside))
            self.begin.append(len(tokens))
            self.end.append(len(tokens))
            p_at = len(stack) if name == "p" else -1 if name in BLOCKS else stack[-1][2] if stack else -1
            stack.append((name, element, p_at))
            open_names[name] += 1
        shut(0)

    def marked(self) -> list[bool] | None:
        """Which elements lie in the article (or, without one, in the main part); None if the page marks neither."""
        return self.article if any(self.article) else self.main if any(self.main) else None

    def word(self, element: int) -> float:
        """What a word in an element is worth by the elements that it stands in."""
        return max(-3.0, min(3.0, _WORD + self.soft[element] + self.hard[element]))

    def hidden(self) -> tuple[list[bool], dict[int, float]]:
        """Which elements' words are no article text, and what the outermost of them cost a stretch, by their first token."""
        worth, words = [0.0] * len(self.parent), [0] * len(self.parent)  # of what an element holds, less what is hidden in it
        for key, text, element in self.tokens:
            if key[:1] == "<":
                worth[element] += _TAG
            else:
                n = len(text.split())
                words[element] += n
                worth[element] += self.word(element) * n
        marks = self.marked() or [False] * len(self.parent)
        away = [False] * len(self.parent)
        for e in range(len(self.parent) - 1, 0, -1):
            up = self.parent[e]
            away[e] = self.own[e] < 0 and worth[e] < 0
            if not away[e]:  # to what holds a marked article, the article's words are worth what the mark adds as well
                worth[up] += worth[e] + (_INSIDE * words[e] if marks[e] and not marks[up] else 0.0)
                words[up] += words[e]
        out, cost = [False], {}
        for e in range(1, len(self.parent)):
            out.append(out[self.parent[e]] or away[e])
            if away[e] and not out[self.parent[e]]:
                cost[self.begin[e]] = -min(_MOST_HIDDEN, max(-_AGAINST, -worth[e]))
        return out, cost

    def text(self) -> str:
        """Blocks of the best stretch, white space within each made one space, joined by an empty line."""
        away, cost = self.hidden()
        marks = self.marked()
        inside, outside = self.weight.get("mark:in", _INSIDE), self.weight.get("mark:out", _OUTSIDE)
        scores = []
        for i, (key, text, element) in enumerate(self.tokens):
            mark = 0.0 if marks is None else inside if marks[element] else outside
            if away[element]:
                scores.append(cost.get(i, 0.0))
            elif key[:1] == "<":
                between = _BETWEEN if key == "</article" and not self.article[element] else 0.0
                scores.append(min(-0.1, self.weight.get(key, _TAG) + mark) + between + cost.get(i, 0.0))
            else:
                worth = _WORD + self.soft[element] + self.hard[element] + self.weight.get("block:" + key, 0.0) + mark
                scores.append(max(-3.0, min(3.0, worth)) * len(text.split()))
        lo, hi = region(scores)
        blocks, run = [], []
        for key, text, element in self.tokens[lo:hi]:
            if key[:1] != "<":
                if not away[element]:
                    run.append(entities.unescape(text))
            elif key.strip("</") in BLOCKS:
                blocks.append("".join(run))
                run = []
            elif key == "<br":
                run.append(" ")
        blocks.append("".join(run))
        return "\n\n".join(t for b in blocks if (t := " ".join(b.split())))


def sequence(page: str, weight: dict[str, float] | None = None) -> list[tuple[str, str, bool]]:
    """(key, text, hidden) of each token."""
    p = Page(page, weight or {})
    away, _ = p.hidden()
    return [(key, text, away[e]) for key, text, e in p.tokens]


def region(scores: list[float]) -> tuple[int, int]:
    """First and last + 1 of the stretch of largest sum, (0, 0) if none is positive; of equal ones the first and shortest."""
    best = total = 0.0
    begin = lo = hi = 0
    for i, s in enumerate(scores):
        if total <= 0:
            total, begin = 0.0, i
        total += s
        if total > best:
            best, lo, hi = total, begin, i + 1
    return lo, hi


@tidied
def _evidence(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Words (of tags: tags) by feature, inside and outside the marked parts of labelled pages."""
    counts = Counter(), Counter()
    for b in batches:
        for page in b.column("html").to_pylist():
            p = Page(page or "", {})
            if (marks := p.marked()) is None:
                continue
            words = ([0] * len(p.parent), [0] * len(p.parent))
            for key, text, e in p.tokens:
                if key[:1] == "<":
                    counts[not marks[e]][key] += 1
                else:
                    n = len(text.split())
                    words[not marks[e]][e] += n
                    if p.soft[e] + p.hard[e] >= 0:  # what an element's own features explain is no evidence against its block
                        counts[not marks[e]]["block:" + key] += n
                    counts[not marks[e]]["mark:out" if not marks[e] else "mark:in"] += n
            for side in (0, 1):
                for e in range(len(p.parent) - 1, 0, -1):  # an element's words are its parent's too
                    for f in p.features[e]:
                        counts[side][f] += words[side][e]
                    words[side][p.parent[e]] += words[side][e]
    keys = sorted({*counts[0], *counts[1]})
    yield pa.RecordBatch.from_arrays(
        [pa.array(keys, type=pa.string()), *(pa.array([c[k] for k in keys], type=pa.int64()) for c in counts)], names=["key", "inside", "outside"]
    )


def weights(pages: DataFrame, fit_pages: int = FIT_PAGES) -> dict[str, float]:
    """Weights of the FIT_FEATURES features that most words of the sampled labelled pages have."""
    grain = 1 << 60
    share = max(1, int(min(1.0, fit_pages / max(1, pages.count())) * grain))
    sample = pages.where(F.shiftrightunsigned(F.xxhash64("page_id", "html"), 4) < share).select("html")  # by row: copies are drawn apart
    seen = sample.mapInArrow(_evidence, "key string, inside long, outside long").groupBy("key").agg(
        F.sum("inside").alias("inside"), F.sum("outside").alias("outside")
    )
    out = {}
    for r in seen.orderBy(F.desc(F.col("inside") + F.col("outside")), "key").limit(FIT_FEATURES).collect():
        odds = max(-4.0, min(4.0, math.log((r["inside"] + 1) / (r["outside"] + 1))))
        key = r["key"]
        if key.startswith("<"):
            out[key] = min(-0.1, _TAG + 0.25 * odds)
        elif key.startswith("mark:"):
            out[key] = max(_INSIDE, odds) if key == "mark:in" else min(_OUTSIDE, odds)
        else:
            out[key] = 0.5 * odds
    return out


def main_text(page: str | None, weight: dict[str, float], known: dict | None = None) -> str:
    return Page(page or "", weight, known).text()


def extract(pages: DataFrame, fit_pages: int = FIT_PAGES) -> DataFrame:
    """page_id, url, text, n_chars for each row of ``pages`` (page_id, url, html).

    A null or empty page, and one without words outside boilerplate, has the empty text. Elements that never end last to the page's end, a page
    that ends within a tag ends before it, and a ``<`` that begins no tag is text. Equal pages get equal texts, rows that repeat are kept; extra columns of ``pages`` are not read.
    """
    shared = pages.sparkSession.sparkContext.broadcast(weights(pages, fit_pages))

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict = {}
        for b in batches:
            texts = [main_text(p, shared.value, known) for p in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column("page_id"), b.column("url"), pa.array(texts, type=pa.string()), pa.array(map(len, texts), type=pa.int64())],
                names=["page_id", "url", "text", "n_chars"],
            )

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op7_html_extraction(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
