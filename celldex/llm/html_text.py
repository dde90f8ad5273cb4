"""Main text of web pages by two passes of block rules.

A page is read once as a stream of tags and texts and cut into blocks at block-level tags.

Pass 1 looks at each block alone, wherever it stands. Bad: blocks in containers that the markup itself
says are not content (``container``: scripts, menus, forms, hidden parts, and parts whose class, id or
role names an advert, notice, side bar or reader comments; such prose has the densities of an article),
blocks that are mostly links (``links``), short blocks with a copyright sign outside an article
(``rights``). Good: long blocks dense in stop words (``text``). All others, short or poor in stop words,
stay open.

A page's article marks are one vote on top: where the marked parts hold at least half of the code points
that pass 1 found good, the page's other blocks are bad (``outside``); cards that are marked as articles
beside a longer text do not win that vote, and then the mark says nothing.

Pass 2 gives every open block the label of its nearest decided neighbours in the same part of the page
(``neighbours``): the one label if both sides agree, otherwise that of the nearer one, good in a tie. A
heading looks ahead first. Open blocks of a part without any decided block are good (``alone``).
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import prepare

# Names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rb rp rt rtc ruby s samp small span strike strong sub sup time tt u var wbr img".split()
)
NEVER = frozenset("head script style noscript template svg math nav footer aside form button select option textarea iframe object canvas audio video dialog menu title".split())
ARTICLE = frozenset(("article", "main"))
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
PARTS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promoted banner cookie cookies notice notices consent gdpr popup modal overlay newsletter subscribe signup"
    " sidebar menu nav navbar navigation breadcrumb breadcrumbs footer masthead topbar toolbar share sharing social related recommended recommendations comment comments disqus replies"
    " pagination pager widget widgets login search".split()
)
#: Of these, what an article element itself may be; and words of layouts that only have such a part.
EXTRAS = frozenset("ad ads advert advertisement sponsored promo promoted comment comments replies related recommended".split())
LAYOUT = frozenset("has with no without".split())
# Frequent function words of the languages served.
STOP_WORDS = frozenset(
    "the of and to in a is that for it was on with as be by at this from or are an not have has he they his her which but we you all their one had were been will would there can more if no so"
    " der die das und in den von zu ist mit des sich auf für im dem nicht ein eine als auch es an werden aus er hat dass sie nach wird bei einer um am sind noch wie einem über einen so zum war haben nur oder aber vor zur bis mehr durch"
    " le la les de des du un une et en est que qui dans pour par sur pas au aux plus ce cette il elle ne se sont avec son sa ses ou mais comme nous vous leur été être ont"
    " el los las del y una con por para se no al lo su es como más pero sus ha son fue o este si sobre entre cuando muy sin ser también hasta hay donde".split()
)

#: Code points of a short block, share of linked code points of a bad block, share of stop words of a good one,
#: share of the good code points that wins the vote of the article marks.
SHORT, LINKED, STOPS, MARKED = 60, 0.5, 0.15, 0.5

_TOKEN = re.compile(
    r"""<!--(?:.*?-->|.*\Z)|<!\[CDATA\[.*?\]\]>|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>""",
    re.S,
)
_ATTR = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")
_WORD = re.compile(r"[^\W\d_]+")


def _never(name: str, attrs: str, in_article: bool) -> bool:
    if name in NEVER:
        return True
    if name == "header" and not in_article:
        return True
    if not attrs or "=" not in attrs and "hidden" not in attrs:
        return False
    for key, value in _ATTR.findall(attrs):
        key, value = key.lower(), value.strip("\"'").lower()
        if key in ("class", "id"):
            words = set(re.split(r"[\s_-]+", value))
            named = words & (EXTRAS if name in ARTICLE else PARTS)
            if "header" in words and not in_article and name not in INLINE:
                named = words
            if named and name not in ("html", "body") and not words & LAYOUT:
                return True
        elif (key == "role" and value in ROLES) or (key == "hidden" and value != "until-found") or (key == "aria-hidden" and value == "true"):
            return True
        elif key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
            return True
    return False


class Block:
    __slots__ = ("article", "heading", "linked", "never", "parts", "text")

    def __init__(self, never: bool, article: bool, heading: bool):
        self.never, self.article, self.heading, self.linked, self.text = never, article, heading, 0, ""
        self.parts: list[str] = []


def blocks(page: str) -> list[Block]:
    """The blocks in page order: text, whether in a container that is never content, whether in a marked
    article, whether a heading, and linked code points.

    Character references are decoded; white space inside a block is one space; empty blocks are
    left out. Tags that nobody closes end with what they stand in.
    """
    out: list[Block] = []
    stack: list[tuple[str, bool, bool, bool]] = []  # name, never, article, link
    never = article = link = False
    now: Block | None = None
    pos = 0

    def add(raw: str) -> None:
        nonlocal now
        if now is None:
            now = Block(never, article, any(x[0] in HEADINGS for x in stack))
            out.append(now)
        said = html.unescape(raw) if "&" in raw else raw
        now.parts.append(said)
        if link:
            now.linked += len(said)

    n = len(page)
    while pos < n:
        m = _TOKEN.search(page, pos)
        if m is None:
            tail = page[pos:]
            cut = re.search(r"<[/!a-zA-Z][^<]*\Z", tail)  # a tag that the page's end cuts off
            add(tail[: cut.start()] if cut else tail)
            break
        if m.start() > pos:
            add(page[pos : m.start()])
        pos = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            at = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), -1)
            if at >= 0 and (name not in INLINE or all(x[0] in INLINE for x in stack[at:])):
                _, never, article, link = stack[at]
                del stack[at:]
        elif name not in VOID:
            if name in RAW:
                end = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, pos)
                pos = end.end() if end else n
                if name not in INLINE:
                    now = None
                continue
            if name == "body":  # the head ends here, closed or not
                stack.clear()
                never = article = link = False
            elif name == "p":
                while stack and stack[-1][0] in INLINE | {"p"} and any(x[0] == "p" for x in stack):
                    _, never, article, link = stack.pop()
            stack.append((name, never, article, link))
            if not m[3].endswith("/") or name in INLINE:
                never = never or _never(name, m[3], article)
                article = article or name in ARTICLE
                link = link or name == "a"
            else:
                stack.pop()
        if name == "br":
            if now is not None:
                now.parts.append(" ")
        elif name not in INLINE:
            now = None
        elif now is not None and now.never != never:
            now = None
    for b in out:
        b.text = " ".join("".join(b.parts).split())
    return [b for b in out if b.text]


def _alone(b: Block) -> tuple[bool, str] | None:
    """Pass 1: label and rule of a block by itself, or None."""
    if b.linked > LINKED * len(b.text):
        return False, "links"
    if b.never:
        return False, "container"
    if len(b.text) < SHORT:
        return (False, "rights") if not b.article and "\xa9" in b.text else None
    words = _WORD.findall(b.text.lower())
    stops = sum(w in STOP_WORDS for w in words) / len(words) if words else 0.0
    return (True, "text") if stops >= STOPS else None


def decide(found: list[Block]) -> list[tuple[bool, str]]:
    """For each block: is it content, and by which rule?"""
    label = [_alone(b) for b in found]
    good = [(b.article, len(b.text)) for b, x in zip(found, label, strict=True) if x and x[0]]
    inside = sum(n for article, n in good if article)
    if any(b.article and not b.never for b in found) and inside >= MARKED * sum(n for _, n in good):
        label = [(False, "outside") if not b.article and (x is None or x[0]) else x for b, x in zip(found, label, strict=True)]
    part = [(b.never, b.article) for b in found]
    near: dict[int, list[tuple[int, bool] | None]] = {1: [None] * len(found), -1: [None] * len(found)}
    for step, order in ((1, range(len(found))), (-1, range(len(found) - 1, -1, -1))):
        seen: tuple[int, bool] | None = None
        for i in order:
            if 0 <= i - step < len(found) and part[i] != part[i - step]:
                seen = None
            known = label[i]
            if known is not None:
                seen = (i, known[0])
            elif seen is not None:
                near[step][i] = (abs(seen[0] - i), seen[1])
    out = []
    for i, known in enumerate(label):
        if known is None:
            behind, ahead = near[1][i], near[-1][i]
            if found[i].heading and ahead is not None:
                known = ahead[1], "neighbours"
            elif behind is not None or ahead is not None:
                known = min((x[0], not x[1]) for x in (behind, ahead) if x is not None)[1] is False, "neighbours"
            else:
                known = True, "alone"
        out.append(known)
    return out


def main_text(page: str | None) -> str:
    """The blocks that are content, joined by one space; null or empty page: empty."""
    found = blocks(page or "")
    return " ".join(b.text for b, (keep, _) in zip(found, decide(found), strict=True) if keep)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every row; no shuffle.

    Null and empty pages give empty texts, a page without any tag is one block; repeated rows give
    repeated rows, null ids and urls stay null, an empty table gives an empty table. Other columns are
    not read, whatever their names.
    """
    prepare(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    src = pages.select(pages["page_id"].cast("long").alias("page_id"), pages["url"].cast("string").alias("url"), pages["html"].alias("html"))
    return src.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def rule_counts(pages: DataFrame) -> DataFrame:
    """rule, content, n_blocks, n_chars: how many blocks each rule decided, over all pages."""
    prepare(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[str, bool], list[int]] = {}
        for batch in batches:
            for page in batch.column(0).to_pylist():
                found = blocks(page or "")
                for b, (keep, rule) in zip(found, decide(found), strict=True):
                    mine = held.setdefault((rule, keep), [0, 0])
                    mine[0] += 1
                    mine[1] += len(b.text)
        rows = [(*k, *v) for k, v in held.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.bool_(), pa.int64(), pa.int64()))], names=["rule", "content", "n_blocks", "n_chars"])

    got = pages.select("html").mapInArrow(run, "rule string, content boolean, n_blocks long, n_chars long")
    return got.groupBy("rule", "content").agg(F.sum("n_blocks").alias("n_blocks"), F.sum("n_chars").alias("n_chars"))
