"""Main-text extraction from HTML by two-pass block rules."""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SCHEMA = "page_id long, text string, n_blocks int, n_kept int"

STOPWORDS = frozenset(
    """a about after all an and are as at be been but by can for from had has have he her his if in into is it its more no not of on or she that the their
    there they this to was we were what when which who will with would you
    aber als am an auch auf aus bei bin bis das dass dem den der des die ein eine einem einen einer er es für haben hat ich im in ist mit nach nicht noch nur oder sein sich sie sind und von war wie wird zu zum zur über
    al como con de del el ella en era es esta este fue ha han la las le lo los más me mi muy no o para pero por que se si sin sobre son su sus también un una y ya
    au aux avec ce ces cette dans de des du elle en est et il ils je la le les leur lui mais ne nous on ou par pas plus pour qu que qui sa se ses son sont sur un une vous à été""".split()
)
SKIP = frozenset("script style noscript template svg math head title iframe object select option textarea button".split())
BLOCK = frozenset(
    """address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main
    menu nav ol p pre section summary table tbody td tfoot th thead tr ul""".split()
)
_NAME = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*)")
#: A tag without < or > in quoted values; possessive, so that a failure costs what lies before the next < alone.
_USUAL = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*+)(?:[^<>\"']++|\"[^\"<>]*+\"|'[^'<>]*+')*+>")
_EVENT = re.compile("[>\"']")
_CLOSE = {t: re.compile(rf"</{t}\s*>", re.I) for t in SKIP}
_WORD = re.compile(r"[^\W\d_]+")
_SPACE = re.compile(r"\s+")


@dataclass(frozen=True)
class Rules:
    """Lengths in characters; densities are shares of words (stop words) and of characters (links)."""

    short: int = 70
    long: int = 200
    stop_low: float = 0.12
    stop_high: float = 0.20
    link_high: float = 0.20
    #: How many blocks away a heading finds the good text it belongs to.
    heading_reach: int = 200


@dataclass
class Block:
    text: str
    link_chars: int
    heading: bool


class Scanner:
    """Tags of a page from left to right, in time that grows with the page alone, however broken it is.

    A tag ends at the first > outside quotes; a < from which there is none is text.  Scans that reach an opening
    quote at the same place go on alike, so a quote from which the end was not found is never scanned again.
    """

    def __init__(self, html: str):
        self.html, self.size = html, len(html)
        self.dead: set[int] = set()
        self.looked, self.event = 0, -1  # no quote and no > in html[looked:event]
        self.unclosed: set[str] = set()

    def _first_event(self, at: int) -> int:
        if not self.looked <= at <= self.event:
            m = _EVENT.search(self.html, at)
            self.looked, self.event = at, m.start() if m else self.size
        return self.event

    def _end_of_tag(self, at: int) -> int:
        """Where the tag whose attributes begin at `at` ends, -1 if it doesn't."""
        html, opened, at = self.html, [], self._first_event(at)
        while at < self.size:
            c = html[at]
            if c == ">":
                return at + 1
            if at in self.dead:
                break
            opened.append(at)
            close = html.find(c, at + 1)
            if close < 0:
                break
            m = _EVENT.search(html, close + 1)
            at = m.start() if m else self.size
        self.dead.update(opened)
        return -1

    def next_tag(self, at: int) -> tuple[int, int, str, bool] | None:
        """(start, end, name, closing) of the next tag, name "" of comments and declarations; None if there is none."""
        html = self.html
        while (start := html.find("<", at)) >= 0:
            if m := _USUAL.match(html, start):
                return start, m.end(), m.group(1).lower(), html[start + 1] == "/"
            if html.startswith("<!--", start) or html.startswith("<![CDATA[", start):
                mark = "-->" if html.startswith("<!--", start) else "]]>"
                end = html.find(mark, start + 4 if mark == "-->" else start + 9)
                return start, self.size if end < 0 else end + 3, "", False
            if html.startswith(("<!", "<?"), start):
                end = html.find(">", start)
                return start, self.size if end < 0 else end + 1, "", False
            m = _NAME.match(html, start)
            if m and (end := self._end_of_tag(m.end())) >= 0:
                return start, end, m.group(1).lower(), html[start + 1] == "/"
            at = m.end() if m else start + 1
        return None

    def behind(self, tag: str, at: int) -> int:
        """Where the next closing tag of that name ends, -1 if none follows."""
        if tag in self.unclosed:
            return -1
        m = _CLOSE[tag].search(self.html, at)
        if not m:
            self.unclosed.add(tag)
        return m.end() if m else -1


def blocks(html: str) -> list[Block]:
    """Runs of text between block-level tags; scripts, styles, titles and comments are left out."""
    out: list[Block] = []
    parts: list[str] = []
    links = link_chars = 0
    heading = False
    scan = Scanner(html)

    def flush() -> None:
        text = _SPACE.sub(" ", "".join(parts)).strip()
        if text:
            out.append(Block(text, min(len(text), link_chars), heading))
        parts.clear()

    at = 0
    while True:
        found = scan.next_tag(at)
        raw = html[at : found[0]] if found else html[at:]
        if raw:
            text = entities.unescape(raw) if "&" in raw else raw
            parts.append(text)
            if links:
                link_chars += len(_SPACE.sub(" ", text).strip())
        if not found:
            break
        start, at, tag, closing = found
        if not tag:
            continue
        if tag in SKIP:
            # The head may hold nothing but skipped tags, which are dealt with one by one; its own text is none.
            if not closing and tag != "head" and html[at - 2] != "/":
                end = scan.behind(tag, at)
                # A skipped tag that is never closed ends at the next tag, so that it can't swallow the page.
                at = end if end >= 0 else at
            continue
        if tag == "a":
            links = 0 if closing else 1
        elif tag in BLOCK:
            flush()
            links = link_chars = 0
            if tag in ("h1", "h2", "h3", "h4", "h5", "h6"):
                heading = not closing
            elif not closing and tag in ("p", "div", "li", "td", "article", "section"):
                heading = False
    flush()
    return out


def stop_density(text: str) -> float:
    found = _WORD.findall(text.lower())
    return sum(w in STOPWORDS for w in found) / len(found) if found else 0.0


def first_pass(block: Block, rules: Rules) -> str:
    """good, bad, short or near, from the block alone."""
    size = len(block.text)
    link = block.link_chars / size
    if link > rules.link_high:
        return "bad"
    if "\xa9" in block.text or "copyright" in block.text.lower():
        return "bad"
    if size < rules.short:
        return "bad" if block.link_chars else "short"
    density = stop_density(block.text)
    if density >= rules.stop_high:
        return "good" if size > rules.long else "near"
    return "near" if density >= rules.stop_low else "bad"


def second_pass(found: list[Block], rules: Rules) -> list[str]:
    """Final labels: short and near blocks inherit from the nearest decided ones, the page's ends counting as bad."""
    n = len(found)
    first = [first_pass(b, rules) for b in found]
    before, after = ["bad"] * n, ["bad"] * n
    near_before, near_after = [False] * n, [False] * n
    last, near = "bad", False
    for i in range(n):
        before[i], near_before[i] = last, near
        if first[i] in ("good", "bad"):
            last, near = first[i], False
        elif first[i] == "near":
            near = True
    last, near = "bad", False
    for i in range(n - 1, -1, -1):
        after[i], near_after[i] = last, near
        if first[i] in ("good", "bad"):
            last, near = first[i], False
        elif first[i] == "near":
            near = True
    labels = list(first)
    for i, label in enumerate(first):
        if label == "near":
            labels[i] = "bad" if before[i] == after[i] == "bad" else "good"
        elif label == "short":
            if before[i] == after[i]:
                labels[i] = before[i]
            else:  # between good and bad: near-good text on the bad side decides
                labels[i] = "good" if (near_before[i] if before[i] == "bad" else near_after[i]) else "bad"
    # A heading goes with the good text that follows it.
    away, seen = 0, False
    for i in range(n - 1, -1, -1):
        if labels[i] == "good" and not found[i].heading:
            seen, away = True, 0
        elif seen:
            if found[i].heading and first[i] in ("short", "near") and away <= rules.heading_reach:
                labels[i] = "good"
            away += len(found[i].text)
            if labels[i] == "bad" and first[i] == "bad":
                seen = False
    return labels


def extract(html: str | None, rules: Rules = Rules()) -> tuple[str, int, int]:
    """(main text with a line for each kept block, blocks, kept blocks)."""
    if not html:
        return "", 0, 0
    found = blocks(html)
    kept = [b.text for b, label in zip(found, second_pass(found, rules), strict=True) if label == "good"]
    return "\n".join(kept), len(found), len(kept)


def extract_pages(pages: DataFrame, rules: Rules = Rules(), id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """(page_id, text, n_blocks, n_kept) for every page.

    Pass one labels each block by length, stop-word density and link density: good, bad, near-good or short.
    Pass two gives near-good and short blocks the label of their nearest decided neighbours on both sides, the
    page's ends being bad; a short block between unlike neighbours is good only if near-good text lies
    towards the bad one; headings follow the good text below them.

    Narrow, row by row in Arrow batches.  Null and empty pages give an empty text and no blocks; broken markup
    is read as far as it goes; null and repeated ids keep their rows; an empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [extract(h.as_py(), rules) for h in batch.column(1)]
            text, n, kept = zip(*got, strict=True) if got else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(text, pa.string()), pa.array(n, pa.int32()), pa.array(kept, pa.int32())], names=["page_id", "text", "n_blocks", "n_kept"])

    return pages.select(F.col(id_col).try_cast("long").alias("page_id"), F.col(html_col).cast("string").alias("html")).mapInArrow(run, SCHEMA)
