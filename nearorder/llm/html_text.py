"""Main text of web pages: streamed parser events, text-to-tag ratio per line, Gaussian smoothing, threshold clustering.

A page is read once by the standard library's parser.  Its events fill lines: a line ends where a block element starts or
ends.  Each line has a ratio of its text to its tags; links' text counts as tags.  The ratios are smoothed with a Gaussian
over the neighbouring lines of the same box (boxes are the containers), and two clusters of the smoothed ratios (two means,
the best split) part high lines from low ones.

Regions are boxes.  A box weighs what its lines' smoothed ratios sum to.  From the page down, the weights of a box's parts
are split into two clusters, and those of the high one are searched on; so is a part most of whose text stands in high
lines, if it isn't far lighter than the heaviest.  A box most of whose weight is in lines of its own, and an article or
main, is content.  In it, all lines but those that consist of links are kept, so that no short line of an article is lost;
so are the boxes in it.  List items, definitions, details and table cells of one line are lines of the box around them.

Names are evidence only, as factors of the ratios: text in an article or main counts ``FOR`` times; text in elements
meant for what stands around an article (nav, footer, form and the like), or in boxes whose class, id or role says advert,
comment or notice, a ``FOR`` times less than half.  Such a box in a content box is dropped unless its lines are high ones
all the same.  Elements that can't hold visible text (scripts, styles, widgets, hidden ones) are never read.

Defined results: a null html is empty; an empty or textless page gives an empty text and 0, and so does a page with some
words in boxes with evidence against them and nothing else; unclosed and stray tags are closed as browsers do; white
space within a line becomes one space; nothing is cut, whatever the length; repeated rows each get theirs; other columns
are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from html.parser import HTMLParser
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from nearorder.llm.common import Query, slices, table

# Element names by their role, and words in class, id or role that speak against article text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINER = frozenset("article aside body dd details dialog div figure footer form header html li main menu nav section td".split())
#: Containers that are no boxes of their own, those that are content as a whole, and the page itself.
FLOW, WHOLE, PAGE = frozenset("dd details li".split()), frozenset("article main".split()), frozenset(["", "html", "body"])
UNSEEN = frozenset("applet audio button canvas datalist embed frame frameset head iframe input map noembed noframes noscript object optgroup option script select style svg template textarea title video".split())
AROUND = frozenset("aside dialog footer form header menu nav".split())
SELF_CLOSING = {"p": BLOCK, "li": frozenset({"li"}), "dt": frozenset({"dt", "dd"}), "dd": frozenset({"dt", "dd"}), "option": frozenset({"option"}), "tr": frozenset({"tr"}), "td": frozenset({"td", "th", "tr"}), "th": frozenset({"td", "th", "tr"}), "head": frozenset({"body"})}
MARKS = frozenset(
    "ad ads adv advert advertisement adverts advertising alert banner breadcrumb breadcrumbs byline comment comments complementary consent contentinfo cookie cookies copyright disclaimer discussion disqus footer gdpr legal login masthead menu menubar modal nav navbar navigation newsletter notice notices notification pagination paywall popup promo promoted promotion related replies reply respond rss search share sharing sidebar sidenav signup skip social sponsor sponsored subscribe subscription tags toc toolbar topbar warning widget".split()
)
#: Factors of ratios by names, and the least weight of a page that has only boxes with evidence against them.
FOR, AGAINST, LEAST = 16.0, 1 / 32, 16.0
SIGMA, REACH = 1.5, 4
#: How often a part of high lines may fit into the heaviest part: where a page is first split, and further in.
FIRST, INNER = 2, 16
SPACE = re.compile(r"\s+")


class Line:
    __slots__ = ("box", "linked", "parts", "tags")

    def __init__(self, box: int) -> None:
        self.parts: list[str] = []
        self.tags = self.linked = 0
        self.box = box


class Box(NamedTuple):
    name: str
    around: int
    #: Whether names speak against it or a box around it, and the factor of its lines' ratios.
    against: bool
    factor: float


class Reader(HTMLParser):
    """Lines and boxes of a page, without the elements that hold no visible text."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.lines = [Line(0)]
        self.open: list[tuple[str, bool, int]] = [("", False, 0)]  # name, unseen, box
        self.boxes: list[Box] = [Box("", 0, False, 1.0)]  # a box comes after the one around it
        self.links = 0

    def _turn(self) -> None:
        box = self.open[-1][2]
        if self.lines[-1].parts:
            self.lines.append(Line(box))
        else:
            self.lines[-1].box = box

    def _close(self, to: int) -> None:
        gone, box = self.open[to:], self.open[-1][2]
        del self.open[to:]
        self.links -= sum(name == "a" for name, _, _ in gone)
        if box != self.open[-1][2] or any(name in BLOCK for name, _, _ in gone):
            self._turn()

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if tag in BLOCK or tag in ("option",):
            for k in range(len(self.open) - 1, 0, -1):
                name = self.open[k][0]
                if tag in SELF_CLOSING.get(name, ()):
                    self._close(k)
                    break
                if name in CONTAINER or name in ("table", "ul", "ol", "dl"):
                    break
        unseen = self.open[-1][1]
        if tag in VOID:
            if tag == "br":
                self.handle_data(" ")
            if not unseen:
                self.lines[-1].tags += 1
            if tag == "hr":
                self._turn()
            return
        box = self.open[-1][2]
        # a site's header stands around the article, an article's own keeps its title
        against = (tag in AROUND and not (tag == "header" and any(name in WHOLE for name, _, _ in self.open))) or marked(tag, attrs)
        if (tag in CONTAINER and tag not in FLOW) or against:
            up = self.boxes[box]
            factor = (FOR if tag in WHOLE and not any(name in WHOLE for name, _, _ in self.open) else 1.0) * (AGAINST if against and not up.against else 1.0)
            self.boxes.append(Box(tag, box, against or up.against, up.factor * factor))
            box = len(self.boxes) - 1
        self.open.append((tag, unseen or tag in UNSEEN or hidden(attrs), box))
        self.links += tag == "a"
        if tag in BLOCK or box != self.open[-2][2]:
            self._turn()
        if not self.open[-1][1]:
            self.lines[-1].tags += 1

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.handle_starttag(tag, attrs)

    def handle_endtag(self, tag: str) -> None:
        for k in range(len(self.open) - 1, 0, -1):
            if self.open[k][0] == tag:
                self._close(k)
                return

    def handle_data(self, data: str) -> None:
        if not self.open[-1][1] and data:
            line = self.lines[-1]
            line.parts.append(data)
            if self.links:
                line.linked += len(data)


def marked(tag: str, attrs: list[tuple[str, str | None]]) -> bool:
    """Whether class, id or role speak against an element; those of a page's frame don't count."""
    return tag not in ("html", "body", "main", "article") and any(k in ("class", "id", "role") and not MARKS.isdisjoint(re.split(r"[^a-z]+", (v or "").lower())) for k, v in attrs)


def hidden(attrs: list[tuple[str, str | None]]) -> bool:
    return any(k == "hidden" or (k == "aria-hidden" and v == "true") or (k == "style" and re.search(r"display\s*:\s*none", v or "")) for k, v in attrs)


def smoothed(ratios: np.ndarray, box: np.ndarray) -> np.ndarray:
    """Gaussian means of each line's ratio and those of neighbouring lines of the same box."""
    total, weight = ratios.copy(), np.ones(len(ratios))
    for d in range(1, min(REACH, len(ratios) - 1) + 1):
        near = (box[d:] == box[:-d]) * np.exp(-(d**2) / (2 * SIGMA**2))
        total[d:] += near * ratios[:-d]
        weight[d:] += near
        total[:-d] += near * ratios[d:]
        weight[:-d] += near
    return total / weight


def threshold(values: np.ndarray) -> float:
    """The least value of the high one of two clusters (the split with the least squares around the two means); the least
    value of all if they don't fall apart, that is, differ by less than a factor of two."""
    v = np.sort(values)
    if v[-1] < 2 * v[0] or v[-1] <= 0:
        return float(v[0])
    n, up = np.arange(1, len(v)), np.cumsum(v)
    gain = up[:-1] ** 2 / n + (up[-1] - up[:-1]) ** 2 / n[::-1]
    return float(v[int(gain.argmax()) + 1])


def join_cells(boxes: list[Box], lines: list[Line]) -> None:
    """Gives the line of a table cell that holds no more than it to the box around."""
    held = Counter(x.box for x in lines)
    around = {b.around for b in boxes}
    for x in lines:
        if boxes[x.box].name == "td" and held[x.box] == 1 and x.box not in around:
            x.box = boxes[x.box].around


def content_lines(boxes: list[Box], box: np.ndarray, plain: np.ndarray, ratio: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which lines lie in content, and which are high: they stand in ``box``, hold ``plain`` characters outside links, and
    have the smoothed ``ratio``."""
    count, up = len(boxes), [b.around for b in boxes]
    high = ratio >= max(threshold(np.sqrt(ratio)) ** 2 - 1e-9, 1e-9)
    own, text, good = (np.bincount(box, w, count) for w in (ratio, plain, plain * high))
    weight = own.copy()
    children: list[list[int]] = [[] for _ in boxes]
    for b in range(count - 1, 0, -1):
        for sums in (weight, text, good):
            sums[up[b]] += sums[b]
        children[up[b]].append(b)
    kept, todo = np.zeros(len(box), bool), [(0, FIRST)]
    lines = np.split(np.argsort(box, kind="stable"), np.cumsum(np.bincount(box, minlength=count))[:-1])
    while todo:
        b, times = todo.pop()  # 0: all of it is content
        parts = [c for c in children[b] if not times or weight[c] > 0]
        if not times or (boxes[b].name in WHOLE and weight[b] > 0) or (boxes[b].name not in PAGE and own[b] > 0 and 2 * own[b] >= weight[b]):
            kept[lines[b]] = True
            todo += [(c, 0) for c in parts if boxes[c].against <= boxes[b].against or 2 * good[c] > text[c]]
            continue
        weights = np.array([*weight[parts], *own[[b]][own[[b]] > 0]])
        if not len(weights):
            continue
        cut = threshold(weights)
        kept[lines[b]] = high[lines[b]] | (own[b] >= max(cut, 1e-9))
        chosen = [c for c in parts if weight[c] >= min(cut, weights.max() / times if 2 * good[c] > text[c] else cut)]
        todo += [(c, INNER if len(weights) > 1 else times) for c in chosen]
    if ratio[kept].sum() < LEAST and all(boxes[b].against for b in set(box[kept].tolist())):
        kept[:] = False
    return kept, high


def main_text(html: str | None) -> str:
    reader = Reader()
    reader.feed(html or "")
    reader.close()
    lines = [(x, SPACE.sub(" ", "".join(x.parts)).strip()) for x in reader.lines]
    lines = [(x, t) for x, t in lines if t]
    if not lines:
        return ""
    join_cells(reader.boxes, [x for x, _ in lines])
    box = np.array([x.box for x, _ in lines], np.int64)
    plain = np.array([max(0, len(t) - x.linked) for x, t in lines], float)
    tags = np.array([max(1, x.tags) for x, _ in lines], float)
    factor = np.array([b.factor for b in reader.boxes])[box]
    kept, high = content_lines(reader.boxes, box, plain, smoothed(factor * plain / tags, box))
    # of lines that are links, single ones between high lines stay
    linked = np.r_[False, 2 * plain < np.array([len(t) for _, t in lines]), False]
    kept &= ~linked[1:-1] | (high & ~linked[:-2] & ~linked[2:])
    return " ".join(t for (_, t), k in zip(lines, kept, strict=True) if k)


def extract_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page."""

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 2):
            out = [main_text(h) for h in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.string()), pa.array(map(len, out), pa.int64())], ["page_id", "url", "text", "n_chars"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return pages.select("page_id", "url", "html").mapInArrow(texts, f"page_id {kind}, url string, text string, n_chars long")


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages", "page_id", "url", "html"))


QUERIES: dict[str, Query] = {"op10_html_extraction": op10_html_extraction}
