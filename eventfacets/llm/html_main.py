"""The main text of web pages by tag-path ratios.

A page is read once into text nodes, each with the path of block-level tags from the root to it (markup inside a block, such
as links or bold type, belongs to the block's path). Text length and punctuation are summed by path and divided by the path's
nodes. Both ratios are smoothed along the page, over the paths in the order in which they first occur, fused into one score,
and multiplied by the squared share of text outside links. Paths whose score reaches a share of the page's greatest are
content; inside an article or main element, where short paths are mostly content, a smaller share is enough.

What tags and names say is no decision but a factor of the score: FAINT for paths under an element whose class or id has a word
of menus, adverts, comments and the like, and for paths outside the articles of a page that has any. So such a path is content
only where nothing else is. Never read are elements that say what they are: menus, headers (but an article's), footers,
sidebars, forms, and what is hidden or no text.

Blocks are the block-level elements. Character references are decoded; white space inside a block becomes one space.

Defined cases: null or empty html, and pages without content, give the empty text; unclosed and cut-off tags, and quotes that
never close, are read up to the next >; pages of any length and depth take time in proportion to their length; of paths with
equal scores all are content or none; a null page_id or url keeps its row; repeated rows repeat; an empty table gives no rows;
columns other than page_id, url and html are ignored.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator
from functools import lru_cache
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import by_size, table

#: Share of the greatest path score from which a path is content, outside and inside an article.
THRESHOLD, INSIDE = 0.12, 0.01
SMOOTH = (0.25, 0.5, 0.25)
#: Factor of paths that names or an article elsewhere speak against; below INSIDE, so that such a path is no content beside a plain one.
FAINT = 0.002
#: Text length and punctuation marks a node beyond which a path is no more likely to be content.
MOST_LENGTH, MOST_MARKS = 400, 10

#: Elements by what they mean here.
RAW = frozenset("script style textarea title noscript template iframe svg math object".split())
SKIP = frozenset("head nav header footer aside form button select label fieldset menu dialog figcaption script style noscript template iframe svg math object textarea title".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
HEADING = frozenset("h1 h2 h3 h4 h5 h6".split())
CLOSES_P = BLOCK - frozenset("td th tr tbody thead tfoot body html head".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
LIST_OF = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table", "tr"}, "th": {"table", "tr"}, "option": {"select"}}
ASIDE_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo promotion menu nav navbar navigation breadcrumb breadcrumbs sidebar rail widget widgets "
    "footer masthead cookie cookies consent notice notices popup modal overlay newsletter subscribe signup login share sharing social related recommended comment comments "
    "respond replies disqus copyright legal toolbar pagination pager skip form search".split()
)
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alertdialog alert".split())
PUNCTUATION = frozenset(".,;:!?…。，、；：！？")

_VALUES = r"\"[^\"]{0,4000}\"(?=[\s/>])|'[^']{0,4000}'(?=[\s/>])"
#: Comment, section or declaration; a tag with its attributes; a tag with a broken quote, up to the next >.
_TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)(?:((?:[^>\"']++|{_VALUES})*+)(?:>|\Z)|([^>]*)(?:>|\Z))", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
_NAME_WORDS = re.compile(r"[a-z]+|[0-9]+")
_SPACE = re.compile(r"\s+")
PLAIN, WEAK, OUT = range(3)


def _kind(tag: str, attributes: str, inside: bool) -> int:
    """OUT for elements that are no content, WEAK for those that a name speaks against. inside: within an article, whose own header is content."""
    if tag in SKIP and not (inside and tag == "header"):
        return OUT
    if "=" not in attributes and "hidden" not in attributes:
        return PLAIN
    found = PLAIN
    for m in _ATTRIBUTE.finditer(attributes):
        name, raw = m[1].lower(), html.unescape(m[2] or m[3] or m[4] or "")
        value = raw.lower()
        if name == "role" and value in ASIDE_ROLES or name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and "display:none" in value.replace(" ", ""):
            return OUT
        if name in ("class", "id") and not ASIDE_WORDS.isdisjoint(_NAME_WORDS.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", raw).lower())):
            found = WEAK
    return found


class Node(NamedTuple):
    """path is -1 for white space between texts."""

    text: str
    path: int
    block: int
    link: bool


class Path(NamedTuple):
    weak: bool
    main: bool
    heading: bool


class Reader:
    """Reads a page into nodes and paths. Of each tag the places on the stack are known, so that nothing walks the stack."""

    def __init__(self):
        self.nodes: list[Node] = []
        self.paths = [Path(False, False, False)]
        self.child: dict[tuple[int, str, bool], int] = {}
        self.stack: list[tuple[str, bool, int]] = []  # tag, out, path before it
        self.places: dict[str, list[int]] = {}
        self.outs = self.block = self.path = 0

    def _open(self, tag: str) -> bool:
        return bool(self.places.get(tag))

    def _push(self, tag: str, kind: int) -> None:
        self.places.setdefault(tag, []).append(len(self.stack))
        self.stack.append((tag, kind == OUT, self.path))
        self.outs += kind == OUT
        if tag in BLOCK or kind == WEAK:
            key = (self.path, tag, kind == WEAK)
            if key not in self.child:
                of = self.paths[self.path]
                self.child[key] = len(self.paths)
                self.paths.append(Path(of.weak or kind == WEAK, of.main or tag in ("article", "main"), of.heading or tag in HEADING))
            self.path = self.child[key]

    def _pop(self) -> None:
        tag, out, self.path = self.stack.pop()
        self.places[tag].pop()
        self.outs -= out

    def _close(self, place: int) -> None:
        while len(self.stack) > place:
            self._pop()

    def _last(self, tags) -> int:
        return max((self.places[t][-1] for t in tags if self.places.get(t)), default=-1)

    def text(self, raw: str) -> None:
        if self.outs or not raw:
            return
        if raw.isspace():
            if self.nodes:
                self.nodes.append(Node(" ", -1, self.block, False))
            return
        self.nodes.append(Node(html.unescape(raw), self.path, self.block, self._open("a")))

    def tag(self, tag: str, closing: bool, attributes: str) -> None:
        if tag in BLOCK:
            self.block += 1
        if closing:
            if self._open(tag):
                self._close(self.places[tag][-1])
            return
        if tag == "br":
            self.text(" ")
        if tag in VOID or attributes.rstrip().endswith("/") and tag in ("svg", "path"):
            return
        if tag in CLOSES_P and self._open("p"):
            self._close(self.places["p"][-1])
        if tag in SIBLINGS and (near := self._last(SIBLINGS[tag])) > self._last(LIST_OF[tag] - SIBLINGS[tag]):
            self._close(near)
        if tag == "body" and self._open("head"):
            self._close(self.places["head"][-1])
        self._push(tag, _kind(tag, attributes, self._open("article") or self._open("main")))

    def read(self, page: str) -> Reader:
        at, size = 0, len(page)
        while at < size:
            m = _TOKEN.search(page, at)
            if not m:
                self.text(page[at:])
                break
            self.text(page[at : m.start()])
            at = m.end()
            if m[1] is not None:
                self.text(html.escape(m[1]))
            if m[3] is None:
                continue
            tag, closing = m[3].lower(), bool(m[2])
            self.tag(tag, closing, m[4] if m[4] is not None else m[5])
            if tag in RAW and not closing:  # its content is no markup
                end = _end_of(tag).search(page, at)
                self._pop()
                at = end.end() if end else size
        return self


@lru_cache(maxsize=32)
def _end_of(tag: str) -> re.Pattern:
    return re.compile(rf"</{tag}\b[^>]*>", re.I)


def path_scores(nodes: list[Node], paths: list[Path]) -> dict[int, float]:
    """The fused ratio of each path that has text, in order of first occurrence, with the factors of names and links."""
    sums: dict[int, list[float]] = {}
    for n in nodes:
        if n.path >= 0:
            s = sums.setdefault(n.path, [0, 0, 0, 0])
            length = len(n.text.strip())
            s[0] += length
            s[1] += sum(map(n.text.count, PUNCTUATION))
            s[2] += 1
            s[3] += length * n.link
    order = list(sums)
    long, marks = ([min(most, sums[p][k] / sums[p][2]) for p in order] for k, most in ((0, MOST_LENGTH), (1, MOST_MARKS)))
    has_main = any(paths[p].main and not paths[p].weak for p in order)

    def smooth(x: list[float]) -> list[float]:
        return [sum(w * x[min(max(i + d, 0), len(x) - 1)] for w, d in zip(SMOOTH, (-1, 0, 1))) for i in range(len(x))]

    out = {}
    for p, a, b in zip(order, smooth(long), smooth(marks)):
        free = 1.0 if paths[p].heading else 1 - sums[p][3] / max(1, sums[p][0])  # a heading may be a link
        out[p] = math.sqrt(a) * math.log1p(1 + b) * free * free * (FAINT if paths[p].weak else 1.0) * (FAINT if has_main and not paths[p].main else 1.0)
    return out


def main_text(page: str | None) -> str:
    read = Reader().read(page or "")
    scores = path_scores(read.nodes, read.paths)
    most = max(scores.values(), default=0.0)
    kept = {p for p, s in scores.items() if s > 0 and s >= most * (INSIDE if read.paths[p].main else THRESHOLD)}
    blocks: list[list[str]] = []
    last = None
    for n in read.nodes:
        if n.path in kept:
            if n.block != last:
                blocks.append([])
                last = n.block
            blocks[-1].append(n.text)
        elif n.path < 0 and n.block == last:
            blocks[-1].append(" ")
    return "\n".join(b for b in (_SPACE.sub(" ", "".join(b)).strip() for b in blocks) if b)


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for b in by_size(whole, "html"):
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array([main_text(h) for h in b.column("html").to_pylist()], pa.string())], names=["page_id", "url", "text"])


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text."""
    kinds = dict(pages.dtypes)
    return pages.select("page_id", "url", "html").mapInArrow(_extract, f"page_id {kinds['page_id']}, url {kinds['url']}, text string")


def op5_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))
