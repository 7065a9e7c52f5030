"""Main text of web pages by composite text density.

Every element gets a density: its characters per tag, raised where little of it is link text. The element whose
children's densities add up highest marks the content; the lowest density on its path to the body is the
threshold for what else belongs to it.
"""

from __future__ import annotations

import html
import math
import re
from bisect import bisect_left

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.common import batch, ship, table

# Element names of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script style textarea title xmp iframe noembed noframes".split()
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form"
    " h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
CLOSES_P = BLOCKS - {"body", "html", "option", "legend", "caption", "tbody", "td", "tfoot", "th", "thead", "tr", "title"}
#: Elements that hold no article text, whatever their density.
DROPPED = frozenset("head script style noscript template nav footer aside button select textarea iframe object embed canvas svg audio video title dialog menu".split())
#: Names in class, id or role that mark menus, notices, adverts, forms and reader comments. A name marks an element if it is
#: one of these, or is joined of these and of PLACES alone: "cookie-notice" and "page-footer" do, "share-price" and "post-header" don't.
MARKS = frozenset(
    "ad ads advert advertisement advertising adsense sponsor sponsored promo promotion banner nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar aside"
    " footer masthead header cookie cookies consent notice alert popup modal overlay newsletter subscribe signup login search searchbox share sharing social related recommended"
    " comment comments disqus respond reply replies complementary contentinfo skip pager pagination toolbar widget".split()
)
PLACES = frozenset("site page main top bottom left right box block bar wrap wrapper container area section widgets list item items inner outer links link buttons button form posts stories unit slot side primary secondary global the and to of us 1 2 3 4".split())
#: Marks that pages also give to what holds the whole layout: below one of them there may be most of a page's text.
LAYOUT = frozenset("header sidebar aside overlay modal widget search toolbar".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Elements that only hold others; inside the content, one of them needs the density of the threshold.
CONTAINERS = frozenset("div section table".split())
#: Least logarithm of a base: where a page has no links at all every base is 1, and the density is that of plain text.
LEAST_LOG = 1e-3
_KEEP_OPEN = {"li": {"ul", "ol", "menu", "dir"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table", "tbody", "thead", "tfoot"}, "td": {"tr", "table"}, "th": {"tr", "table"}, "option": {"select"}}
_SAME = {"dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th")}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    rf"|<({'|'.join(RAW)})\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>"
    r"|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>"
    r"|<[!?/][^>]*>"
    r"|<[a-zA-Z/!?][^>]*\Z",
    re.S | re.I,
)
_MARK = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|/|$)|aria-hidden\s*=\s*[\"']?true|display\s*:\s*none", re.I)
_PART = re.compile(r"[a-z]+|[0-9]+")
_HUMP = re.compile(r"(?<=[a-z])(?=[A-Z])")


def marked(names: str) -> set[str]:
    """The marks among the names of a class, id or role attribute."""
    out = set()
    for name in names.split():
        parts = set(_PART.findall(_HUMP.sub("-", name).lower()))
        if parts <= MARKS | PLACES:
            out |= parts & MARKS
    return out


class Page:
    """The elements of a page in document order (a parent before its children) and the text between them.

    What is open is kept by name and by block, so each tag takes the same time however many are open.
    """

    def __init__(self, source: str):
        self.tag, self.parent, self.bad, self.text = ["#root"], [-1], [False], []  # text: (element, string) or (element, None) where a block begins or ends
        self.doubt: dict[int, bool] = {}  # elements that a name or tag marks, unless most of the page's text is in them
        self.at_depth: dict[str, list[int]] = {}  # where elements of a name stand on the stack
        self.blocks: list[int] = []  # where blocks do
        stack = [0]
        at = 0
        for m in _TOKEN.finditer(source):
            if m.start() > at:
                self.text.append((stack[-1], source[at : m.start()]))
            at = m.end()
            close, name, attributes = (m[2], m[3], m[4]) if m[3] else (m[5], m[6], m[7])
            if m[1] or not name:
                continue
            name = name.lower()
            if close:
                self._close(stack, name)
            else:
                self._open(stack, name, attributes or "")
        if at < len(source):
            self.text.append((stack[-1], source[at:]))

    def _pop_to(self, stack: list[int], depth: int) -> None:
        if self.blocks and self.blocks[-1] >= depth:
            first = stack[self.blocks[bisect_left(self.blocks, depth)]]
            self.text.append((self.parent[first], None))
        for k in reversed(stack[depth:]):
            self.at_depth[self.tag[k]].pop()
            if self.tag[k] in BLOCKS:
                self.blocks.pop()
        del stack[depth:]

    def _depth(self, *names: str) -> int:
        """Where the innermost open element of these names stands; 0 if there is none."""
        return max((d[-1] for n in names if (d := self.at_depth.get(n))), default=0)

    def _close(self, stack: list[int], name: str) -> None:
        depth = self._depth(name)
        if depth and (name in BLOCKS or not self.blocks or self.blocks[-1] < depth):  # an inline end tag doesn't close the block around it
            self._pop_to(stack, depth)

    def _open(self, stack: list[int], name: str, attributes: str) -> None:
        if name in CLOSES_P and self.blocks and self.tag[stack[self.blocks[-1]]] == "p":
            self._pop_to(stack, self.blocks[-1])
        if name in _KEEP_OPEN:
            depth = self._depth(*_SAME.get(name, (name,)))
            if depth > self._depth(*_KEEP_OPEN[name]):
                self._pop_to(stack, depth)
        k = len(self.tag)
        parent = stack[-1]
        doubt = name == "form" and not self.bad[parent]  # some pages are one form
        bad = self.bad[parent] or name in DROPPED
        if not bad and attributes:
            if name not in ("html", "body", "article", "main") and (marks := marked(" ".join(x for m in _MARK.finditer(attributes) for x in m.groups() if x))):
                bad = not marks <= LAYOUT
                doubt = not bad
            bad = bad or bool(_HIDDEN.search(re.sub(r"=\s*(?:\"[^\"]*\"|'[^']*')", lambda v: v[0] if "none" in v[0].lower() or "true" in v[0].lower() else "=", attributes)))
        if name == "header" and not bad:
            bad = not self._depth("article", "main", "section")
        if doubt and not bad:
            self.doubt[k] = True
        self.tag.append(name)
        self.parent.append(parent)
        self.bad.append(bad)
        if name in BLOCKS:
            self.text.append((k, None))
        if name in VOID:
            self.text.append((parent, " "))
        else:  # a slash at the end means nothing on other elements
            self.at_depth.setdefault(name, []).append(len(stack))
            if name in BLOCKS:
                self.blocks.append(len(stack))
            stack.append(k)

    def settle(self) -> None:
        """Leave out what names mark, but not an element with most of the page's text outside links: a name can be wrong."""
        if not self.doubt:
            return
        n = len(self.tag)
        own, linked = [0] * n, [False] * n
        for k in range(1, n):
            linked[k] = linked[self.parent[k]] or self.tag[k] == "a"
        for k, s in self.text:
            if s and not self.bad[k] and not linked[k]:
                own[k] += len(s.strip())
        for k in range(n - 1, 0, -1):
            own[self.parent[k]] += own[k]
        for k in range(1, n):
            self.bad[k] = self.bad[k] or self.bad[self.parent[k]] or k in self.doubt and 2 * own[k] <= own[0]

    def densities(self) -> tuple[list[float], list[float]]:
        """Composite density and sum of the densities of the children that are blocks, of every element."""
        n = len(self.tag)
        chars, link_chars, head_chars, tags, link_tags = [0] * n, [0] * n, [0] * n, [0] * n, [0] * n
        linked, headed = [False] * n, [False] * n
        for k in range(1, n):
            linked[k] = linked[self.parent[k]] or self.tag[k] == "a"
            headed[k] = headed[self.parent[k]] or self.tag[k] in HEADINGS
        for k, s in self.text:
            if s and not self.bad[k]:
                c = len("".join(s.split()))
                chars[k] += c
                link_chars[k] += c * linked[k]
                head_chars[k] += c * headed[k]
        for k in range(n - 1, 0, -1):
            if self.bad[k]:
                continue
            p = self.parent[k]
            chars[p] += chars[k]
            link_chars[p] += link_chars[k]
            head_chars[p] += head_chars[k]
            tags[p] += tags[k] + 1
            link_tags[p] += link_tags[k] + linked[k]
        self.chars, self.link_chars, self.head_chars = chars, link_chars, head_chars
        body = self.body()
        all_links, all_chars = link_chars[body], max(1, chars[body])
        density, total = [0.0] * n, [0.0] * n
        for k in range(n - 1, -1, -1):
            c, lc, t, lt = chars[k], link_chars[k], max(1, tags[k]), link_tags[k]
            if c and not self.bad[k]:
                base = math.log(c / max(1, c - lc) * lc + all_links / all_chars * c + math.e)
                density[k] = c / t * math.log(max(1.0, c / max(1, lc) * (t / max(1, lt)))) / max(LEAST_LOG, math.log(base))
            if k and self.tag[k] in BLOCKS:
                total[self.parent[k]] += density[k]
        return density, total

    def body(self) -> int:
        return next((k for k, t in enumerate(self.tag) if t == "body"), 0)

    def content(self) -> set[int]:
        """The elements that make up the content; an element's own text is in if the element is."""
        self.settle()
        density, total = self.densities()
        body = self.body()
        inside = [k == body for k in range(len(self.tag))]
        for k in range(len(self.tag)):
            if k != body and self.parent[k] >= 0 and inside[self.parent[k]]:
                inside[k] = True
        usable = [k for k in range(len(self.tag)) if inside[k] and not self.bad[k]]
        if not usable:
            return set()
        best = max(usable, key=lambda k: (total[k], density[k], -k))
        if total[best] <= 0:
            best = max((k for k in usable if self.tag[k] in BLOCKS or k == body), key=lambda k: (density[k], -k), default=usable[0])
        path = [best]
        while path[-1] != body and self.parent[path[-1]] >= 0:
            path.append(self.parent[path[-1]])
        threshold = min((density[k] for k in path if density[k] > 0), default=0.0)
        # of the other children of the path's elements: those dense enough, and headings right before what stays
        on_path, kids = set(path), {}
        for k in usable:
            if self.parent[k] in on_path:
                kids.setdefault(self.parent[k], []).append(k)
        chosen = {best}
        for k in path[1:]:
            after = False
            for c in reversed(kids.get(k, ())):
                after = c in on_path or density[c] >= max(threshold, 1e-9) or (after and 2 * self.head_chars[c] > self.chars[c] and not self.link_chars[c])
                if after and c not in on_path:
                    chosen.add(c)
        out = self._dense(chosen, density, threshold)
        return out if any(s and k in out and s.strip() for k, s in self.text) else set(usable)  # a page of a few characters has no densities to go by

    def _dense(self, chosen: set[int], density: list[float], threshold: float) -> set[int]:
        """All elements from the chosen ones down, without thin ones: containers, and blocks mostly of links, below the threshold.

        Paragraphs, headings and lists without links are never thin: a short one has a low density for its length alone.
        """
        out = set()
        for k in range(len(self.tag)):
            if k in chosen:
                out.add(k)
            elif self.parent[k] in out:
                loose = self.tag[k] in CONTAINERS or 2 * self.link_chars[k] > self.chars[k]
                if not (loose and self.tag[k] in BLOCKS and density[k] < threshold):
                    out.add(k)
        return out

    def main_text(self) -> str:
        """Blocks of the content in page order, white space in a block made one space, joined by two line ends."""
        inside = self.content()
        blocks, now = [], []
        for k, s in self.text:
            if s is None:
                if now:
                    blocks.append("".join(now))
                    now = []
            elif k in inside and not self.bad[k]:
                now.append(s)
        blocks.append("".join(now))
        return "\n\n".join(t for b in blocks if (t := " ".join(html.unescape(b).split())))


def extract(source: str | None) -> str:
    """The main text of a page; null and empty pages, and pages without text, give an empty one."""
    return Page(source).main_text() if source else ""


def _extract(batches):
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])
    for b in batches:
        texts = [extract(x.as_py()) for x in b.column(2)]
        yield batch(schema, b.column(0), b.column(1), texts, list(map(len, texts)))


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text and its code points for every row of pages; other columns are ignored, repeats stay."""
    ship(pages.sparkSession)
    return pages.select(F.col("page_id").cast("bigint"), F.col("url").cast("string"), F.col("html").cast("string")).mapInArrow(_extract, "page_id bigint, url string, text string, n_chars bigint")


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page with its main text."""
    return extract_pages(table(spark, sf_dir, "pages"))
