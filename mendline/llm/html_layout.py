"""Operator 10: layout-aware rendering of HTML pages to text.

A tree builder closes what HTML lets authors leave out (p, li, dt/dd, tr, td/th, option, table sections), visibility
rules drop what a browser doesn't show (head, script, style, template, hidden elements, display:none), and a renderer
emits all visible text: blocks on lines of their own, headings and paragraphs set off by blank lines, list items with
bullets or numbers and indents, table cells in aligned columns, preformatted text as it is.

Hidden elements close nothing outside them, and nothing outside closes them early; one that is never closed hides nothing. Elements
below `DEPTH` levels become siblings, as in browsers. Cells take the columns and rows that they span; a cell's lines are wrapped at
`WRAP` characters, words stay whole, and what follows a longer word goes to a line of its own, so columns stay aligned and a
huge cell does not multiply.

Defined results: null or empty html gives empty text; pages of any length and depth are rendered whole, in time linear in the page (tree
and renderer use no recursion); null and repeated ids and repeated rows are rendered row by row; other columns are kept, columns
with an output name are replaced; an empty table gives an empty table.
"""

from __future__ import annotations

import re
import textwrap
from bisect import bisect_right
from collections import Counter, defaultdict
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_slices, mapped, quoted, read_table, release

WRAP, DEPTH = 60, 512
#: Most columns and rows that a cell may span, as in browsers.
MOST_COLUMNS, MOST_ROWS = 1000, 65534
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
UNSEEN = frozenset("head script style noscript template title iframe object svg math canvas audio video select datalist dialog".split())
PARAGRAPHS = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre ul ol dl table figure hr".split())
BLOCKS = PARAGRAPHS | frozenset("html body div section article aside nav header footer main address form fieldset li dt dd tr caption thead tbody tfoot center details summary figcaption legend menu dir option optgroup".split())
#: An opening tag of the key closes an open element of the values, up to one of the fences.
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select", "datalist"}), "optgroup": ({"option", "optgroup"}, {"select"}),
    "tr": ({"td", "th", "tr", "caption", "colgroup"}, {"table"}), "td": ({"td", "th", "caption"}, {"table", "tr"}), "th": ({"td", "th", "caption"}, {"table", "tr"}),
    "tbody": ({"td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}), "thead": ({"td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}), "tfoot": ({"td", "th", "tr", "thead", "tbody", "tfoot", "caption", "colgroup"}, {"table"}),
    "body": ({"head"}, {"html"}), "a": ({"a"}, {"table", "td", "th", "li", "div"}),
}
#: Elements that an end tag of something outside doesn't close.
SCOPES = frozenset({"table", "td", "th", "html", "body"})
HIDING = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
BLANKS = re.compile(r"[ \t\n\r\f]+")
DECLARED = re.compile(r"<!\[[^>]*>?")
ENDED = re.compile(r"</([A-Za-z][A-Za-z0-9]*)")


def number(text: str | None, most: int) -> int:
    """A span attribute: 1 to `most`, 1 if it is no number."""
    text = (text or "").strip()
    return max(1, min(int(text), most)) if text.isascii() and text.isdigit() and len(text) < 10 else 1


class Node:
    __slots__ = ("tag", "hidden", "start", "columns", "rows", "children")

    def __init__(self, tag: str, attrs: dict | None = None):
        attrs = attrs or {}
        self.tag = tag
        self.hidden = tag in UNSEEN or "hidden" in attrs or bool(HIDING.search(attrs.get("style") or ""))
        self.start = attrs.get("start")
        self.columns, self.rows = number(attrs.get("colspan"), MOST_COLUMNS), number(attrs.get("rowspan"), MOST_ROWS)
        self.children: list[Node | str] = []


class TreeBuilder(HTMLParser):
    """Builds a tree; missing end tags are implied. The places of open elements are kept by tag, so no tag walks the stack."""

    def __init__(self, ends: Counter):
        super().__init__(convert_charrefs=True)
        self.root = Node("html")
        self.open: list[Node] = []
        self.places: dict[str, list[int]] = defaultdict(list)
        self.fences: list[int] = []  # places of hidden elements but head
        self.ends = ends  # end tags to come, by tag
        self.push(self.root)

    def push(self, node: Node) -> None:
        self.places[node.tag].append(len(self.open))
        if node.hidden and node.tag != "head":
            self.fences.append(len(self.open))
        self.open.append(node)

    def cut(self, at: int) -> None:
        """Close all from the given place on."""
        while len(self.open) > at:
            node = self.open.pop()
            self.places[node.tag].pop()
            if self.fences and self.fences[-1] == len(self.open):
                self.fences.pop()

    def last(self, tags) -> int:
        return max((self.places[t][-1] for t in tags if self.places[t]), default=0)

    def close_until(self, tags: set[str], fences: set[str]) -> None:
        """Close the outermost open element of `tags` inside the nearest fence or hidden element, with all in it."""
        fence = max(self.last(fences), self.fences[-1] if self.fences else 0)
        at = min((self.places[t][i] for t in tags if (i := bisect_right(self.places[t], fence)) < len(self.places[t])), default=0)
        if at:
            self.cut(at)

    def handle_starttag(self, tag, attrs):
        attrs = dict(attrs)
        if tag in ("html", "body") and any(n.tag == tag for n in self.open[:3]):
            return
        if tag in CLOSES:
            self.close_until(*CLOSES[tag])
        elif self.open[-1].tag == "head" and tag in BLOCKS:
            self.cut(len(self.open) - 1)
        if tag in BLOCKS and tag not in ("html", "body"):
            self.close_until({"p"}, {"table", "td", "th", "li", "div", "section", "article", "blockquote", "dd", "button"})
        node = Node(tag, attrs)
        if tag in VOID or tag in UNSEEN and tag != "head" and not self.ends[tag]:
            self.open[-1].children.append(node)
            return
        if len(self.open) >= DEPTH:
            self.cut(DEPTH - 1)
        self.open[-1].children.append(node)
        self.push(node)

    def handle_startendtag(self, tag, attrs):
        before = len(self.open)
        self.handle_starttag(tag, attrs)
        if tag not in BLOCKS and len(self.open) > 1 and self.open[-1].tag == tag and len(self.open) >= before:
            self.cut(len(self.open) - 1)

    def handle_endtag(self, tag):
        self.ends[tag] -= 1
        at = self.places[tag][-1] if self.places[tag] else 0
        if not at:
            return
        fixed = tag in ("table", "tr", "tbody", "thead", "tfoot", "body", "html")
        if self.last(SCOPES) > at and not fixed:
            return
        if any(place > at and self.open[place].tag in UNSEEN for place in self.fences[-1:]):
            return
        self.cut(at)

    def handle_data(self, data):
        self.open[-1].children.append(data)


class Lines:
    """Text lines in the making: inline pieces, then lines, with the blank lines that are due."""

    def __init__(self, kind: str = ""):
        self.kind, self.lines, self.inline, self.blank = kind, [], [], False

    def flush(self) -> None:
        if self.inline:
            text = BLANKS.sub(" ", "".join(self.inline)).strip(" ").replace("\x00", "")
            self.inline = []
            if text:
                self.put([text])

    def put(self, lines: list[str]) -> None:
        if lines:
            if self.blank and self.lines:
                self.lines.append("")
            self.blank = False
            self.lines += lines

    def gap(self) -> None:
        self.flush()
        self.blank = bool(self.lines)


def laid_out(rows: list[list[tuple[list[str], int, int]]]) -> list[str]:
    """Rows of cells (lines, columns, rows) as lines with aligned columns."""
    taken: dict[int, int] = {}  # column -> rows that a cell above still takes
    placed: list[list[tuple[int, int, list[str]]]] = []
    widths: list[int] = []
    for row in rows:
        at, cells = 0, []
        for lines, columns, deep in row:
            while taken.get(at, 0) > 0:
                at += 1
            wrapped = [w for x in lines for w in (textwrap.wrap(x, WRAP, break_long_words=False, break_on_hyphens=False, replace_whitespace=False, expand_tabs=False) if len(x) > WRAP else [x])]
            cells.append((at, columns, wrapped))
            if len(widths) < at + 1:
                widths += [0] * (at + 1 - len(widths))
            if columns == 1:
                widths[at] = max(widths[at], min(WRAP, max(map(len, wrapped), default=0)))
            for c in range(at, at + columns):
                taken[c] = max(taken.get(c, 0), deep)
            at += columns
        taken = {c: n - 1 for c, n in taken.items() if n > 1}
        placed.append(cells)
    starts = [0]
    for w in widths:
        starts.append(starts[-1] + (w + 2 if w else 0))
    out = []
    for cells in placed:
        for k in range(max((len(c) for *_, c in cells), default=0)):
            line = ""
            for at, _, lines in cells:
                if k < len(lines) and lines[k]:
                    start = starts[min(at, len(starts) - 1)]
                    if line and len(line) + 2 > start:
                        # a wide cell stands to the left: go on in the next line if this one is too long for any column
                        if len(line) > WRAP + starts[-1]:
                            out.append(line)
                            line = ""
                        else:
                            start = len(line) + 2
                    line = line.ljust(start) + lines[k]
            out.append(line.rstrip())
    return out


def render(html: str | None) -> str:
    """The visible text of a page."""
    if not html:
        return ""
    html = DECLARED.sub("", html)
    # behind the last > no tag is whole: an open comment hides the rest, all else is text (and is not tried again at each <)
    end = html.rfind(">") + 1
    html = html[:end] + html[end:].partition("<!--")[0].replace("<", "&lt;")
    builder = TreeBuilder(Counter(t.lower() for t in ENDED.findall(html)))
    builder.feed(html)
    builder.close()
    top = Lines()
    where = [top]  # the innermost is written to
    lists: list[list] = []  # [tag, next number]
    tables: list[list[list[tuple[list[str], int, int]]]] = []
    pre = 0
    todo: list[tuple[Node | str, bool]] = [(builder.root, False)]
    while todo:
        node, leaving = todo.pop()
        here = where[-1]
        if isinstance(node, str):
            if pre:
                first, *more = node.split("\n")
                here.inline.append(first.replace(" ", "\xa0"))
                for line in more:
                    text = "".join(here.inline).replace("\xa0", " ").rstrip()
                    here.inline = []
                    here.put([text])
                    here.inline.append(line.replace(" ", "\xa0"))
            else:
                here.inline.append(node)
            continue
        tag = node.tag
        if not leaving:
            if node.hidden:
                continue
            if tag == "br":
                here.flush()
                continue
            if tag == "hr":
                here.gap()
                continue
            if tag in VOID:
                continue
            todo.append((node, True))
            todo.extend((c, False) for c in reversed(node.children))
            if tag in PARAGRAPHS and not (lists and tag in ("ul", "ol")):
                here.gap()
            elif tag in BLOCKS:
                here.flush()
            if tag in ("ul", "ol", "menu", "dir"):
                try:
                    number = int(node.start) if node.start else 1
                except ValueError:
                    number = 1
                lists.append([tag, number])
            elif tag == "table":
                tables.append([])
            elif tag == "tr" and tables:
                tables[-1].append([])
            elif tag == "pre":
                pre += 1
            if tag in ("li", "blockquote", "dd") or tag in ("td", "th") and tables:
                where.append(Lines(tag))
            continue
        if tag in BLOCKS or tag in ("td", "th"):
            here.flush()
        if tag in ("li", "blockquote", "dd") or tag in ("td", "th") and tables:
            done, outer = where.pop(), where[-1]
            if tag in ("td", "th"):
                if not tables[-1]:
                    tables[-1].append([])
                tables[-1][-1].append((done.lines, node.columns, node.rows))
            elif done.lines:
                mark = "  "
                if tag == "li":
                    mark = f"{lists[-1][1]}. " if lists and lists[-1][0] == "ol" else "- "
                    if lists:
                        lists[-1][1] += 1
                pad = " " * len(mark)
                outer.put([(mark if i == 0 and tag == "li" else pad) + x if x else x for i, x in enumerate(done.lines)])
        elif tag == "table" and tables:
            here.put(laid_out(tables.pop()))
        elif tag in ("ul", "ol", "menu", "dir") and lists:
            lists.pop()
        elif tag == "pre":
            pre -= 1
        if tag in PARAGRAPHS and not (lists and tag in ("ul", "ol")):
            where[-1].gap()
    top.flush()
    return "\n".join(top.lines)


def extract(pages: DataFrame, html: str = "html", text: str = "text") -> DataFrame:
    """pages with the rendered `text`; the other columns, html too, are kept."""
    kept = [c for c in pages.columns if c != text]
    source = "__html_source"
    frame = pages.select(*[F.col(quoted(c)) for c in kept], F.col(quoted(html)).cast("string").alias(source))
    last = len(kept)
    schema = T.StructType([*frame.schema.fields[:-1], T.StructField(text, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, f"c{last}"):
            out = pa.array([render(h) for h in part.column(last).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([*part.columns[:last], out], [f"c{i}" for i in range(last + 1)])
        release()

    return mapped(frame, run, schema)


def op10_html_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages").select("page_id", "url", "html")
    out = extract(pages).drop("html")
    return out.withColumn("n_chars", F.length("text").cast("long")).withColumn("n_lines", F.when(F.length("text") == 0, 0).otherwise(F.size(F.split("text", "\n"))).cast("long"))


QUERIES = {"op10_html_layout": op10_html_layout}
ORACLE_SQL: dict[str, str] = {}
