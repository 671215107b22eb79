"""Pages as textual leaves."""

from __future__ import annotations

import re
from collections.abc import Callable
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Elements without an end tag, those that end an open paragraph, and those whose text isn't shown (fixed values of HTML).
VOID = frozenset(("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"))
ENDS_P = frozenset(("address", "article", "aside", "blockquote", "div", "dl", "fieldset", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "nav", "ol", "p", "pre", "section", "table", "ul"))
HIDDEN = frozenset(("script", "style", "template", "noscript"))
SCHEMA = "section string, page_id long, leaf_id int, text string, trail array<struct<label:string,nth:int,node:long>>"


class Leaves(HTMLParser):
    """Collects (text, trail) of each run of text; never fails on broken markup."""

    def __init__(self, attributes: bool = False):
        super().__init__(convert_charrefs=True)
        self.attributes = attributes
        self.open: list[tuple[str, str, int, int, dict]] = []  # tag, label, nth, node, counts of children
        self.root: dict[str, int] = {}
        self.nodes = 0
        self.found: list[tuple[str, list[dict]]] = []

    def handle_starttag(self, tag, attrs):
        if tag in ENDS_P:
            self._end("p", within=("p",))
        if tag in ("li", "dt", "dd", "tr", "td", "th", "option"):
            self._end(tag, within=(tag,), stop=("ul", "ol", "dl", "table", "select"))
        label = tag
        if self.attributes:
            label = ".".join([tag, *(v for k, v in attrs if k in ("class", "id", "itemprop") and v)])
        counts = self.open[-1][4] if self.open else self.root
        counts[label] = counts.get(label, 0) + 1
        self.nodes += 1
        if tag not in VOID:
            self.open.append((tag, label, counts[label], self.nodes, {}))

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.open.pop()

    def _end(self, tag, within, stop=()):
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] in within:
                del self.open[i:]
                return
            if self.open[i][0] in stop or tag == "p" and self.open[i][0] in ENDS_P:
                return

    def handle_endtag(self, tag):
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                del self.open[i:]
                return

    def handle_data(self, data):
        text = " ".join(data.split())
        if text and not any(o[0] in HIDDEN for o in self.open):
            self.found.append((text, [{"label": o[1], "nth": o[2], "node": o[3]} for o in self.open]))


def parsed(html: str | None, attributes: bool = False) -> list[tuple[str, list[dict]]]:
    reader = Leaves(attributes)
    reader.feed(html or "")
    reader.close()
    return reader.found


#: A whole run of text between two tags, of which no character means anything to a parser of html.
_RUN = re.compile("(?<=>)([^<>&\"'`\ue000\ue001]+)(?=<)")
_MARK = re.compile("\ue000([0-9]+)\ue001")
#: Skeletons that a task keeps, and the longest page that it keeps one of.
SKELETONS, LONGEST = 2_000, 20_000


class Shapes:
    """Reads pages as parsed() does, but markup that differs in its texts alone only once.

    Runs of text between tags are taken out, the rest is the skeleton.  It is
    parsed with a mark in place of each run, which shows where the run ends up;
    where a leaf is more than one whole run the page is parsed itself.
    """

    def __init__(self, attributes: bool = False, make: Callable[[list], object] = lambda trails: trails):
        self.attributes, self.make, self.known = attributes, make, {}

    def read(self, html: str | None) -> tuple[object, list[str]]:
        """What `make` gives for the trails of the page's leaves, and the leaves' texts."""
        html = html or ""
        if len(html) > LONGEST or "\ue000" in html or "\ue001" in html:
            return self._itself(html)
        parts = _RUN.split(html)
        runs = parts[1::2]
        key = (tuple(parts[::2]), tuple(i for i, r in enumerate(runs) if r.isspace()))
        if key not in self.known:
            if len(self.known) >= SKELETONS:
                self.known.clear()
            self.known[key] = self._skeleton(parts)
        known = self.known[key]
        if known is None:
            return self._itself(html)
        made, places = known
        return made, [" ".join(runs[p].split()) if isinstance(p, int) else p for p in places]

    def _itself(self, html):
        found = parsed(html, self.attributes)
        return self.make([trail for _, trail in found]), [text for text, _ in found]

    def _skeleton(self, parts):
        marked = [f"\ue000{i // 2}\ue001" if i % 2 and not x.isspace() else x for i, x in enumerate(parts)]
        found, places = parsed("".join(marked), self.attributes), []
        for text, _ in found:
            whole = _MARK.fullmatch(text)
            if whole is None and "\ue000" in text:
                return None
            places.append(int(whole[1]) if whole else text)
        return self.make([trail for _, trail in found]), places


def leaves(pages: DataFrame, pivot_label: str = "tag", then: tuple[Callable, str, tuple[str, ...]] | None = None) -> DataFrame:
    """section, page_id, leaf_id, text and trail (label, nth among its like, node number; from the root) of each textual leaf.

    pages: section, page_id, html.  pivot_label `attrs` puts class, id and
    itemprop into labels.  The one place where html is read.  then: a function
    of a task's batches and of whether labels have attributes, which reads them
    by Shapes and gives other rows, their schema, and further columns it needs.
    """
    if then is not None:
        make, schema, further = then
        return pages.select("section", "page_id", "html", *further).mapInArrow(lambda batches: make(batches, pivot_label == "attrs"), schema)
    kind = pa.list_(pa.struct([("label", pa.string()), ("nth", pa.int32()), ("node", pa.int64())]))

    def run(batches):
        for b in batches:
            out: list[list] = [[] for _ in range(5)]
            for section, page_id, html in zip(*(b.column(c).to_pylist() for c in ("section", "page_id", "html")), strict=True):
                for i, (text, trail) in enumerate(parsed(html, pivot_label == "attrs")):
                    for column, value in zip(out, (section, page_id, i, text, trail), strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, (pa.string(), pa.int64(), pa.int32(), pa.string(), kind), strict=True)], names=["section", "page_id", "leaf_id", "text", "trail"])

    return pages.select("section", "page_id", "html").mapInArrow(run, SCHEMA)


#: Regions that regular expressions can read: name and pattern of the text (fixed values).
SQL_REGIONS = (("heading", r"(?s)<h1>(.*?)</h1>"), ("paragraph", r"(?s)<p>(.*?)</p>"), ("link", r"(?s)<a href=\"[^\"]*\">(.*?)</a>"), ("footer", r"(?s)<footer>(.*?)</footer>"))


def leaves_sql(pages: DataFrame) -> DataFrame:
    """page_id, section, region, place and text by built-in functions alone; for pages of one known template."""
    parts = [pages.select("page_id", "section", F.lit(name).alias("region"), F.posexplode(F.regexp_extract_all("html", F.lit(pattern), F.lit(1))).alias("place", "text")) for name, pattern in SQL_REGIONS]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out
