"""Freezing a page to a tree of nodes; tolerant of what pages leave open."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Elements without content, and which open elements a start tag closes.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
CLOSES = {"p": {"p"}, "li": {"li"}, "option": {"option"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"td", "th", "tr"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}}
BLOCKS = {"div", "ul", "ol", "table", "article", "section", "nav", "footer", "header", "form", "h1", "h2", "h3", "h4", "h5", "h6", "aside", "main", "blockquote"}
#: An implied end doesn't reach over these.
SCOPES = {"table", "ul", "ol", "div", "article", "section", "body", "html", "select", "nav", "dl"}


@dataclass(slots=True)
class Node:
    id: int
    parent: int
    depth: int
    ordinal: int
    tag: str
    path: str
    abs_path: str
    attrs: dict[str, str]
    own: list[str] = field(default_factory=list)
    last: int = -1
    text: str = ""


class _Builder(HTMLParser):
    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.nodes: list[Node] = []
        self.open: list[int] = []
        self.pieces: list[tuple[int, str]] = []

    def _pop(self) -> None:
        self.nodes[self.open.pop()].last = len(self.nodes) - 1

    def handle_starttag(self, tag: str, attrs: list) -> None:
        ends = CLOSES.get(tag, {"p"} if tag in BLOCKS else set())
        for k in range(len(self.open) - 1, -1, -1):
            t = self.nodes[self.open[k]].tag
            if t in ends:
                while len(self.open) > k:
                    self._pop()
            elif t in SCOPES:
                break
        parent = self.open[-1] if self.open else -1
        up = self.nodes[parent] if parent >= 0 else None
        ordinal = 1 + sum(n.parent == parent and n.tag == tag for n in self.nodes[parent + 1 :])
        path = f"{up.path if up else ''}/{tag}"
        self.nodes.append(Node(len(self.nodes), parent, len(self.open), ordinal, tag, path, f"{up.abs_path if up else ''}/{tag}[{ordinal}]", {k: v or "" for k, v in attrs}))
        self.open.append(len(self.nodes) - 1)
        if tag in VOID:
            self._pop()

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        if tag not in VOID and any(self.nodes[i].tag == tag for i in self.open):
            while self.nodes[self.open[-1]].tag != tag:
                self._pop()
            self._pop()

    def handle_data(self, data: str) -> None:
        if self.open:
            node = self.nodes[self.open[-1]]
            node.own.append(data)
            if node.tag not in ("script", "style"):
                self.pieces.append((node.id, data))


def parse(html: str | None) -> list[Node]:
    """Nodes in pre-order; text is all text below, blanks collapsed, without scripts and styles."""
    b = _Builder()
    if html:
        b.feed(html)
        b.close()
    while b.open:
        b._pop()
    below: dict[int, list[str]] = {}
    for i, piece in b.pieces:
        while i >= 0:
            below.setdefault(i, []).append(piece)
            i = b.nodes[i].parent
    for n in b.nodes:
        n.text = " ".join("".join(below.get(n.id, ())).split())
    return b.nodes


NODE = T.StructType(
    [T.StructField("page_id", T.LongType())]
    + [T.StructField(n, T.IntegerType()) for n in ("node_id", "last_desc", "parent_id", "depth", "ordinal")]
    + [T.StructField(n, T.StringType()) for n in ("tag", "path", "abs_path")]
    + [T.StructField("attrs", T.MapType(T.StringType(), T.StringType())), T.StructField("own_text", T.StringType()), T.StructField("text", T.StringType())]
)


def node_row(page_id, n: Node) -> dict:
    return {
        "page_id": page_id, "node_id": n.id, "last_desc": n.last, "parent_id": n.parent, "depth": n.depth, "ordinal": n.ordinal, "tag": n.tag, "path": n.path,
        "abs_path": n.abs_path, "attrs": list(n.attrs.items()), "own_text": " ".join("".join(n.own).split()), "text": n.text,
    }


def dom_nodes(pages: DataFrame, tags: list[str] | None = None) -> DataFrame:
    """Node table of (page_id, html). Page-local, no shuffle; with tags, only such nodes leave the parser."""
    from pyspark.sql.pandas.types import to_arrow_schema

    schema = to_arrow_schema(NODE)
    wanted = frozenset(tags) if tags else None

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            rows: list[dict] = []
            for page_id, html in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                rows += [node_row(page_id, n) for n in parse(html) if wanted is None or n.tag in wanted]
                if len(rows) > 20_000:
                    yield pa.RecordBatch.from_pylist(rows, schema)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema)

    return pages.select("page_id", "html").mapInArrow(run, NODE)


def structural_join(nodes: DataFrame, parents: DataFrame, path_regex: str) -> DataFrame:
    """The relational twin of a sub-element step: nodes inside parent intervals (page_id, inst_id, first_node, last_node)."""
    inside = (F.col("node_id") > F.col("first_node")) & (F.col("node_id") <= F.col("last_node"))
    return nodes.where(F.col("path").rlike(path_regex)).join(parents, "page_id").where(inside)
