"""Recording an element so that it is found again on a page that has changed, and learning filters from examples."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..extract.dom import Node, parse

#: Order of selector kinds by element type; an id comes first where it means something.
ORDER = {"default": ("id", "structural", "attribute", "value", "fragment", "positional", "text"), "a": ("id", "attribute", "value", "structural", "fragment", "positional", "text"), "input": ("id", "value", "attribute", "structural", "fragment", "positional", "text")}
WEIGHT = {"id": 100, "structural": 80, "attribute": 60, "value": 50, "fragment": 40, "positional": 30, "text": 20, "absolute": 10}


@dataclass(frozen=True)
class Selector:
    """kind and expression: tag, attribute, value, path or position, as the kind needs them."""

    kind: str
    tag: str
    name: str = ""
    value: str = ""
    weight: int = 0

    def matches(self, nodes: list[Node]) -> set[int]:
        out = set()
        for n in nodes:
            if n.tag != self.tag and self.kind != "absolute":
                continue
            if self.kind == "absolute":
                hit = n.abs_path == self.value
            elif self.kind in ("id", "value"):
                hit = n.attrs.get(self.name) == self.value
            elif self.kind == "attribute":
                hit = self.name in n.attrs
            elif self.kind == "fragment":
                hit = self.value in n.attrs.get(self.name, "")
            elif self.kind == "structural":
                hit = re.search(self.value, n.path) is not None
            elif self.kind == "positional":
                hit = n.path == self.name and n.ordinal == int(self.value)
            elif self.kind == "ancestor":
                hit = any(a.attrs.get(self.name) == self.value for a in _up(nodes, n))
            else:
                hit = n.text == self.value
            if hit:
                out.add(n.id)
        return out


@dataclass(frozen=True)
class Locator:
    """Selectors, best first, and anchors: a selector of a stable node with the way from it to the target."""

    selectors: tuple[Selector, ...]
    anchors: tuple[tuple[Selector, tuple[str, ...]], ...]
    absolute: str


def _up(nodes: list[Node], n: Node) -> Iterator[Node]:
    while n.parent >= 0:
        n = nodes[n.parent]
        yield n


def meaningful(value: str) -> bool:
    """Not only digits or hexadecimal, which generators write."""
    return bool(value) and not re.fullmatch(r"[0-9a-fA-F-]{6,}|[0-9]+", value)


def generalised_path(n: Node, nodes: list[Node]) -> str:
    """The shortest tail of the path that few nodes share, other steps dropped; a regular expression on paths."""
    steps = n.path.strip("/").split("/")
    for k in range(1, len(steps) + 1):
        tail = "/" + "/".join(steps[-k:]) + "$"
        if sum(re.search(tail, m.path) is not None for m in nodes if m.tag == n.tag) == 1:
            return tail
    return "/" + "/".join(steps) + "$"


def build_locator(nodes: list[Node], target: int, use_text: bool = False, most_anchors: int = 8) -> Locator:
    n = nodes[target]
    found: list[Selector] = []

    def add(kind: str, name: str = "", value: str = "") -> None:
        s = Selector(kind, n.tag, name, value, WEIGHT[kind])
        hits = s.matches(nodes)
        if target in hits:  # a selector that tells the target from its like weighs more
            found.append(Selector(kind, n.tag, name, value, WEIGHT[kind] + (15 if len(hits) == 1 else 0)))

    for name, value in n.attrs.items():
        if name == "id":
            if meaningful(value):
                add("id", "id", value)
            continue
        add("attribute", name)
        add("value", name, value)
        for part in re.findall(r"[A-Za-z]{3,}", value)[:3]:
            if part != value:
                add("fragment", name, part)
    path = generalised_path(n, nodes)
    add("structural", "", path)
    if len(Selector("structural", n.tag, "", path).matches(nodes)) > 1:
        add("positional", n.path, str(n.ordinal))
    if use_text and n.text:
        add("text", "", n.text)
    rank = {k: i for i, k in enumerate(ORDER.get(n.tag, ORDER["default"]))}
    found.sort(key=lambda s: (-s.weight, rank.get(s.kind, 9), s.name, s.value))
    anchors = []
    for a in nodes:
        if a.id == target or len(anchors) >= most_anchors:
            continue
        way = _way(nodes, a, n)
        alone = sum(m.tag == a.tag for m in nodes) == 1
        if way is not None and (alone or meaningful(a.attrs.get("id", ""))):
            s = Selector("id", a.tag, "id", a.attrs["id"]) if meaningful(a.attrs.get("id", "")) else Selector("structural", a.tag, "", f"/{a.tag}$")
            anchors.append((s, way))
    return Locator(tuple(found), tuple(anchors), n.abs_path)


def _way(nodes: list[Node], a: Node, n: Node) -> tuple[str, ...] | None:
    """Steps from an anchor to the target: '..' to the common ancestor, then tags."""
    ups = [a.id, *[x.id for x in _up(nodes, a)]]
    line = [n, *_up(nodes, n)]
    for k, x in enumerate(line):
        if x.id in ups:
            return (*[".."] * ups.index(x.id), *[y.tag for y in reversed(line[:k])])
    return None


def _walk(nodes: list[Node], at: int, way: tuple[str, ...]) -> list[int]:
    now = [at]
    for step in way:
        if step == "..":
            now = [nodes[x].parent for x in now if nodes[x].parent >= 0]
        else:
            now = [m.id for m in nodes if m.parent in now and m.tag == step]
    return now


def resolve_on(nodes: list[Node], loc: Locator, stages: tuple[int, ...] = (1, 2, 3, 4)) -> tuple[int | None, int | None]:
    """(node, stage). 0: absolute path only. 1: best selector. 2: other recorded selectors, then pairs of them.
    3: fragments and ancestors' attributes. 4: the node that most anchors lead to. A stage counts if it leaves one node."""
    one = lambda hits: next(iter(hits)) if len(hits) == 1 else None
    if 0 in stages and (x := one(Selector("absolute", "", value=loc.absolute).matches(nodes))) is not None:
        return x, 0
    sets = [s.matches(nodes) for s in loc.selectors]
    if 1 in stages and sets and (x := one(sets[0])) is not None:
        return x, 1
    if 2 in stages:
        for hits in sets[1:]:
            if (x := one(hits)) is not None:
                return x, 2
        for i, a in enumerate(sets):
            for b in sets[i + 1 :]:
                if (x := one(a & b)) is not None:
                    return x, 2
    if 3 in stages:
        values = [s for s in loc.selectors if s.kind in ("value", "fragment")]
        for s in values:
            for size in range(len(s.value) - 1, 2, -1):
                for part in (s.value[:size], s.value[-size:]):
                    if (x := one(Selector("fragment", s.tag, s.name, part).matches(nodes))) is not None:
                        return x, 3
        for s in values:
            if (x := one(Selector("ancestor", s.tag, s.name, s.value).matches(nodes))) is not None:
                return x, 3
    if 4 in stages:
        votes: Counter = Counter()
        for s, way in loc.anchors:
            at = s.matches(nodes)
            if len(at) == 1:
                votes.update(_walk(nodes, next(iter(at)), way))
        if votes:
            return min(votes, key=lambda k: (-votes[k], k)), 4
    return None, None


def resolve(pages: DataFrame, locators: dict[str, Locator], stages: tuple[int, ...] = (1, 2, 3, 4)) -> DataFrame:
    """(page_id, name, node_id, stage, text): page-local; the locators are a wrapper's few, and go with the code."""
    schema = pa.schema([("page_id", pa.int64()), ("name", pa.string()), ("node_id", pa.int32()), ("stage", pa.int32()), ("text", pa.string())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            rows = []
            for page_id, html in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                nodes = parse(html)
                for name, loc in locators.items():
                    x, stage = resolve_on(nodes, loc, stages)
                    rows.append({"page_id": page_id, "name": name, "node_id": x, "stage": stage, "text": None if x is None else nodes[x].text})
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema)

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, name string, node_id int, stage int, text string")


def perturb(pages: DataFrame, edit: str) -> DataFrame:
    """Pages after one of four deterministic edits around the advertisement block."""
    h = F.col("html")
    if edit == "class_dropped":
        h = F.replace(h, F.lit('<div class="ad">'), F.lit("<div>"))
    elif edit == "wrapped":
        h = F.replace(F.replace(h, F.lit("<article>"), F.lit("<div><article>")), F.lit("</article>"), F.lit("</article></div>"))
    elif edit == "sibling":
        h = F.replace(h, F.lit('<div class="ad">'), F.lit('<div>new</div><div class="ad">'))
    elif edit == "id_added":
        h = F.replace(h, F.lit('<div class="ad">'), F.lit('<div id="promo-box" class="ad">'))
    elif edit != "none":
        raise ValueError(f"no such edit: {edit}")
    return pages.withColumn("html", h)


def locate_rate(resolved: DataFrame) -> DataFrame:
    """Pages by name and stage at which the node was found; stage null: not found."""
    return resolved.groupBy("name", "stage").agg(F.count("*").alias("n"))


def features(n: Node, nodes: list[Node]) -> frozenset[str]:
    up = [a.tag for a in _up(nodes, n)]
    out = {f"tag={n.tag}", *[f"in={t}" for t in up], f"parent={up[0] if up else ''}"}
    for k, v in n.attrs.items():
        out |= {f"has={k}", f"{k}={v}"}
    return frozenset(out)


def learn_filter(examples: list[tuple[frozenset[str], bool]]) -> list[frozenset[str]]:
    """An OR of ANDs: each conjunction is what a cluster of positives shares and no negative has all of.

    Greedy: a cluster takes every positive that still leaves a conjunction which keeps all negatives out, and a
    conjunction then loses each feature that it doesn't need.
    """
    good = [f for f, y in examples if y]
    bad = [f for f, y in examples if not y]
    out: list[frozenset[str]] = []
    left = list(good)
    while left:
        common = left[0]
        taken = [left[0]]
        for f in left[1:]:
            if (both := common & f) and not any(both <= b for b in bad):
                common, taken = both, [*taken, f]
        for x in sorted(common):
            if len(common) > 1 and not any(common - {x} <= b for b in bad):
                common = common - {x}
        out.append(common)
        left = [f for f in left if not common <= f and f not in taken]
    return out


def apply_filter(filters: list[frozenset[str]], n: Node, nodes: list[Node]) -> bool:
    own = features(n, nodes)
    return any(f <= own for f in filters)
