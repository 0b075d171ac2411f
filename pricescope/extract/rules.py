"""Rules over a frozen page: a hierarchy of patterns, each an OR of filters, each filter an AND of conditions."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .dom import Node, parse


@dataclass(frozen=True)
class Attr:
    """A test of an attribute (or of the text, name 'text'): exact, substring, regexp or present."""

    name: str
    value: str = ""
    mode: str = "exact"

    def ok(self, n: Node) -> bool:
        got = n.text if self.name == "text" else n.attrs.get(self.name)
        if got is None:
            return False
        if self.mode == "present":
            return True
        if self.mode == "exact":
            return got == self.value
        if self.mode == "substring":
            return self.value in got
        if self.mode == "regexp":
            return re.search(self.value, got) is not None
        raise ValueError(f"no such mode: {self.mode}")


@dataclass(frozen=True)
class Context:
    """Another object of the same parent, before or after, at a distance in nodes between; named, for later conditions."""

    path: str
    attrs: tuple[Attr, ...] = ()
    where: str = "before"
    dmin: int = 0
    dmax: int | None = None
    name: str = ""


@dataclass(frozen=True)
class Contains:
    """An element inside the object; lacks turns it round."""

    path: str
    attrs: tuple[Attr, ...] = ()
    lacks: bool = False


@dataclass(frozen=True)
class Concept:
    """Text in a dictionary (is-a); with other, (text, text of a named context object) in a set of pairs."""

    values: frozenset
    other: str = ""


@dataclass(frozen=True)
class Filter:
    """Objects on a path below the parent that pass all conditions. Steps: tag, * (one), // (any depth), nearest:tag."""

    path: str
    conditions: tuple = ()
    nth: tuple[int, int] | None = None
    from_end: bool = False

    def narrowed(self, condition) -> Filter:
        return Filter(self.path, (*self.conditions, condition), self.nth, self.from_end)


@dataclass(frozen=True)
class Pattern:
    """target: element; list (runs of consecutive siblings); text (matches of a regular expression in the element's text)."""

    name: str
    parent: str | None
    filters: tuple[Filter, ...]
    target: str = "element"
    regexp: str = ""
    emit: bool = True

    def broadened(self, other: Filter) -> Pattern:
        return Pattern(self.name, self.parent, (*self.filters, other), self.target, self.regexp, self.emit)


@dataclass
class Instance:
    inst_id: int
    parent_inst: int
    first: int
    last: int
    text: str
    attrs: dict[str, str]
    refs: dict[str, int] = field(default_factory=dict)


def _steps(path: str) -> list[tuple[str, bool]]:
    out, deep = [], False
    for part in path.strip().split("/"):
        if part == "":
            deep = True
        else:
            out.append((part, deep))
            deep = False
    return out


def _reach(nodes: list[Node], kids: list[list[int]], at: int, path: str) -> list[int]:
    """Nodes on a path below one; -1 is the document. A path starts at any depth if it starts with //, else at children."""
    now = [at]
    for tag, deep in _steps(path if path.startswith("/") else "/" + path)[0:]:
        nearest = tag.startswith("nearest:")
        tag = tag.removeprefix("nearest:")
        found: set[int] = set()
        for x in now:
            if nearest:
                stack = list(kids[x])
                while stack:
                    y = stack.pop()
                    if nodes[y].tag == tag:
                        found.add(y)
                    else:
                        stack += kids[y]
            elif deep:
                lo, hi = (0, len(nodes)) if x < 0 else (x + 1, nodes[x].last + 1)
                found.update(y for y in range(lo, hi) if tag in ("*", nodes[y].tag))
            else:
                found.update(y for y in kids[x] if tag in ("*", nodes[y].tag))
        now = sorted(found)
    return now


class Page:
    def __init__(self, nodes: list[Node]):
        self.nodes = nodes
        self.kids: list[list[int]] = [[] for _ in range(len(nodes) + 1)]  # the last, -1, is the document
        for n in nodes:
            self.kids[n.parent].append(n.id)

    def near(self, x: int, scope: tuple[int, int], c: Context) -> int | None:
        """The nearest object of the context within the scope, or None."""
        lo, hi = scope
        best = None
        for y in _reach(self.nodes, self.kids, lo, c.path):
            n = self.nodes[y]
            if y == x or not lo < y <= hi or not all(a.ok(n) for a in c.attrs):
                continue
            d = x - n.last - 1 if c.where == "before" else y - self.nodes[x].last - 1
            if d >= c.dmin and (c.dmax is None or d <= c.dmax) and (best is None or d < best[0]):
                best = (d, y)
        return None if best is None else best[1]

    def passes(self, x: int, scope: tuple[int, int], conditions: tuple) -> dict[str, int] | None:
        """References that the conditions bound; None if one fails."""
        refs: dict[str, int] = {}
        n = self.nodes[x]
        for c in conditions:
            if isinstance(c, Attr):
                ok = c.ok(n)
            elif isinstance(c, Context):
                y = self.near(x, scope, c)
                ok = y is not None
                if ok and c.name:
                    refs[c.name] = y
            elif isinstance(c, Contains):
                ok = any(all(a.ok(self.nodes[y]) for a in c.attrs) for y in _reach(self.nodes, self.kids, x, c.path)) != c.lacks
            elif isinstance(c, Concept):
                ok = ((n.text, self.nodes[refs[c.other]].text) if c.other in refs else n.text) in c.values if not c.other or c.other in refs else any(p[0] == n.text for p in c.values)
            else:
                raise TypeError(f"no such condition: {c}")
            if not ok:
                return None
        return refs

    def instances(self, p: Pattern, parents: list[Instance]) -> list[Instance]:
        out: list[Instance] = []
        for up in parents:
            scope = (up.first, up.last)
            found: dict[int, dict[str, int]] = {}
            for f in p.filters:
                hits = [(x, r) for x in _reach(self.nodes, self.kids, up.first, f.path) if (r := self.passes(x, scope, f.conditions)) is not None]
                if f.nth:
                    lo, hi = f.nth
                    hits = hits[len(hits) - hi : len(hits) - lo + 1] if f.from_end else hits[lo - 1 : hi]
                for x, r in hits:
                    found.setdefault(x, r)
            xs = sorted(found)
            if p.target == "list":
                runs: list[list[int]] = []
                for x in xs:
                    last = self.nodes[runs[-1][-1]] if runs else None
                    if last and last.parent == self.nodes[x].parent and self.kids[last.parent].index(x) == self.kids[last.parent].index(last.id) + 1:
                        runs[-1].append(x)
                    else:
                        runs.append([x])
                out += [Instance(0, up.inst_id, r[0], self.nodes[r[-1]].last, " ".join(self.nodes[x].text for x in r), {}, found[r[0]]) for r in runs]
            elif p.target == "text":
                out += [Instance(0, up.inst_id, x, self.nodes[x].last, m.group(m.lastindex or 0), {}, found[x]) for x in xs for m in re.finditer(p.regexp, self.nodes[x].text)]
            else:
                out += [Instance(0, up.inst_id, x, self.nodes[x].last, self.nodes[x].text, self.nodes[x].attrs, found[x]) for x in xs]
        for i, o in enumerate(out):
            o.inst_id = i
        return out


def compile_patterns(patterns: list[Pattern], wanted: list[str] | None = None) -> list[Pattern]:
    """Parents before children; only what the wanted patterns need, so the rest isn't evaluated at all."""
    by = {p.name: p for p in patterns}
    need: dict[str, None] = {}

    def add(name: str, seen: tuple[str, ...] = ()) -> None:
        if name in seen:
            raise ValueError(f"patterns in a circle: {name}")
        p = by[name]
        if p.parent is not None:
            add(p.parent, (*seen, name))
        need.setdefault(name)

    for name in wanted or [p.name for p in patterns if p.emit]:
        add(name)
    return [by[n] for n in need]


def evaluate(nodes: list[Node], patterns: list[Pattern]) -> dict[str, list[Instance]]:
    page = Page(nodes)
    root = Instance(0, -1, -1, len(nodes) - 1, nodes[0].text if nodes else "", {})
    found: dict[str, list[Instance]] = {}
    for p in patterns:
        found[p.name] = page.instances(p, [root] if p.parent is None else found[p.parent])
    return found


INSTANCE = "page_id long, pattern string, inst_id int, parent_inst int, first_node int, last_node int, text string, attrs map<string,string>, refs map<string,int>"


def extract(pages: DataFrame, patterns: list[Pattern], wanted: list[str] | None = None) -> DataFrame:
    """Instances of all emitted patterns. A page is parsed once; its rules run where it is parsed, without a shuffle."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(INSTANCE))
    compiled = compile_patterns(patterns, wanted)
    shown = [p.name for p in compiled if p.emit]

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            rows = []
            for page_id, html in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                found = evaluate(parse(html), compiled)
                rows += [
                    {"page_id": page_id, "pattern": n, "inst_id": i.inst_id, "parent_inst": i.parent_inst, "first_node": i.first, "last_node": i.last, "text": i.text, "attrs": list(i.attrs.items()), "refs": list(i.refs.items())}
                    for n in shown for i in found[n]
                ]
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema)

    return pages.select("page_id", "html").mapInArrow(run, INSTANCE)


def assemble(instances: DataFrame, record: str, children: list[str]) -> DataFrame:
    """(page_id, inst_id, a sorted array for each child pattern): nested records, bottom up, one shuffle by page and record."""
    kids = instances.where(F.col("pattern").isin(children))
    one = kids.groupBy("page_id", "parent_inst").agg(
        *[F.array_sort(F.collect_list(F.when(F.col("pattern") == c, F.struct("inst_id", "text")))).alias(c) for c in children]
    )
    own = instances.where(F.col("pattern") == record).select("page_id", "inst_id")
    both = own.join(one.withColumnRenamed("parent_inst", "inst_id"), ["page_id", "inst_id"], "left")
    return both.select("page_id", "inst_id", *[F.transform(F.coalesce(F.col(c), F.array()), lambda x: x["text"]).alias(c) for c in children])


def validate(records: DataFrame, bounds: dict[str, tuple[int, int | None]], key: list[str]) -> DataFrame:
    """Violations of occurrence bounds: key, field, observed, expected. Fields are arrays; an empty result is a healthy wrapper."""
    each = []
    for f, (lo, hi) in bounds.items():
        n = F.size(F.col(f))
        bad = (n < lo) if hi is None else (n < lo) | (n > hi)
        each.append(F.when(bad, F.struct(F.lit(f).alias("field"), n.alias("observed"), F.lit(f"{lo}..{'*' if hi is None else hi}").alias("expected"))))
    found = F.filter(F.array(*each), lambda x: x.isNotNull())
    return records.select(*key, F.inline(found))


def fixpoint(nodes: list[Node], seed: Callable[[Node], bool], step: Callable[[Node, Node], bool], most: int | None = None) -> set[int]:
    """Least set that holds the seeds and every child y of a member x with step(x, y): a recursive unary predicate over the tree."""
    kids: dict[int, list[int]] = {}
    for n in nodes:
        kids.setdefault(n.parent, []).append(n.id)
    found = {n.id for n in nodes if seed(n)}
    work, rounds = list(found), 0
    while work and (most is None or rounds < most):
        work = [y for x in work for y in kids.get(x, ()) if y not in found and step(nodes[x], nodes[y])]
        found.update(work)
        rounds += 1
    return found


def convert_csv(rows: DataFrame, columns: list[str], page_id: str) -> DataFrame:
    """(page_id, html): rows of a spreadsheet as table pages, so that the same rules read them."""
    cell = lambda tag, x: F.concat(F.lit(f"<{tag}>"), F.coalesce(F.replace(F.replace(x.cast("string"), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit("")), F.lit(f"</{tag}>"))
    line = F.concat(F.lit("<tr>"), *[cell("td", F.col(c)) for c in columns], F.lit("</tr>"))
    head = "<tr>" + "".join(f"<th>{c}</th>" for c in columns) + "</tr>"
    body = rows.select(F.col(page_id).alias("page_id"), line.alias("row")).groupBy("page_id").agg(F.array_join(F.array_sort(F.collect_list("row")), "").alias("b"))
    return body.select("page_id", F.concat(F.lit(f"<table>{head}"), "b", F.lit("</table>")).alias("html"))


def known_or_new(extracted: DataFrame, store: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """Rows whose key the store has, and the others; null keys are new."""
    keys = store.select(key).distinct()
    return extracted.join(keys, key, "left_semi"), extracted.join(keys, key, "left_anti")


def concept(values: DataFrame, column: str, dictionary: DataFrame, word: str) -> DataFrame:
    """Rows whose value is in the dictionary."""
    return values.join(dictionary.select(F.col(word).alias(column)).distinct(), column, "left_semi")


def largest_block(pages: DataFrame, tags: tuple[str, ...] = ("p", "div", "td", "li")) -> DataFrame:
    """Generic harvesting without rules: (page_id, text) of the block with most own text."""
    from .dom import dom_nodes

    best = dom_nodes(pages, list(tags)).groupBy("page_id").agg(F.max(F.struct(F.length("own_text"), -F.col("node_id"), "own_text")).alias("s"))
    return best.select("page_id", F.col("s.own_text").alias("text"))
