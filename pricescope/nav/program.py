"""Navigation programs as data: page classes with actions, run for all input tuples at once over captured pages.

A state is one run of one tuple at one page. All live states are one DataFrame; an action is a projection of it or a
join with the edges of the page graph. A page class that is called gets its states in the next round, with the caller
on the stack; what a class puts out are rows, so a caller need not wait for what it calls, and control that returns to
it is the rest of its own actions. Rounds go on until no class has states, or a bound is met.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..io.store import stored

ALLOWED_OPS = {
    "button": {"click", "click_if_exists", "submit"}, "single_select": {"select"}, "multi_select": {"select", "deselect"}, "dropdown": {"select"},
    "checkbox": {"set", "clear", "toggle"}, "radio": {"select"}, "text_box": {"click", "click_if_exists", "submit", "set_value", "append_value", "get_value"},
}
STATE = ("tuple_id", "seq", "page_id", "params", "stack", "status", "error")


def value_of(v) -> Column:
    """'$name' reads a parameter, a Column is taken as it is, other values are literals."""
    if isinstance(v, Column):
        return v
    if isinstance(v, str) and v.startswith("$"):
        return F.col("params")[v[1:]]
    return F.lit(str(v))


def with_param(df: DataFrame, name: str, value: Column) -> DataFrame:
    kept = F.map_filter("params", lambda k, _: k != name)
    return df.withColumn("params", F.map_concat(kept, F.create_map(F.lit(name), value.cast("string"))))


@dataclass(frozen=True)
class Action:
    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        raise NotImplementedError


@dataclass(frozen=True)
class Mouse(Action):
    """A click follows the edge of its role; click_if_exists stays where there is none; move does nothing to the state."""

    op: str
    role: str = ""

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        if self.op == "move":
            return states
        if self.op not in ("click", "click_if_exists"):
            raise ValueError(f"no such mouse operation: {self.op}")
        edges = run.edges.where(F.col("role") == self.role).groupBy("src_page").agg(F.min(F.struct("ord", "dst_page"))["dst_page"].alias("to_page"))
        joined = states.join(edges, F.col("page_id") == F.col("src_page"), "left").drop("src_page")
        stay = F.coalesce("to_page", "page_id")
        out = joined.withColumn("was", F.col("to_page").isNull()).withColumn("page_id", stay)
        if self.op == "click":
            out = out.withColumn("status", F.when(F.col("was"), "error").otherwise(F.col("status")))
            out = out.withColumn("error", F.when(F.col("was"), f"no {self.role}").otherwise(F.col("error")))
        return out.select(*STATE)


@dataclass(frozen=True)
class Key(Action):
    """Types text into a field."""

    field: str
    text: object

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        return with_param(states, self.field, F.concat(F.coalesce(F.col("params")[self.field], F.lit("")), value_of(self.text)))


@dataclass(frozen=True)
class Control(Action):
    """A typed control: sets, appends, reads, selects or clicks; operations outside of its kind are refused."""

    kind: str
    op: str
    field: str = ""
    value: object = ""
    role: str = ""

    def __post_init__(self) -> None:
        if self.op not in ALLOWED_OPS.get(self.kind, ()):
            raise ValueError(f"{self.kind} has no operation {self.op}")

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        old = F.col("params")[self.field]
        if self.op in ("click", "click_if_exists", "submit"):
            return Mouse("click" if self.op == "submit" else self.op, self.role or self.op).apply(states, run)
        if self.op in ("set_value", "select") and self.kind != "multi_select":
            return with_param(states, self.field, value_of(self.value))
        if self.op in ("append_value", "select"):
            sep = "" if self.op == "append_value" else ","
            return with_param(states, self.field, F.when(F.coalesce(old, F.lit("")) == "", value_of(self.value)).otherwise(F.concat(old, F.lit(sep), value_of(self.value))))
        if self.op == "deselect":
            return with_param(states, self.field, F.array_join(F.array_remove(F.split(F.coalesce(old, F.lit("")), ","), value_of(self.value)), ","))
        if self.op == "get_value":
            return with_param(states, str(self.value), old)
        on = {"set": F.lit("true"), "clear": F.lit("false"), "toggle": F.when(old == "true", "false").otherwise("true")}
        return with_param(states, self.field, on[self.op])


def TextBox(op: str, field: str = "", value: object = "", role: str = "") -> Control:
    return Control("text_box", op, field, value, role)


def Dropdown(field: str, value: object) -> Control:
    return Control("dropdown", "select", field, value)


@dataclass(frozen=True)
class Param(Action):
    """A parameter from an expression over the state; created and extracted ones are alike."""

    name: str
    expr: str

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        return with_param(states, self.name, F.expr(self.expr))


@dataclass(frozen=True)
class Extract(Action):
    """Puts out one row for the state, with its parameters."""

    pattern: str

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        run.outputs.append(states.where("status = 'live'").select(F.lit(self.pattern).alias("pattern"), "tuple_id", "seq", "page_id", "params"))
        return states


@dataclass(frozen=True)
class Call(Action):
    """Opens a page class at the state's page; 'best:a|b' leaves the choice to each page's fingerprint."""

    cls: str

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        live = states.where("status = 'live'")
        down = _pushed(live, run.cls, F.lit(1))
        if not self.cls.startswith("best:"):
            run.calls.setdefault(self.cls, []).append(down)
            return states
        chosen = down.join(run.best.select(F.col("page_id").alias("fp"), "best_class"), F.col("page_id") == F.col("fp")).drop("fp")
        for c in self.cls.removeprefix("best:").split("|"):
            run.calls.setdefault(c, []).append(chosen.where(F.col("best_class") == c).drop("best_class"))
        return states


@dataclass(frozen=True)
class Recurse(Action):
    """Every edge of a role opens a page class at its end; control then returns to the caller."""

    role: str
    cls: str

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        edges = run.edges.where(F.col("role") == self.role).select("src_page", "dst_page", "ord")
        met = states.where("status = 'live'").join(edges, F.col("page_id") == F.col("src_page"))
        down = _pushed(met, run.cls, F.col("ord")).withColumn("page_id", F.col("dst_page")).select(*STATE)
        run.calls.setdefault(self.cls, []).append(down)
        return states


@dataclass(frozen=True)
class DbLoop(Action):
    """Every value of a table's column opens a page class with the value as parameter."""

    values: DataFrame
    column: str
    param: str
    cls: str

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        listed = self.values.select(F.col(self.column).cast("string").alias("v")).distinct()
        numbered = listed.withColumn("n", F.row_number().over(Window.orderBy("v")))
        met = with_param(states.where("status = 'live'").crossJoin(F.broadcast(numbered)), self.param, F.col("v"))
        run.calls.setdefault(self.cls, []).append(_pushed(met, run.cls, F.col("n")).select(*STATE))
        return states


@dataclass(frozen=True)
class Return(Action):
    """The rest of the class isn't run."""

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        return states.withColumn("status", F.when(F.col("status") == "live", "done").otherwise(F.col("status")))


@dataclass(frozen=True)
class Exit(Action):
    """The whole run of the tuple ends: nothing that comes later in it counts."""

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        run.exits.append(states.where("status = 'live'").select("tuple_id", "seq"))
        return Return().apply(states, run)


@dataclass(frozen=True)
class If(Action):
    cond: str
    then: tuple[Action, ...]
    els: tuple[Action, ...] = ()

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        yes = F.coalesce(F.expr(self.cond), F.lit(False)) & (F.col("status") == "live")
        return run.actions(states.where(yes), self.then).unionByName(run.actions(states.where(~yes), self.els))


@dataclass(frozen=True)
class While(Action):
    cond: str
    body: tuple[Action, ...]
    max_iter: int = 100

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        done, live = [], states
        for _ in range(self.max_iter):
            yes = F.coalesce(F.expr(self.cond), F.lit(False)) & (F.col("status") == "live")
            done.append(live.where(~yes))
            live = stored(run.actions(live.where(yes), self.body), "while")
            if live.isEmpty():
                break
        return reduce(DataFrame.unionByName, [*done, live])


@dataclass(frozen=True)
class Try(Action):
    """States that an action puts in error go on with the catch part; the final part is for all."""

    body: tuple[Action, ...]
    catch: tuple[Action, ...] = ()
    final: tuple[Action, ...] = ()

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        before = states.where("status <> 'live'")
        after = run.actions(states.where("status = 'live'"), self.body)
        failed = after.where("status = 'error'").withColumn("status", F.lit("live")).withColumn("error", F.lit(None).cast("string"))
        both = after.where("status <> 'error'").unionByName(run.actions(failed, self.catch))
        return before.unionByName(run.actions(both, self.final))


@dataclass(frozen=True)
class Switch(Action):
    """Goes to a tab among a page's opened ones (role tab): first, last, or by title."""

    by: str
    value: str = ""

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        tabs = run.edges.where(F.col("role") == "tab")
        if self.by == "title":
            tabs = tabs.where(F.col("title") == self.value)
        elif self.by not in ("first", "last"):
            raise ValueError("tabs are chosen by first, last or title")
        pick = F.max if self.by == "last" else F.min
        chosen = tabs.groupBy("src_page").agg(pick(F.struct("ord", "dst_page"))["dst_page"].alias("to_page"))
        out = states.join(chosen, F.col("page_id") == F.col("src_page"), "left").withColumn("page_id", F.coalesce("to_page", "page_id"))
        return out.select(*STATE)


@dataclass(frozen=True)
class Transform(Action):
    """A parameter from the page's html, by a function Column -> Column."""

    name: str
    fn: object

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        made = run.pages.select(F.col("page_id").alias("pp"), self.fn(F.col("html")).cast("string").alias("made"))
        out = states.join(made, F.col("page_id") == F.col("pp"), "left")
        return with_param(out, self.name, F.coalesce("made", F.lit(""))).select(*STATE)


@dataclass(frozen=True)
class Download(Action):
    """The page itself becomes part of the output, under a name."""

    to: str = "content"

    def apply(self, states: DataFrame, run: Run) -> DataFrame:
        return Extract("download").apply(Transform(self.to, lambda h: F.base64(F.encode(h, "UTF-8"))).apply(states, run), run)


@dataclass(frozen=True)
class PageClass:
    name: str
    actions: tuple[Action, ...]
    dialogs: dict[str, str] = field(default_factory=dict)


@dataclass(frozen=True)
class Program:
    """cap: most rows of the capped pattern in a tuple's run, in link order. cap_mode 'prose' lets so many through, 'literal' one fewer."""

    classes: tuple[PageClass, ...]
    start: str
    capped: str | None = None
    cap: int = 100
    cap_mode: str = "prose"
    exec_mode: str = "event"
    settings: dict[str, str] = field(default_factory=dict)

    def __post_init__(self) -> None:
        if self.exec_mode == "visual":
            raise NotImplementedError("visual execution needs a layout engine; captured pages have none")
        if self.exec_mode != "event" or self.cap_mode not in ("prose", "literal"):
            raise ValueError("exec_mode is event, cap_mode prose or literal")


def _pushed(states: DataFrame, cls: str, ord_: Column) -> DataFrame:
    frame = F.array(F.struct(F.lit(cls).alias("cls"), F.col("page_id").alias("page_id")))
    return states.withColumn("stack", F.concat("stack", frame)).withColumn("seq", F.concat("seq", F.array(ord_.cast("int"))))


def allowed(pages: DataFrame, settings: dict[str, str]) -> DataFrame:
    """Pages as a program's settings let them in: content_policy names elements that are left out, parted by commas."""
    if unknown := set(settings) - {"content_policy"}:
        raise ValueError(f"no such setting for captured pages: {sorted(unknown)}")
    for tag in filter(None, (t.strip() for t in settings.get("content_policy", "").split(","))):
        pages = pages.withColumn("html", F.regexp_replace("html", rf"(?is)<{tag}\b[^>]*>.*?</{tag}\s*>|<{tag}\b[^>]*>", ""))
    return pages


class Run:
    def __init__(self, program: Program, pages: DataFrame, edges: DataFrame, best: DataFrame | None):
        self.program, self.pages, self.edges, self.best = program, pages, edges, best
        self.outputs: list[DataFrame] = []
        self.exits: list[DataFrame] = []
        self.calls: dict[str, list[DataFrame]] = {}
        self.trace: list[DataFrame] = []
        self.cls, self.debug = "", False

    def answered(self, states: DataFrame, dialogs: dict[str, str]) -> DataFrame:
        """Dialogues that pages open (a column dialog with their kind) get the class's default reply, kept as a
        parameter; a state whose page opens one without a reply can't go on."""
        if "dialog" not in self.pages.columns:
            return states
        asked = self.pages.where("dialog is not null").select(F.col("page_id").alias("dp"), F.col("dialog").alias("kind"))
        replies = F.create_map(*[F.lit(x) for pair in dialogs.items() for x in pair]) if dialogs else F.create_map().cast("map<string,string>")
        reply, open_ = F.element_at(replies, F.col("kind")), F.col("kind").isNotNull() & (F.col("status") == "live")
        met = states.join(asked, F.col("page_id") == F.col("dp"), "left").withColumn("reply", reply)
        name = F.concat(F.lit("dialog:"), F.col("kind"))
        noted = F.map_concat(F.map_filter("params", lambda k, _: k != name), F.map_from_arrays(F.array(name), F.array("reply")))
        met = met.withColumn("params", F.when(open_ & F.col("reply").isNotNull(), noted).otherwise(F.col("params")))
        stuck = open_ & F.col("reply").isNull()
        met = met.withColumn("error", F.when(stuck, F.concat(F.lit("no reply to "), F.col("kind"))).otherwise(F.col("error")))
        return met.withColumn("status", F.when(stuck, F.lit("error")).otherwise(F.col("status"))).select(*STATE)

    def attempted(self, states: DataFrame, page_class: PageClass, retries: int) -> DataFrame:
        """The class's actions, run again from where a state entered the class if it fails. What a failed attempt put
        out, called or ended is dropped, unless it was the last one."""
        begun, calls = (len(self.outputs), len(self.exits)), {k: len(v) for k, v in self.calls.items()}
        after = self.actions(self.answered(states, page_class.dialogs), page_class.actions)
        for _ in range(retries):
            bad = stored(after.where("status = 'error'").select(F.col("tuple_id").alias("bt"), F.col("seq").alias("bs")).distinct(), "bad")
            if bad.isEmpty():
                break
            under = (F.col("tuple_id") == F.col("bt")) & (F.slice("seq", 1, F.size("bs")) == F.col("bs"))
            for made, begin in ((self.outputs, begun[0]), (self.exits, begun[1]), *((v, calls.get(k, 0)) for k, v in self.calls.items())):
                made[begin:] = [x.join(bad, under, "left_anti") for x in made[begin:]]
            again = states.join(bad, under, "left_semi")
            after = after.where("status <> 'error'").unionByName(self.actions(self.answered(again, page_class.dialogs), page_class.actions))
        return after

    def actions(self, states: DataFrame, actions: tuple[Action, ...]) -> DataFrame:
        for a in actions:
            still = states.where("status <> 'live'")
            states = a.apply(states.where("status = 'live'"), self).unionByName(still)
            if self.debug:
                self.trace.append(states.select(F.lit(self.cls).alias("cls"), F.lit(type(a).__name__).alias("action"), *STATE))
        return states


def run(program: Program, tuples: DataFrame, pages: DataFrame, edges: DataFrame, best: DataFrame | None = None, *, upto: int | None = None, debug: bool = False, retries: int = 0, most_rounds: int = 200) -> dict[str, DataFrame]:
    """outputs (pattern, tuple_id, seq, page_id, params) in seq order after cap and exits; failed states; trace, with debug.

    tuples: tuple_id, page_id, params. edges: src_page, role, dst_page, ord (title for tabs). Failed states are run
    again so often; upto stops after so many rounds.
    """
    r = Run(program, allowed(pages, program.settings), edges, best)
    r.debug = debug
    classes = {c.name: c for c in program.classes}
    none = F.array().cast("array<int>")
    first = tuples.select("tuple_id", none.alias("seq"), "page_id", "params", F.array().cast("array<struct<cls:string,page_id:bigint>>").alias("stack"), F.lit("live").alias("status"), F.lit(None).cast("string").alias("error"))
    waiting, outputs, exits, failed = {program.start: first}, [], [], []
    for round_ in range(most_rounds):
        if not waiting or (upto is not None and round_ >= upto):
            break
        r.outputs, r.exits, r.calls = [], [], {}
        for name, states in waiting.items():
            r.cls = name
            after = r.attempted(states, classes[name], retries)
            failed.append(after.where("status = 'error'").select(F.lit(name).alias("cls"), *STATE))
        # what a round made is written: plans don't grow with rounds
        outputs += [stored(o, "out") for o in r.outputs]
        exits += [stored(e, "exit") for e in r.exits]
        waiting = {}
        for name, parts in r.calls.items():
            live = stored(reduce(DataFrame.unionByName, [p.select(*STATE) for p in parts]), "states")
            if not live.isEmpty():
                waiting[name] = live
    else:
        raise RuntimeError(f"states were left after {most_rounds} rounds")
    spark = tuples.sparkSession
    empty = spark.createDataFrame([], "pattern string, tuple_id bigint, seq array<int>, page_id bigint, params map<string,string>")
    out = reduce(DataFrame.unionByName, outputs, empty)
    if exits:
        cut = reduce(DataFrame.unionByName, exits).groupBy("tuple_id").agg(F.min("seq").alias("cut"))
        out = out.join(cut, "tuple_id", "left").where(F.col("cut").isNull() | (F.col("seq") <= F.col("cut"))).drop("cut")
    if program.capped:
        most = program.cap - (program.cap_mode == "literal")
        capped = out.where(F.col("pattern") == program.capped)
        kept = apply_cap(capped, most).select("tuple_id", "seq")
        # rows below a capped one go with it
        under = out.where(F.col("pattern") != program.capped).join(
            kept.select(F.col("tuple_id").alias("kt"), F.col("seq").alias("ks")),
            (F.col("tuple_id") == F.col("kt")) & (F.slice("seq", 1, F.size("ks")) == F.col("ks")), "left_semi",
        )
        shorter = out.where(F.col("pattern") != program.capped).join(capped.select(F.col("tuple_id").alias("kt"), F.size("seq").alias("kn")).distinct(), (F.col("tuple_id") == F.col("kt")) & (F.size("seq") >= F.col("kn")), "left_anti")
        out = apply_cap(capped, most).unionByName(under).unionByName(shorter)
    result = {"outputs": out, "failed": reduce(DataFrame.unionByName, failed)}
    if debug:
        result["trace"] = reduce(DataFrame.unionByName, r.trace)
    return result


def apply_cap(rows: DataFrame, most: int) -> DataFrame:
    """The first rows of each tuple in seq order; a rank limit that the engine pushes below the shuffle."""
    at = F.row_number().over(Window.partitionBy("tuple_id").orderBy("seq", "page_id"))
    return rows.withColumn("_at", at).where(F.col("_at") <= most).drop("_at")


def record(trace: DataFrame) -> DataFrame:
    """(actor, n_actions, actions): a recorded trace (actor, at, event, target) as an ordered action list."""
    steps = F.array_sort(F.collect_list(F.struct("at", "event", "target")))
    return trace.groupBy("actor").agg(F.count("*").alias("n_actions"), F.transform(steps, lambda s: F.concat_ws(":", s["event"], s["target"])).alias("actions"))


def crawl(edges: DataFrame, start: DataFrame, most_depth: int | None = None) -> DataFrame:
    """(page_id, depth): plain fetching along links, without a program: breadth first, an anti-join a level, until
    nothing new is found; or the pages within most_depth links, if that is given."""
    seen = stored(start.select("page_id", F.lit(0).alias("depth")).distinct(), "crawl")
    front, depth = seen, 0
    while most_depth is None or depth < most_depth:
        depth += 1
        step = front.join(edges, F.col("page_id") == F.col("src_page")).select(F.col("dst_page").alias("page_id")).distinct()
        front = stored(step.join(seen, "page_id", "left_anti").withColumn("depth", F.lit(depth)), "crawl")
        if front.isEmpty():
            break
        seen = seen.unionAll(front)
        if depth % 20 == 0:  # a plan of few files
            seen = stored(seen, "crawl")
    return seen
