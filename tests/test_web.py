import pytest
from pyspark.sql import functions as F

from pricescope.extract import output, rules
from pricescope.extract.dom import dom_nodes, parse
from pricescope.extract.rules import Attr, Concept, Contains, Context, Filter, Pattern
from pricescope.io.layers import table
from pricescope.locate import locators, templates
from pricescope.nav import graph
from pricescope.nav import program as nav

PAGE = "<html><body><h1>T</h1><ul><li>one<li>two</ul><p>a<b>b<p class='x y'>c &amp; d<script>if(1){'</p>'}</script><table><tr><td>1<td>2<tr><td>3<td>4</table><p>end"


def test_tree():
    nodes = parse(PAGE)
    assert [n.tag for n in nodes] == ["html", "body", "h1", "ul", "li", "li", "p", "b", "p", "script", "table", "tr", "td", "td", "tr", "td", "td", "p"]
    for n in nodes:
        assert all((m.id in range(n.id + 1, n.last + 1)) == any(a == n.id for a in chain(nodes, m)) for m in nodes)
    assert [n.text for n in nodes if n.tag == "p"] == ["ab", "c & d", "end"] and [n.ordinal for n in nodes if n.tag == "td"] == [1, 2, 1, 2]


def chain(nodes, m):
    while m.parent >= 0:
        m = nodes[m.parent]
        yield m.id


def texts(pattern, html=PAGE, *more):
    return [i.text for i in rules.evaluate(parse(html), [*more, pattern])[pattern.name]]


def test_rules():
    assert texts(Pattern("a", None, (Filter("//li", nth=(2, 2)),))) == ["two"]
    assert texts(Pattern("a", None, (Filter("//li", nth=(1, 1), from_end=True),))) == ["two"]
    assert texts(Pattern("a", None, (Filter("//p", (Attr("class", "x", "substring"),)), Filter("//h1")))) == ["T", "c & d"]
    assert texts(Pattern("a", None, (Filter("//p", (Contains("//b"),)),))) == ["ab"]
    assert texts(Pattern("a", None, (Filter("//p", (Contains("//b", lacks=True),)),))) == ["c & d", "end"]
    assert texts(Pattern("a", None, (Filter("//p", (Context("//ul", dmin=0, dmax=0),)),))) == ["ab"]
    assert texts(Pattern("a", None, (Filter("//p", (Context("//table", where="after", dmax=0),)),))) == ["c & d"]
    assert texts(Pattern("a", None, (Filter("//td", (Concept(frozenset({"1", "4"})),)),))) == ["1", "4"]
    assert texts(Pattern("a", None, (Filter("//li"),), target="list")) == ["one two"]
    assert texts(Pattern("a", None, (Filter("//p"),), target="text", regexp="[a-c]")) == ["a", "b", "c"]
    assert texts(Pattern("a", "row", (Filter("td", nth=(2, 2)),)), PAGE, Pattern("row", None, (Filter("//tr"),))) == ["2", "4"]
    assert texts(Pattern("a", None, (Filter("//nearest:tr"),))) == ["12", "34"]


def test_only_what_is_asked_for_runs():
    ps = [Pattern("a", None, (Filter("//p"),)), Pattern("b", "a", (Filter("//b"),)), Pattern("c", None, (Filter("//li"),))]
    assert [p.name for p in rules.compile_patterns(ps, ["b"])] == ["a", "b"]
    with pytest.raises(ValueError):
        rules.compile_patterns([Pattern("a", "b", ()), Pattern("b", "a", ())])


def test_fixpoint_against_closure():
    nodes = parse(PAGE)
    got = rules.fixpoint(nodes, lambda n: n.tag == "table", lambda up, n: True)
    assert got == {n.id for n in nodes if n.tag == "table" or any(nodes[a].tag == "table" for a in chain(nodes, n))}


def test_assemble_and_validate(spark):
    pages = spark.createDataFrame([(1, PAGE), (2, "<table><tr><td>9</table>"), (3, None)], "page_id long, html string")
    ps = templates.table(columns={"x": 1, "y": 2})
    recs = rules.assemble(rules.extract(pages, ps), "row", ["x", "y"])
    assert sorted((r["page_id"], r["x"], r["y"]) for r in recs.collect()) == [(1, ["1"], ["2"]), (1, ["3"], ["4"]), (2, ["9"], [])]
    bad = rules.validate(recs, {"x": (1, 1), "y": (1, None)}, ["page_id"]).collect()
    assert [tuple(b) for b in bad] == [(2, "y", 0, "1..*")]


def test_outputs(spark):
    df = spark.createDataFrame([("1.234,56 EUR",), ("$1,234.56",), ("n/a",), ("7 usd",)], "t string")
    got = [r[0] and (str(r[0]["amount"]), r[0]["currency"]) for r in df.select(output.annotate_price(F.col("t"))).collect()]
    assert got == [("1234.56", "EUR"), ("1234.56", "USD"), None, ("7.00", "USD")]
    dates = spark.createDataFrame([("2024-02-03",), ("03.02.2024",), ("02/03/2024",), ("never",)], "t string").select(output.std_date(F.col("t"))).collect()
    assert [str(d[0]) for d in dates] == ["2024-02-03"] * 3 + ["None"]


def test_csv_becomes_a_page(spark):
    df = spark.createDataFrame([(1, "a<b", 3)], "k long, n string, v int")
    page = rules.convert_csv(df, ["n", "v"], "k")
    assert [r["text"] for r in rules.extract(page, [Pattern("c", None, (Filter("//td"),))]).orderBy("inst_id").collect()] == ["a<b", "3"]


def test_locator_beats_the_absolute_path(spark, sf):
    pages = table(spark, sf, "pages")
    nodes = parse(pages.orderBy("page_id").first()["html"])
    loc = {"ad": locators.build_locator(nodes, next(n.id for n in nodes if n.attrs.get("class") == "ad"))}
    n = pages.count()
    for edit in ("none", "class_dropped", "wrapped", "sibling", "id_added"):
        changed = locators.perturb(pages, edit)
        found = {r["stage"]: r["n"] for r in locators.locate_rate(locators.resolve(changed, loc)).collect()}
        assert sum(v for k, v in found.items() if k is not None) == n
    moved = locators.perturb(pages, "sibling")
    right = table(spark, sf, "pages").select("page_id", F.regexp_extract("html", 'class="ad">(.{5})', 1).alias("w"))
    hit = lambda stages: locators.resolve(moved, loc, stages).join(right, "page_id").where(F.col("text").startswith(F.col("w"))).count()
    assert hit((1, 2, 3, 4)) == n > hit((0,))


def test_learned_filter_separates():
    nodes = parse(PAGE)
    examples = [(locators.features(n, nodes), n.tag in ("td", "li")) for n in nodes]
    learned = locators.learn_filter(examples)
    assert all(locators.apply_filter(learned, n, nodes) == (n.tag in ("td", "li")) for n in nodes)


def world(spark, n_details=3):
    edges = [(1, "detail", 100 + i, i) for i in range(n_details)] + [(1, "next", 2, 1), (2, "detail", 200, 1), (100, "ad", 900, 1)]
    pages = spark.createDataFrame([(p, f"<p>{p}") for p in {e[0] for e in edges} | {e[2] for e in edges}], "page_id long, html string")
    tuples = spark.createDataFrame([(7, 1, {"q": "x"})], "tuple_id long, page_id long, params map<string,string>")
    return tuples, pages, spark.createDataFrame(edges, "src_page long, role string, dst_page long, ord int")


def program(*details, **kw):
    return nav.Program((nav.PageClass("overview", (nav.Recurse("detail", "details"), nav.Recurse("next", "overview"))), nav.PageClass("details", details)), "overview", **kw)


def pages_of(result):
    return [r["page_id"] for r in result["outputs"].orderBy("seq", "page_id").collect()]


def test_recursion_and_cap(spark):
    t, p, e = world(spark)
    assert sorted(pages_of(nav.run(program(nav.Extract("record")), t, p, e))) == [100, 101, 102, 200]
    for cap, mode, n in ((2, "prose", 2), (2, "literal", 1), (9, "prose", 4)):
        assert len(pages_of(nav.run(program(nav.Extract("record"), capped="record", cap=cap, cap_mode=mode), t, p, e))) == n


def test_control_flow(spark):
    t, p, e = world(spark)
    run = lambda *a: nav.run(program(*a), t, p, e)
    assert len(pages_of(run(nav.Return(), nav.Extract("r")))) == 0
    assert sorted(pages_of(run(nav.Mouse("click_if_exists", "ad"), nav.Extract("r")))) == [101, 102, 200, 900]
    failed = run(nav.Mouse("click", "ad"), nav.Extract("r"))
    assert pages_of(failed) == [900] and failed["failed"].count() == 3
    assert sorted(pages_of(run(nav.Try((nav.Mouse("click", "ad"),), (nav.Param("x", "'caught'"),)), nav.Extract("r")))) == [101, 102, 200, 900]
    assert pages_of(run(nav.If("page_id = 101", (nav.Extract("r"),)))) == [101]
    looped = run(nav.Param("i", "'0'"), nav.While("cast(params['i'] as int) < 3", (nav.Param("i", "cast(cast(params['i'] as int) + 1 as string)"),)), nav.Extract("r"))
    assert {r["params"]["i"] for r in looped["outputs"].collect()} == {"3"}
    assert pages_of(run(nav.Extract("r"), nav.Exit())) == [100]
    debug = nav.run(program(nav.Extract("r")), t, p, e, debug=True)
    assert debug["trace"].count() > 0 and nav.run(program(nav.Extract("r")), t, p, e, upto=1)["outputs"].count() == 0


def test_retries_put_out_once(spark):
    t, p, e = world(spark)
    for retries in (0, 2):
        done = nav.run(program(nav.Extract("record"), nav.Mouse("click", "nowhere")), t, p, e, retries=retries)
        assert sorted(pages_of(done)) == [100, 101, 102, 200] and done["failed"].count() == 4


def test_dialogs_and_settings(spark):
    t, p, e = world(spark)
    p = p.withColumn("dialog", F.when(F.col("page_id") == 100, "alert").when(F.col("page_id") == 101, "login"))
    details = nav.PageClass("details", (nav.Extract("record"),), {"alert": "ok"})
    done = nav.run(nav.Program((nav.PageClass("overview", (nav.Recurse("detail", "details"), nav.Recurse("next", "overview"))), details), "overview"), t, p, e)
    assert {r["page_id"]: r["params"].get("dialog:alert") for r in done["outputs"].collect()} == {100: "ok", 102: None, 200: None}
    assert [(r["page_id"], r["error"]) for r in done["failed"].collect()] == [(101, "no reply to login")]
    page = spark.createDataFrame([(1, "<p>a<script>x='</p>'</script><img src=b>c")], "page_id long, html string")
    assert nav.allowed(page, {"content_policy": "script, img"}).first()["html"] == "<p>ac"
    with pytest.raises(ValueError):
        nav.allowed(page, {"agent": "x"})


def test_crawl_has_no_depth_limit(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(60)], "src_page long, dst_page long")
    start = spark.createDataFrame([(0,)], "page_id long")
    assert nav.crawl(e, start).count() == 61 and nav.crawl(e, start, 10).count() == 11


def test_controls(spark):
    t, p, e = world(spark)
    acts = (
        nav.TextBox("set_value", "a", "$q"), nav.TextBox("append_value", "a", "!"), nav.TextBox("get_value", "a", "kept"), nav.Dropdown("d", "v"), nav.Control("checkbox", "toggle", "c"),
        nav.Control("multi_select", "select", "m", "1"), nav.Control("multi_select", "select", "m", "2"), nav.Control("multi_select", "deselect", "m", "1"), nav.Key("k", "z"), nav.Transform("n", F.length), nav.Extract("r"),
    )
    got = nav.run(program(*acts), t, p, e)["outputs"].where("page_id = 100").first()["params"]
    assert {k: got[k] for k in "adcmk"} == {"a": "x!", "d": "v", "c": "true", "m": "2", "k": "z"} and got["kept"] == "x!" and got["n"] == "6"
    with pytest.raises(ValueError):
        nav.TextBox("toggle", "a")
    with pytest.raises(NotImplementedError):
        program(exec_mode="visual")


def test_option_loop_and_best_class(spark):
    t, p, e = world(spark)
    options = spark.createDataFrame([("red",), ("blue",)], "option string")
    best = p.select("page_id", F.lit("overview").alias("best_class"))
    out = nav.run(graph.four_class_program(options), t, p, e, best)["outputs"]
    assert {r["pattern"]: r["n"] for r in out.groupBy("pattern").agg(F.count("*").alias("n")).collect()} == {"record": 4, "option": 8}


def test_node_table(spark, sf):
    assert dom_nodes(table(spark, sf, "pages")).where("tag = 'article'").count() == table(spark, sf, "pages").count()
