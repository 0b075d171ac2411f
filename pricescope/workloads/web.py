"""Workloads of navigation, extraction, locating, jobs, cluster and streams, with their SQL."""

from __future__ import annotations

from dataclasses import asdict

from pyspark.sql import functions as F

from ..cluster import cluster as K
from ..extract import output as X
from ..extract import rules as E
from ..extract.dom import dom_nodes, parse
from ..io.layers import offers, table
from ..io.store import stored
from ..jobs import jobs as J
from ..locate import locators as L
from ..locate.templates import propose_rules
from ..mart.offers import snapshot
from ..nav import graph as G
from ..nav import program as N
from ..stream import streams as S

P, A = E.Pattern, E.Attr


def _pages(s, d):
    return table(s, d, "pages")


def dom_counts(s, d):
    nodes = dom_nodes(_pages(s, d), ["a", "li", "h1"])
    n = nodes.groupBy("page_id").agg(*[F.count_if(F.col("tag") == t).alias(f"n_{t}") for t in ("a", "li", "h1")])
    return _pages(s, d).select("page_id").join(n, "page_id", "left").na.fill(0)


def titles(s, d):
    return E.extract(_pages(s, d), [P("title", None, (E.Filter("//title"),))]).select("page_id", "text")


def links(s, d):
    rule = [P("link", None, (E.Filter("//nav//a", (A("href", mode="present"),)),))]
    return E.extract(_pages(s, d), rule).select("page_id", F.col("inst_id").cast("long").alias("ord"), F.col("attrs")["href"].alias("href"), "text")


def paragraphs(s, d):
    rule = [P("article", None, (E.Filter("//article"),), emit=False), P("p", "article", (E.Filter("//p"),))]
    return E.extract(_pages(s, d), rule).select("page_id", F.col("inst_id").cast("long").alias("ord"), "text")


def ads(s, d):
    rule = [P("ad", None, (E.Filter("//div", (A("class", "ad"),)), E.Filter("//aside", (A("class", "promo", "substring"),))))]
    return E.extract(_pages(s, d), rule).select("page_id", "text")


def before_rule(s, d):
    """Paragraphs of the article with its heading before them at most 4 nodes away, and the heading's node."""
    head = E.Context("//h1", where="before", dmin=0, dmax=4, name="head")
    rule = [P("article", None, (E.Filter("//article"),), emit=False), P("p", "article", (E.Filter("//p", (head,)),))]
    return E.extract(_pages(s, d), rule).select("page_id", "first_node", F.col("refs")["head"].alias("head_node"), "text")


def constraint_alerts(s, d):
    """Pages against a model: one heading, one advertisement, one or more paragraphs; and whether the page is whole."""
    names = ("h1", "ad", "p")
    rule = [
        P("page", None, (E.Filter("//html"),)), P("h1", "page", (E.Filter("//h1"),)), P("ad", "page", (E.Filter("//div", (A("class", "ad"),)),)), P("p", "page", (E.Filter("//p"),)),
    ]
    records = E.assemble(E.extract(_pages(s, d), rule), "page", list(names))
    bad = E.validate(records, {"h1": (1, 1), "ad": (1, 1), "p": (1, None)}, ["page_id"])
    cut = _pages(s, d).where(~F.col("html").contains("</body>")).select("page_id", F.lit("body_end").alias("field"), F.lit(0).alias("observed"), F.lit("1..1").alias("expected"))
    return bad.unionAll(cut).withColumn("observed", F.col("observed").cast("long"))


def harvest_generic(s, d):
    return E.largest_block(_pages(s, d))


def known_or_new(s, d):
    docs = table(s, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("text"))
    known, new = E.known_or_new(docs, table(s, d, "benchmark").select("text"), "text")
    return known.groupBy(F.lit("known").alias("kind")).agg(F.count("*").alias("n")).unionAll(new.groupBy(F.lit("new").alias("kind")).agg(F.count("*").alias("n")))


def concept_filter(s, d):
    """Words of part types and segments that name a region or nation, is-a tests by dictionary."""
    words = table(s, d, "nation").select(F.col("n_name").alias("word")).unionAll(table(s, d, "region").select("r_name")).unionAll(table(s, d, "part").select("p_type").distinct())
    return E.concept(words, "word", table(s, d, "region"), "r_name").groupBy("word").agg(F.count("*").alias("n"))


def price_tokens(s, d):
    c = F.round(F.col("l_extendedprice") * 100).cast("long")
    text = F.concat((F.expr("cast(c div 100 as string)")), F.lit("."), F.lpad((F.col("c") % 100).cast("string"), 2, "0"), F.when(F.col("l_linenumber") % 2 == 0, " EUR").otherwise(" USD"))
    p = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", c.alias("c")).withColumn("t", X.annotate_price(text))
    return p.groupBy(F.col("t.currency").alias("currency")).agg(F.count("*").alias("n"), F.sum((F.col("t.amount") * 100).cast("long")).alias("sum_cents"))


def output_rules(s, d):
    docs = table(s, d, "documents").select("doc_id", F.col("text"))
    return docs.select("doc_id", X.checksum(X.replace_chars(F.col("text"), "abc", "xyz")).alias("checksum"), F.length(X.clean_ws(F.col("text"))).cast("long").alias("n_clean"))


def _locator(s, d):
    """Recorded on the page of least page_id, as a wrapper's designer would on a sample."""
    html = _pages(s, d).orderBy("page_id").limit(1).first()["html"]
    nodes = parse(html)
    return {"ad": L.build_locator(nodes, next(n.id for n in nodes if n.attrs.get("class") == "ad")), "h1": L.build_locator(nodes, next(n.id for n in nodes if n.tag == "h1"))}


def locator_robust(s, d):
    """By edit and method: pages on which the located text is the template's."""
    loc, out = _locator(s, d), None
    truth = _pages(s, d).select(F.col("page_id").alias("tp"), F.regexp_extract("html", r'(?s)<div class="ad">(.*?)</div>', 1).alias("ad"), F.regexp_extract("html", r"(?s)<h1>(.*?)</h1>", 1).alias("h1"))
    truth = truth.select("tp", F.explode(F.create_map(F.lit("ad"), "ad", F.lit("h1"), "h1")).alias("tn", "want"))
    plain = lambda c: F.regexp_replace(c, r"\s|&[a-z]+;?|[&\"<>]", "")
    for edit in ("none", "class_dropped", "wrapped", "sibling", "id_added"):
        for method, stages in (("fallback", (1, 2, 3, 4)), ("absolute", (0,))):
            r = L.resolve(L.perturb(_pages(s, d), edit), loc, stages)
            hit = r.join(truth, (F.col("page_id") == F.col("tp")) & (F.col("name") == F.col("tn")), "left")
            row = hit.groupBy("name").agg(F.count("*").alias("n"), F.count_if(plain(F.coalesce("text", F.lit("-"))) == plain(F.col("want"))).alias("n_right"), F.max("stage").cast("long").alias("last_stage"))
            row = row.select(F.lit(edit).alias("edit"), F.lit(method).alias("method"), "*")
            out = row if out is None else out.unionAll(row)
    return out


def learn_filter(s, d):
    """A filter for article paragraphs learned on one page, applied to all: by page, nodes it takes and how many of them are article paragraphs."""
    nodes = parse(_pages(s, d).orderBy("page_id").limit(1).first()["html"])
    examples = [(L.features(n, nodes), n.tag == "p" and "/article/" in n.path) for n in nodes]
    rule = L.learn_filter(examples)

    def run(parts):
        import pyarrow as pa

        for part in parts:
            rows = []
            for page_id, html in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                ns = parse(html)
                hits = [n for n in ns if L.apply_filter(rule, n, ns)]
                rows.append({"page_id": page_id, "n_taken": len(hits), "n_right": sum(n.tag == "p" and "/article/" in n.path for n in hits)})
            yield pa.RecordBatch.from_pylist(rows, pa.schema([("page_id", pa.int64()), ("n_taken", pa.int64()), ("n_right", pa.int64())]))

    return _pages(s, d).select("page_id", "html").mapInArrow(run, "page_id long, n_taken long, n_right long")


def proposed_rules(s, d):
    vocabulary = {"common": ("the", "and", "der", "les", "los")}
    return propose_rules(dom_nodes(_pages(s, d)), vocabulary)


def _starts(s, d):
    return _pages(s, d).select("page_id", G.host(F.col("url")).alias("host")).groupBy("host").agg(F.min("page_id").alias("page_id"))


def link_recursion(s, d):
    return G.link_depths(G.page_edges(_pages(s, d)), _starts(s, d)).withColumn("depth", F.col("depth").cast("long"))


def crawl_plain(s, d):
    e = G.page_edges(_pages(s, d)).where("role = 'detail'")
    return N.crawl(e, _starts(s, d)).withColumn("depth", F.col("depth").cast("long"))


def best_class(s, d):
    prints = G.fingerprint(_pages(s, d))
    samples = prints.join(_pages(s, d).select("page_id", "html"), "page_id")
    cls = F.when(F.length("html") < 2500, "short").otherwise("long")
    return G.best_class(prints, G.class_fingerprints(samples.withColumn("cls", cls)))


def program_walk(s, d):
    """The worked program run over the page graph: from each host's first page, every detail page once for each overview page that lists it."""
    e = G.page_edges(_pages(s, d)).where("role = 'detail'")
    t = _starts(s, d).select(F.col("page_id").alias("tuple_id"), "page_id", F.map_from_arrays(F.array(F.lit("count")), F.array(F.lit("0"))).alias("params"))
    best = _pages(s, d).select("page_id", F.lit("overview").alias("best_class"))
    out = N.run(G.four_class_program(cap=100), t, _pages(s, d).select("page_id", "html"), e, best)["outputs"]
    return out.where("pattern = 'record'").select("tuple_id", "page_id", F.element_at("seq", -1).cast("long").alias("position"))


def tuple_generation(s, d):
    parts = table(s, d, "part")
    t = J.make_tuples(J.price_bands(parts, 25), parts.select("p_type").distinct(), parts.select("p_brand").distinct())
    return J.merge_params(t, ["lo", "hi"], "range")


def price_range_merge(s, d):
    t = J.merge_params(J.price_bands(table(s, d, "part"), 25), ["lo", "hi"], "range")
    return J.split_param(t, "range", ["lo_text", "hi_text"])


def route_tuples(s, d):
    t = J.price_bands(table(s, d, "part"), 25)
    w = table(s, d, "supplier").select("s_suppkey", (900 + F.col("s_suppkey") % 50).alias("from_price"))
    return J.route(t, w, (F.col("lo") <= F.col("from_price")) & (F.col("from_price") < F.col("hi")))


def _events(s, d):
    return table(s, d, "events")


def merge_streams(s, d):
    e = _events(s, d)
    parts = [e.where(F.col("event_type") == t).select("event_id", "user_id", F.col("value").alias(f"{t}_value")) for t in ("view", "purchase", "error")]
    both = J.merge_streams(parts, F.coalesce("view_value", "purchase_value", "error_value") >= 25)
    c = lambda n: F.count_if(F.col(n).isNotNull()).alias(n.replace("_value", "s"))
    return both.groupBy("user_id").agg(F.count("*").alias("n"), c("view_value"), c("purchase_value"), c("error_value"))


def _console(s, d):
    return J.console(J.job_log(_events(s, d)))


def adapt_workers(s, d, adapt=True):
    state = _console(s, d).select("job_id", "n_open", "avg_centi", F.lit(86_400).alias("remaining"), (F.col("job_id") % 3).alias("priority"), (F.col("job_id") % 2).alias("deadline"), (F.col("job_id") != 7).alias("active"))
    return J.adapt_workers(state, 64, adapt=adapt)


def console_totals(s, d):
    return J.console_totals(_console(s, d))


def expected_gap(s, d):
    plan = s.range(8).select(F.col("id").alias("job_id"), F.lit(500).cast("long").alias("expected"))
    return J.expected_gap(plan, J.job_log(_events(s, d)))


def retry_queue(s, d):
    failures = J.job_log(_events(s, d)).where("status = 'failed'").groupBy("job_id", (F.col("tuple_id") % 50).alias("tuple_id")).agg(F.count("*").alias("n_failed"))
    again, alert = J.retry_split(failures)
    return again.withColumn("verdict", F.lit("requeue")).unionAll(alert.withColumn("verdict", F.lit("alert")))


def merged_plan(s, d):
    """Regular jobs from their first tuple on, and a job on demand for every signup, as one plan."""
    log = J.job_log(_events(s, d))
    regular = log.groupBy("job_id").agg(F.min("ts").alias("at")).select("job_id", "at", (F.col("job_id") % 3).alias("priority"))
    adhoc = _events(s, d).where("event_type = 'signup'").select((F.col("event_id") + 8).alias("job_id"), F.col("ts").alias("at"), F.lit(5).cast("long").alias("priority"))
    return J.merge_plan(regular, adhoc)


def machines_needed(s, d):
    return K.needed_machines(_console(s, d).withColumn("remaining", F.lit(3600)), 4)


def _req(s, d):
    return K.requests(_events(s, d))


def _busy(s, d, factor=40):
    """The same requests with services so many times as long, so that machines fill up."""
    return _req(s, d).withColumn("service", F.col("service") * factor)


CLUSTERS = {"rules": K.preset("cloud"), "centre": K.preset("centre"), "farm": K.preset("farm", 4), "single": K.preset("single"), "immediate": K.Config(shutdown="immediate"), "round robin": K.Config(policy="round_robin"), "first free": K.Config(policy="first_free")}


def autoscale_sim(s, d):
    out = None
    for name, c in CLUSTERS.items():
        row = K.summary(K.simulate(_busy(s, d), c)).select(F.lit(name).alias("preset"), "*")
        out = row if out is None else out.unionAll(row)
    return out


def dispatch_invariants(s, d):
    c = K.preset("cloud")
    return K.invariants(stored(K.simulate(_busy(s, d), c), "log"), _busy(s, d), c)


def autoscale_stream(s, d):
    log = S.drained(S.autoscale(K.requests(S.table_stream(s, d, "events")).withColumn("service", F.col("service") * 40), asdict(K.preset("cloud"))), "autoscale")
    return K.summary(log)


def _windowed(kind):
    fn = {"tumbling": S.load_tumbling, "sliding": S.load_sliding, "session": S.load_sessions}[kind]
    return lambda s, d: S.drained(fn(S.table_stream(s, d, "events")), kind, "complete").withColumn("start", F.col("start").cast("timestamp_ntz"))


def conversation_trace(s, d):
    c = table(s, d, "conversations").select(F.col("conv_id").alias("actor"), F.col("turn").alias("at"), F.col("role").alias("event"), F.length("text").cast("string").alias("target"))
    return N.record(c).select("actor", "n_actions", F.array_join("actions", ">").alias("actions"))


QUERIES = {
    "dom_nodes": dom_counts, "extract_titles": titles, "extract_links": links, "extract_paragraphs": paragraphs, "extract_ads": ads, "before_rule": before_rule,
    "constraint_alerts": constraint_alerts, "harvest_generic": harvest_generic, "known_or_new": known_or_new, "concept_filter": concept_filter, "price_tokens": price_tokens, "output_rules": output_rules,
    "locator_robust": locator_robust, "learn_filter": learn_filter, "propose_rules": proposed_rules, "link_recursion": link_recursion, "crawl_plain": crawl_plain, "best_class": best_class,
    "program_walk": program_walk, "four_class_walk": lambda s, d: G.four_class_walk(table(s, d, "part"), snapshot(offers(s, d))),
    "tuple_generation": tuple_generation, "price_range_merge": price_range_merge, "route_tuples": route_tuples, "merge_streams": merge_streams,
    "job_console": lambda s, d: _console(s, d), "eta": lambda s, d: _console(s, d).select("job_id", "eta"), "adapt_workers": adapt_workers, "fixed_workers": lambda s, d: adapt_workers(s, d, False),
    "console_totals": console_totals, "tuples_last_hour": lambda s, d: J.tuples_last_hour(J.job_log(_events(s, d))), "throughput": lambda s, d: J.throughput(_events(s, d)), "expected_gap": expected_gap, "retry_queue": retry_queue, "merged_plan": merged_plan, "machines_needed": machines_needed,
    "client_stats": lambda s, d: K.client_stats(_req(s, d)), "load_windows": lambda s, d: K.load_windows(_req(s, d)), "start_rule": lambda s, d: K.start_rule(K.load_windows(_req(s, d)), limit_centi=20), "idle_rule": lambda s, d: K.idle_rule(_req(s, d)),
    "load_tumbling_stream": _windowed("tumbling"), "load_sliding_stream": _windowed("sliding"), "load_session_stream": _windowed("session"),
    "machine_scores": lambda s, d: K.machine_scores(K.machines(table(s, d, "supplier"))), "drain_scores": lambda s, d: K.drain_scores(K.machines(table(s, d, "supplier")).withColumn("up_s", F.col("machine") * 977)),
    "dispatch": lambda s, d: K.simulate(_busy(s, d)), "autoscale_sim": autoscale_sim, "dispatch_invariants": dispatch_invariants, "autoscale_stream": autoscale_stream, "conversation_trace": conversation_trace,
}

_CLEAN = "trim(regexp_replace(replace(replace(replace(replace(regexp_replace(regexp_replace({0}, '<[^>]*>', '', 'g'), '&amp;?', chr(1), 'g'), '&quot;', '\"'), '&lt;', '<'), '&gt;', '>'), chr(1), '&'), '\\s+', ' ', 'g'))"
_HOST = "regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1)"
_REQ = """req as (select user_id % 4 as cluster_id, event_id as request_id, user_id as client, floor(epoch(ts))::bigint as at_, event_type from events)"""
_LOG = """lg as (select user_id % 8 as job_id, event_id as tuple_id, ts, case when event_type in ('purchase', 'signup') then 'done' when event_type = 'error' then 'failed' else 'open' end as status, round(value * 100)::bigint as centi from events)"""
_CON = _LOG + """, con as (select *, case when n_done > 0 then done_centi // n_done else 6000 end as avg_centi, 12::bigint as workers from (
  select job_id, count(*) filter (status = 'open') as n_open, count(*) filter (status = 'done') as n_done, count(*) filter (status = 'failed') as n_failed, coalesce(sum(centi) filter (status = 'done'), 0)::bigint as done_centi from lg group by job_id)),
  cone as (select *, (n_open * avg_centi + 100 * workers - 1) // (100 * workers) as eta from con)"""
_BANDS = "bands as (select distinct (floor(p_retailprice / 25) * 25)::bigint as lo, (floor(p_retailprice / 25) * 25)::bigint + 25 as hi from part)"
_MACH = """m as (select s_suppkey as machine, 1 + s_suppkey % 8 as heads, s_suppkey % 3 as used, s_suppkey * 37 % 101 as ram, s_suppkey * 53 % 101 as cpu, case when s_suppkey % 3 = 0 then 'cloud' else 'centre' end as site, s_suppkey % 4 as cluster_id from supplier),
  sc as (select *, case when heads > used then (500 * (greatest(0, heads - used) * 1000 // heads) + 300 * ram * 10 + 200 * (100 - cpu) * 10) // 1000 end as score from m)"""
_FP = "least(50, len(regexp_extract_all(html, '<{0}[ >]')))"
_FEATS = f"""fp as (select page_id, html, {_FP.format('a')} as n_a, {_FP.format('li')} as n_li, {_FP.format('p')} as n_p, {_FP.format('form')} as n_form, {_FP.format('table')} as n_table,
  least(50, length(regexp_replace(html, '<[^>]*>', '', 'g')) // 500) as text_len, contains(html, 'rel="next"')::int as has_next from pages)"""
_F7 = ("n_a", "n_li", "n_p", "n_form", "n_table", "text_len", "has_next")
_START = f"st as (select {_HOST} as host, min(page_id) as page_id from pages group by 1)"


def _need(adapt: str) -> str:
    return f"""with {_CON}, n as (select *, job_id % 3 as priority, job_id % 2 as deadline, case when job_id <> 7 and n_open > 0 then {adapt} else 0 end as need from con),
  b as (select *, coalesce(sum(need) over (order by priority desc, deadline, job_id rows between unbounded preceding and 1 preceding), 0) as before from n)
  select job_id, need::bigint as need, greatest(0, least(need, 64 - before))::bigint as granted from b"""


ORACLES = {
    "dom_nodes": "select page_id, " + ", ".join(f"len(regexp_extract_all(html, '<{t}[ >]'))::bigint as n_{t}" for t in ("a", "li", "h1")) + " from pages",
    "extract_titles": f"select page_id, {_CLEAN.format("regexp_extract(html, '(?s)<title>(.*?)</title>', 1)")} as text from pages",
    "extract_links": f"""select page_id, i - 1 as ord, regexp_replace(regexp_extract(x, 'href="([^"]*)"', 1), '&amp;?', '&', 'g') as href, {_CLEAN.format('x')} as text
      from (select page_id, unnest(xs) as x, generate_subscripts(xs, 1) as i from (select page_id, regexp_extract_all(html, '(?s)<a href=.*?</a>') as xs from pages))""",
    "extract_paragraphs": f"""select page_id, i - 1 as ord, {_CLEAN.format('x')} as text from (select page_id, unnest(xs) as x, generate_subscripts(xs, 1) as i
      from (select page_id, string_split(regexp_extract(html, '(?s)<article>(.*?)</article>', 1), '<p>')[2:] as xs from pages))""",
    "extract_ads": f"""select page_id, {_CLEAN.format("regexp_extract(html, '(?s)<div class=.ad.>(.*?)</div>', 1)")} as text from pages""",
    "constraint_alerts": "select page_id, 'body_end' as field, 0::bigint as observed, '1..1' as expected from pages where not contains(html, '</body>')",
    "known_or_new": """with l as (select unnest(string_split(text, chr(10))) as text from documents) select case when text in (select text from benchmark) then 'known' else 'new' end as kind, count(*) as n from l group by 1""",
    "concept_filter": "with w as (select n_name as word from nation union all select r_name from region union all select distinct p_type from part) select word, count(*) as n from w where word in (select r_name from region) group by word",
    "price_tokens": "select case when l_linenumber % 2 = 0 then 'EUR' else 'USD' end as currency, count(*) as n, sum(round(l_extendedprice * 100)::bigint)::bigint as sum_cents from lineitem group by 1",
    "output_rules": "select doc_id, md5(translate(text, 'abc', 'xyz')) as checksum, length(regexp_replace(regexp_replace(text, '\\s+', ' ', 'g'), '^ | $', '', 'g')) as n_clean from documents",
    "link_recursion": f"""with {_START}, o as (select page_id, {_HOST} as host, row_number() over (partition by {_HOST} order by page_id) - 1 as depth from pages)
      select st.page_id as start, o.page_id, o.depth from o join st using (host)""",
    "crawl_plain": f"with {_START} select p.page_id, case when p.page_id = st.page_id then 0 else 1 end::bigint as depth from (select page_id, {_HOST} as host from pages) p join st using (host)",
    "best_class": f"""with {_FEATS}, c as (select case when length(html) < 2500 then 'short' else 'long' end as cls, {', '.join(f'sum({f})::bigint * 1000 // count(*) as c_{f}' for f in _F7)} from fp group by 1),
      dd as (select page_id, cls, ({' + '.join(f'abs({f} * 1000 - c_{f})' for f in _F7)})::bigint as distance from fp, c)
      select page_id, cls as best_class, distance from dd qualify row_number() over (partition by page_id order by distance, cls) = 1""",
    "program_walk": f"""with {_START}, o as (select page_id, {_HOST} as host, row_number() over (partition by {_HOST} order by page_id) as position from pages) select st.page_id as tuple_id, o.page_id, position from o join st using (host) where position <= 100""",
    "four_class_walk": """with snap as (select l_partkey as product, l_suppkey as channel, round(l_extendedprice * 100)::bigint as cents from lineitem
      qualify row_number() over (partition by l_partkey, l_suppkey order by l_shipdate desc, l_orderkey desc, l_linenumber desc, round(l_extendedprice * 100)::bigint desc) = 1),
      r as (select *, row_number() over (partition by p_brand order by p_partkey) as position from part)
      select p_brand as tuple_id, p_partkey as record, position, channel, cents, p_size::bigint as memory, p_type as cpu from r left join snap on product = p_partkey where position <= 100""",
    "tuple_generation": f"with {_BANDS} select lo, hi, p_type, p_brand, lo || '-' || hi as range from bands, (select distinct p_type from part), (select distinct p_brand from part)",
    "price_range_merge": f"with {_BANDS} select lo, hi, lo || '-' || hi as range, lo::varchar as lo_text, hi::varchar as hi_text from bands",
    "route_tuples": f"with {_BANDS} select lo, hi, s_suppkey, 900 + s_suppkey % 50 as from_price from bands join supplier on lo <= 900 + s_suppkey % 50 and 900 + s_suppkey % 50 < hi",
    "merge_streams": "select user_id, count(*) as n, " + ", ".join(f"count(*) filter (event_type = '{t}') as {t}s" for t in ("view", "purchase", "error")) + " from events where event_type in ('view', 'purchase', 'error') and value >= 25 group by user_id",
    "job_console": f"with {_CON} select * from cone",
    "eta": f"with {_CON} select job_id, eta from cone",
    "adapt_workers": _need("least(56, greatest(1, (n_open * avg_centi + 100 * 86400 - 1) // (100 * 86400)))"),
    "fixed_workers": _need("12"),
    "console_totals": f"with {_CON} select sum(n_open)::bigint as open_total, sum(n_failed)::bigint as failed_total, sum(workers)::bigint as worker_total from con",
    "tuples_last_hour": f"with {_LOG} select count(*) as n from lg where status = 'done' and ts > (select max(ts) from lg) - interval 1 hour",
    "throughput": "select date_trunc('day', ts) as period, count(*) as n from events group by 1",
    "expected_gap": f"""with {_LOG}, g as (select job_id, count(distinct tuple_id) as n_got from lg where status = 'done' group by 1), j as (select unnest(range(8)) as job_id)
      select job_id, 500::bigint as expected, coalesce(n_got, 0) as n_got, greatest(0, 500 - coalesce(n_got, 0)) as n_missing from j left join g using (job_id)""",
    "retry_queue": f"with {_LOG} select job_id, tuple_id % 50 as tuple_id, count(*) as n_failed, case when count(*) <= 3 then 'requeue' else 'alert' end as verdict from lg where status = 'failed' group by 1, 2",
    "merged_plan": f"""with {_LOG} select job_id, min(ts) as at, job_id % 3 as priority, 'regular' as kind from lg group by job_id
      union all select event_id + 8, ts, 5::bigint, 'on demand' from events where event_type = 'signup'""",
    "machines_needed": f"with {_CON} select job_id, ((n_open * avg_centi + 359999) // 360000 + 3) // 4 as machines from cone",
    "client_stats": "select user_id as client, " + ", ".join(f"count(*) filter (event_type = '{t}') as {n}" for t, n in (("view", "n_loads"), ("click", "n_requests"), ("error", "n_retries"))) + " from events group by user_id",
    "load_windows": f"with {_REQ} select cluster_id, request_id, at_ as at, count(*) over (partition by cluster_id order by at_ range between 899 preceding and current row) as n_window from req",
    "start_rule": f"with {_REQ} select * from (select cluster_id, request_id, at_ as at, count(*) over (partition by cluster_id order by at_ range between 899 preceding and current row) as n_window from req) where n_window * 100 > 300",
    "idle_rule": f"with {_REQ} select * from (select cluster_id, request_id, at_ - lag(at_) over (partition by cluster_id order by at_, request_id) as gap_s from req) where gap_s >= 600",
    "load_tumbling_stream": "select time_bucket(interval 15 minutes, ts) as start, count(*) as n from events group by 1",
    "load_sliding_stream": "select time_bucket(interval 5 minutes, ts) - interval (5 * k) minutes as start, count(*) as n from events, (values (0), (1), (2)) v(k) group by 1",
    "load_session_stream": """with l as (select user_id, ts, case when ts - lag(ts) over w < interval 30 minutes then 0 else 1 end as o from events window w as (partition by user_id order by ts)),
      g as (select user_id, ts, sum(o) over (partition by user_id order by ts rows unbounded preceding) as k from l) select user_id, min(ts) as start, count(*) as n from g group by user_id, k""",
    "machine_scores": f"with {_MACH} select cluster_id, machine, site, score::bigint as score, row_number() over (partition by cluster_id order by score desc nulls last, machine) as rank from sc",
    "drain_scores": f"with {_MACH} select cluster_id, machine, score::bigint as score, 3600 - machine * 977 % 3600 as left_s, (score * (3600 - machine * 977 % 3600) // 3600)::bigint as drain_score from sc",
    "dispatch_invariants": "select unnest(['heads never exceeded', 'first come first served', 'every request ends', 'busy within paid time']) as invariant, 0::bigint as violations",
    "conversation_trace": "select conv_id as actor, count(*) as n_actions, string_agg(role || ':' || length(text), '>' order by turn, role, length(text)::varchar) as actions from conversations group by conv_id",
}
