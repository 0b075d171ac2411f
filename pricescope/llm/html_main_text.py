"""Main text of web pages, with a suffix array over each host's pages.

A tolerant scan cuts a page into blocks of text. Tags, roles and class names are a help: what stands in a part that by
these is no main text is left out, and where a page has an article, all that stands outside of it. The pages of a host
are then put together as one stream of tokens; a suffix array, sorted by prefix doubling as far as the shortest run
that counts, brings equal runs together. Runs don't reach over a block's end; a block shorter than a run counts whole.
Pages of equal text are one page. A block goes if runs that repeat on distinct pages cover half of its words or more:
  - on a page without an article, runs on two pages of the host. If that would take nearly all of a page (COPY), the
    page is a copy of others in the main, and only runs on SHARE of the host's pages count, three at least;
  - in an article, only runs on SHARE of the host's distinct articles, LEAST of them at least, and only where such
    blocks make up less than half of it, so copies and near copies of an article keep their text.

Distinct texts are dealt to neighbourhoods by hash, of about PAGES pages and CHARS bytes of html, so no task grows with
a host; a task sends a text once, however many copies of the page it has. Each neighbourhood builds its own array; runs travel as 128-bit hashes with
the number of pages they are on, and these numbers are added up over the host, so how a host is dealt doesn't show in
the result. (A run on a share of the host's articles is on that share in one neighbourhood at least, so only such runs
are counted again in all of them.)

Nulls: a null html gives an empty text; null urls, and those without a host, are one host. Rows with equal page_id
are pages of their own. Extra columns are ignored.
"""

from __future__ import annotations

import html as _html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Hashes, _batch, discard, gram_hashes, mixed, release, stored, table

PAGES, CHARS, RUN, SHARE, LEAST, COPY = 1000, 16 << 20, 6, 0.5, 10, 0.8
#: Most rows for which the list of large hosts is broadcast.
BROADCAST_HOSTS = 2_000_000

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[|\]\]>|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>?", re.S)
_ATTR = re.compile(r"""\b(class|id|role|aria-hidden|hidden)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
#: Names of elements.
RAW = {"script", "style", "textarea", "xmp", "noembed", "noframes"}
DROPPED = {"nav", "aside", "footer", "form", "noscript", "template", "button", "select", "iframe", "svg", "object", "canvas", "dialog", "head", "menu", "audio", "video"}
MAIN = {"article", "main"}
HOLDING = {"div", "section", "article", "main", "header", "table", "ul", "ol", "dl", "figure", "blockquote", "details", "body", "td", "li", "fieldset", "span"} | DROPPED
BLOCK = HOLDING - {"span"} | {"p", "h1", "h2", "h3", "h4", "h5", "h6", "tr", "th", "dt", "dd", "pre", "hr", "address", "figcaption", "caption", "thead", "tbody", "tfoot", "html", "title", "option", "legend", "summary", "center"}
VOID = {"br", "hr", "img", "meta", "link", "input", "wbr", "area", "base", "col", "embed", "source", "track", "param"}
#: A class or id that begins or ends with one of these, or has one of the second list anywhere between hyphens.
_NAMES = re.compile(
    r"(?:ads?|advert\w*|banner\w*|sponsor\w*|promo\w*|cookies?|consent|notice\w*|sidebar\w*|side-bar|nav\w*|menu\w*|breadcrumbs?|footer|header|masthead"
    r"|comments?|replies|responses|feedback|discussion|disqus|share|sharing|social|subscribe|newsletter|popup|modal|overlay|related|widget\w*|toolbar|pagination|pager)",
    re.I,
)
_ANYWHERE = re.compile(r"(?:^|[_-])(?:advert\w*|cookies?|consent|sidebar\w*|comments?|disqus|newsletter|breadcrumbs?|popup)(?:$|[_-])", re.I)
_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "menu", "menubar", "dialog", "alert", "alertdialog", "toolbar"}


def _named(names: str) -> bool:
    for name in names.split():
        first, last = re.split(r"[_-]", name, maxsplit=1)[0], re.split(r"[_-]", name)[-1]
        if _NAMES.fullmatch(name) or _NAMES.fullmatch(first) or _NAMES.fullmatch(last) or _ANYWHERE.search(name):
            return True
    return False


def _kind(tag: str, attrs: str) -> str:
    """'main', 'drop' or ''."""
    if tag in DROPPED:
        return "drop"
    found = {m[1].lower(): (m[2] or "").strip("\"'") for m in _ATTR.finditer(attrs)} if attrs and not attrs.isspace() else {}
    role = found.get("role", "").lower()
    if role in _ROLES or "hidden" in found or found.get("aria-hidden", "").lower() == "true":
        return "drop"
    if tag in MAIN or role in ("main", "article"):
        return "main"
    if tag != "body" and (_named(found.get("class", "")) or _named(found.get("id", ""))):
        return "drop"
    return ""


def blocks(page: str | None) -> list[tuple[str, bool, bool]]:
    """(text, in the article, dropped by what it stands in) of each block that has text."""
    if not page:
        return []
    out: list[tuple[str, bool, bool]] = []
    open_: list[tuple[str, str]] = []
    main = drop = 0
    held: list[str] = []

    def flush() -> None:
        if held:
            text = " ".join(_html.unescape("".join(held)).split())
            if text:
                out.append((text, main > 0, drop > 0))
            held.clear()

    at, end = 0, len(page)
    while at < end:
        m = _TAG.search(page, at)
        if not m:
            held.append(page[at:])
            break
        if m.start() > at:
            held.append(page[at : m.start()])
        at = m.end()
        if not m[2]:
            continue
        closing, tag, attrs = m[1], m[2].lower(), m[3]
        if tag == "br":
            held.append(" ")
            continue
        if tag in BLOCK:
            flush()
        if tag in RAW and not closing:
            stop = re.compile(rf"</{tag}\b[^>]*>?", re.I).search(page, at)
            at = stop.end() if stop else end
            continue
        if tag == "plaintext" or tag not in HOLDING or tag in VOID:
            continue
        if closing:
            if any(t == tag for t, _ in open_):
                while open_:
                    t, kind = open_.pop()
                    main -= kind == "main"
                    drop -= kind == "drop"
                    if t == tag:
                        break
        elif not attrs.rstrip().endswith("/"):
            if tag == "body":  # an unclosed head ends here
                open_, main, drop = [], 0, 0
            kind = _kind(tag, attrs)
            if tag == "header" and not main:
                kind = "drop"
            open_.append((tag, kind))
            main += kind == "main"
            drop += kind == "drop"
    flush()
    return out


def run_groups(tokens: np.ndarray, run: int) -> np.ndarray:
    """For each place, a number that places share if and only if the next run tokens are equal, by prefix doubling.

    Negative tokens end streams and differ from each other, so no run reaches over a page's end.
    """
    _, rank = np.unique(tokens, return_inverse=True)
    have = 1
    while have < run:
        step = min(have, run - have)
        after = np.r_[rank[step:], np.full(min(step, len(rank)), -1)][: len(rank)]
        pair = rank.astype(np.int64) * (len(rank) + 2) + after + 1
        order = np.argsort(pair, kind="stable")  # the suffix array, ordered by the first have + step tokens
        new = np.zeros(len(rank), np.int64)
        new[order[1:]] = np.cumsum(pair[order[1:]] != pair[order[:-1]])
        rank, have = new, have + step
    return rank


def _chosen(page: str | None) -> tuple[bool, list[str]]:
    """Whether a page has an article, and its texts that may be main text."""
    cut = blocks(page)
    article = any(m and not d for _, m, d in cut)
    return article, [t for t, m, d in cut if not d and (m or not article)]


def _key(article: bool, text: str) -> bytes:
    """What pages of equal texts share."""
    return xxhash.xxh3_128_digest(f"{article:d}{text}".encode("utf-8", "surrogatepass"))


def _cut(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pages -> their texts, blocks parted by line ends."""
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("host", pa.string()), ("key", pa.binary()), ("text", pa.string())])
    for part in parts:
        for begin in range(0, part.num_rows, 500):
            rows = []
            for *row, page in zip(*(part.slice(begin, 500).column(c).to_pylist() for c in ("page_id", "url", "host", "html"))):
                article, texts = _chosen(page)
                text = "\n".join(texts)
                rows.append((*row, _key(article, text), text))
            if rows:
                yield _batch(rows, schema)


def _distinct(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pages -> their texts, each once a task and host as far as memory goes."""
    schema = pa.schema([("host", pa.string()), ("parts", pa.int64()), ("key", pa.binary()), ("article", pa.bool_()), ("text", pa.string())])
    seen: set[tuple[str, bytes]] = set()
    for part in parts:
        for begin in range(0, part.num_rows, 500):
            rows = []
            for host, n, page in zip(*(part.slice(begin, 500).column(c).to_pylist() for c in ("host", "parts", "html"))):
                article, texts = _chosen(page)
                text = "\n".join(texts)
                if text and (host, (key := _key(article, text))) not in seen:
                    if len(seen) >= 200_000:
                        seen.clear()
                    seen.add((host, key))
                    rows.append((host, n, key, article, text))
            if rows:
                yield _batch(rows, schema)


class Stream:
    """Words of several pages' blocks as one row of hashes. Blocks shorter than a run are filled up, all with the same."""

    def __init__(self, texts: list[str], run: int, hashes: Hashes):
        flat: list[bytes] = []
        real, of = [], []
        for i, text in enumerate(texts):
            for block in text.encode("utf-8", "surrogatepass").split(b"\n"):
                words = block.split(b" ")
                flat += words
                if len(words) < run:
                    flat += [b""] * (run - len(words))
                real.append(len(words))
                of.append(i)
        self.run, self.hashes = run, hashes.of(flat)
        self.real, self.of = np.array(real, np.int64), np.array(of, np.int64)
        size = np.maximum(self.real, run)
        self.begin = np.cumsum(size) - size
        place = np.arange(len(flat)) - np.repeat(self.begin, size)
        self.is_word = place < np.repeat(self.real, size)
        self.starts = np.flatnonzero(place <= np.repeat(size - run, size))  # of runs within a block
        self.page = np.repeat(self.of, size)[self.starts]

    def runs(self) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of the run at each start."""
        other = mixed(self.hashes ^ np.uint64(0x5851F42D4C957F2D))
        return tuple(gram_hashes(x, self.run)[self.starts].view(np.int64) for x in (self.hashes, other))

    def gone(self, hit: np.ndarray) -> np.ndarray:
        """Which blocks have half of their words or more in runs at the starts that are hit."""
        cover = np.zeros(len(self.hashes) + 1, np.int64)
        np.add.at(cover, self.starts[hit], 1)
        np.add.at(cover, self.starts[hit] + self.run, -1)
        covered = (np.cumsum(cover)[:-1] > 0) & self.is_word
        return 2 * np.add.reduceat(covered.astype(np.int64), self.begin) >= self.real


def _rows(rows: list[tuple], schema: pa.Schema) -> pa.Table:
    return pa.Table.from_batches([_batch(rows, schema)] if rows else [], schema)


_COUNTS = pa.schema([("host", pa.string()), ("part", pa.int64()), ("parts", pa.int64()), ("article", pa.bool_()), ("h", pa.int64()), ("g", pa.int64()), ("n", pa.int64())])


def _counted(run: int, share: float):
    """Neighbourhood -> on how many of its pages each run is that may repeat, and (h null) its pages, with and without article.

    Without an article all runs may, if there are other neighbourhoods; in articles those on a share of them.
    """

    def of(part: pa.Table) -> pa.Table:
        head = tuple(part.column(c)[0].as_py() for c in ("host", "part", "parts"))
        rows: list[tuple] = []
        for kind in (False, True):
            texts = [t for t, a in zip(part.column("text").to_pylist(), part.column("article").to_pylist()) if a == kind]
            rows.append((*head, kind, None, None, len(texts)))
            if not texts:
                continue
            s = Stream(texts, run, Hashes(200_000))
            group = run_groups(s.hashes, run)[s.starts]
            pairs = np.unique(group.astype(np.int64) * len(texts) + s.page)
            pages = np.bincount(pairs // len(texts))
            least = share * len(texts) - 1e-9 if kind else 2 if head[2] == 1 else 1
            found, at = np.unique(group, return_index=True)
            at = at[pages[found] >= least]
            h, g = (x[at].tolist() for x in s.runs())
            rows += [(*head, kind, *k) for k in zip(h, g, pages[group[at]].tolist())]
        return _rows(rows, _COUNTS)

    return of


def _recounted(run: int):
    """Neighbourhood's articles and the host's candidate runs -> on how many articles each is."""

    def of(part: pa.Table, asked: pa.Table) -> pa.Table:
        if not part.num_rows or not asked.num_rows:
            return _rows([], _COUNTS)
        head = tuple(part.column(c)[0].as_py() for c in ("host", "part", "parts"))
        s = Stream(part.column("text").to_pylist(), run, Hashes(200_000))
        h, g = s.runs()
        wanted = set(zip(asked.column("h").to_pylist(), asked.column("g").to_pylist()))
        maybe = np.flatnonzero(np.isin(h, asked.column("h").to_numpy()))
        n: dict[tuple, int] = {}
        for *k, _ in {(a, b, p) for a, b, p in zip(h[maybe].tolist(), g[maybe].tolist(), s.page[maybe].tolist())}:
            n[tuple(k)] = n.get(tuple(k), 0) + 1
        return _rows([(*head, True, *k, c) for k, c in n.items() if k in wanted], _COUNTS)

    return of


def _cleared(run: int, share: float):
    """Neighbourhood and the host's repeated runs in it -> main text by key, of pages that lose any."""
    schema = pa.schema([("host", pa.string()), ("key", pa.binary()), ("left", pa.string())])

    def of(part: pa.Table, runs: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        if not part.num_rows or not runs.num_rows:
            return _rows(rows, schema)
        host = part.column("host")[0].as_py()
        for kind in (False, True):
            mine, known = part.filter(pc.equal(part.column("article"), kind)), runs.filter(pc.equal(runs.column("article"), kind))
            if not mine.num_rows or not known.num_rows:
                continue
            texts, total = mine.column("text").to_pylist(), known.column("pages")[0].as_py()
            on = {k: n for *k, n in zip(*(known.column(c).to_pylist() for c in ("h", "g", "n"))) for k in [tuple(k)]}
            s = Stream(texts, run, Hashes(200_000))
            h, g = s.runs()
            n = np.zeros(len(h), np.int64)
            for i in np.flatnonzero(np.isin(h, known.column("h").to_numpy())).tolist():
                n[i] = on.get((int(h[i]), int(g[i])), 0)
            words = np.bincount(s.of, s.real, len(texts))
            gone = s.gone(np.flatnonzero(n > 0))
            lost = np.bincount(s.of, s.real * gone, len(texts))
            if kind:
                gone &= (2 * lost < words)[s.of]
            else:
                often = s.gone(np.flatnonzero(n >= max(3, share * total - 1e-9)))
                gone = np.where((lost > COPY * words)[s.of], often, gone)
            first = np.searchsorted(s.of, np.arange(len(texts) + 1))
            for i, key in enumerate(mine.column("key").to_pylist()):
                out = gone[first[i] : first[i + 1]]
                if out.any():
                    rows.append((host, key, "\n".join(t for t, x in zip(texts[i].split("\n"), out.tolist()) if not x)))
        return _rows(rows, schema)

    return of


def extract(pages: DataFrame, run: int = RUN, share: float = SHARE, most: int = PAGES) -> DataFrame:
    """page_id, url, text, n_chars: a row for each row of pages.

    Texts are shuffled once to be counted and once to be cleared, those only of hosts that have anything to clear, and no
    text is stored; pages are cut again for that, which costs less.
    """
    host = F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))
    lean = pages.select("page_id", "url", "html", host.alias("host"))
    sizes = lean.groupBy("host").agg(F.count("*").alias("n"), F.sum(F.octet_length("html")).alias("bytes"))
    parts = F.ceil(F.greatest(F.col("n") / most, F.col("bytes") / CHARS)).cast("long")
    large = stored(sizes.select("host", parts.alias("parts")).where("parts > 1"), "hosts")

    def small(df: DataFrame) -> DataFrame:
        """For a broadcast, if a count says that it is small."""
        return F.broadcast(df) if df.count() <= BROADCAST_HOSTS else df

    hosts = small(large)

    def dealt(rows: DataFrame) -> DataFrame:
        rows = rows.join(hosts, "host", "left").withColumn("parts", F.coalesce("parts", F.lit(1).cast("long"))).select("host", "parts", "html")
        texts = rows.mapInArrow(_distinct, "host string, parts long, key binary, article boolean, text string")
        # one shuffle: what follows, here and in the callers, groups by host and part at least
        texts = texts.withColumn("part", F.pmod(F.xxhash64("key"), "parts")).repartition("host", "part")
        return texts.groupBy("host", "part", "key").agg(F.max("parts").alias("parts"), F.max("article").alias("article"), F.max("text").alias("text"))

    counts = "host string, part long, parts long, article boolean, h long, g long, n long"
    local = stored(dealt(lean).groupBy("host", "part").applyInArrow(_counted(run, share), counts), "runs")
    pages_of = local.where("h is null").groupBy("host", "article").agg(F.sum("n").alias("pages"))
    runs = local.where("h is not null")
    plain = runs.where("not article")
    twice = plain.groupBy("host", "h", "g").agg(F.sum("n").alias("n")).where("n >= 2")
    gone = plain.select("host", "part", "article", "h", "g").join(twice, ["host", "h", "g"])
    in_articles = runs.where("article and parts = 1").select("host", "part", "h", "g", "n")
    asked = runs.where("article and parts > 1").select("host", "h", "g").distinct()
    if not asked.isEmpty():
        all_parts = large.select("host", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - F.lit(1).cast("long"))).alias("part"))
        again = dealt(lean.join(small(asked.select("host").distinct()), "host", "left_semi")).where("article").groupBy("host", "part")
        summed = again.cogroup(asked.join(all_parts, "host").groupBy("host", "part")).applyInArrow(_recounted(run), counts).groupBy("host", "h", "g").agg(F.sum("n").alias("n"))
        in_articles = in_articles.unionAll(stored(summed, "recounted").join(all_parts, "host").select("host", "part", "h", "g", "n"))
    cols = ["host", "part", "article", "h", "g", "n", "pages"]
    gone = gone.join(pages_of, ["host", "article"]).select(*cols)
    often = in_articles.withColumn("article", F.lit(True)).join(pages_of, ["host", "article"]).where(F.col("n") >= F.greatest(F.lit(LEAST), F.col("pages") * share))
    gone = stored(gone.unionAll(often.select(*cols)), "gone")
    discard(local)
    whole = lean.mapInArrow(_cut, "page_id long, url string, host string, key binary, text string")
    text = F.col("text")
    if not gone.isEmpty():
        touched = dealt(lean.join(small(gone.select("host").distinct()), "host", "left_semi"))
        cleared = touched.groupBy("host", "part").cogroup(gone.groupBy("host", "part")).applyInArrow(_cleared(run, share), "host string, key binary, left string")
        whole, text = whole.join(stored(cleared, "cleared"), ["host", "key"], "left"), F.coalesce("left", "text")
        release(pages.sparkSession)
    return whole.select("page_id", "url", text.alias("text"), F.length(text).cast("long").alias("n_chars"))


def op3_html_main_text(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
