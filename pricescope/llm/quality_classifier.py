"""Quality classifier without labels.

Heuristic labellers vote good, bad or nothing on each document. How often each combination of votes occurs,
counted over all documents, is all that expectation-maximisation needs to estimate the share of good documents and
each labeller's accuracies; there are at most 3 ** 8 combinations, whatever the corpus. Each combination's posterior
is the label of its documents, and these train a linear scorer on hashed words, so that it carries over to texts on
which no labeller votes. The scorer is fitted on at most SAMPLE documents, those of the least hashes of doc_id.

Nulls and empty texts: no words; labellers see a text of length 0. A null doc_id is kept as a row. Repeated rows get
equal scores. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _batch, stored, table, words_of

#: Very common words of the corpus's languages.
COMMON = frozenset(b"the of and to in a is that der die und das ist von zu le la les de et des un el los que y en".split())
SAMPLE, BITS, KEEP = 20_000, 16, 0.5
REPEATS_GOOD = 0.15
_BLANKS, _ODD = bytes.maketrans(b"\t\n\x0b\x0c\r", b"     "), np.uint64(0x9E3779B97F4A7C15)
LABELLERS = ("symbols", "capitals", "bars", "bangs", "repeats", "length", "common", "stops")


def _vote(value: float, good_to: float, bad_from: float) -> int:
    return 1 if value <= good_to else -1 if value >= bad_from else 0


def _repeats(words: list[bytes]) -> float:
    """The share of three-word windows that repeat another. Hashes count at most as many distinct ones as there are, so where
    they find few repeats, the vote is certain; elsewhere the words themselves are counted."""
    triples = len(words) - 2
    if triples > 50:
        h = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
        h = np.sort((h[:-2] * _ODD + h[1:-1]) * _ODD + h[2:])
        if (share := 1 - (1 + np.count_nonzero(h[1:] != h[:-1])) / triples) <= REPEATS_GOOD:
            return share
    return 1 - len(set(zip(words, words[1:], words[2:]))) / triples if triples > 0 else 0.0


def votes(text: str | None, words: list[bytes] | None = None) -> tuple[int, ...]:
    """One vote a labeller: 1 good, -1 bad, 0 none. words: those of the text, where they are at hand."""
    text = text or ""
    words = words_of(text) if words is None else words
    n = len(words)
    if not n:
        return (0, 0, 0, 0, 0, -1, -1, 0)
    data = text.encode("utf-8", "surrogatepass")
    chars = max(1, len(text) - text.count(" ") - text.count("\n"))
    symbols = len(data) - len(data.translate(None, b"#*$%&<>{}^~"))
    upper = len(data) - len(data.translate(None, b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
    spaced = data.translate(_BLANKS) + b" "
    stops = (spaced.count(b". ") + spaced.count(b"! ") + spaced.count(b"? ")) / n
    bars = words.count(b"|") if b"|" in data else 0
    return (
        _vote(symbols / chars, 0.01, 0.05), _vote(upper / chars, 0.15, 0.4), _vote(bars / n, 0.005, 0.05),
        _vote(text.count("!") / n, 0.02, 0.2), _vote(_repeats(words), REPEATS_GOOD, 0.4) if n >= 20 else 0,
        1 if n >= 100 else -1 if n < 20 else 0,
        1 if (c := sum(map(COMMON.__contains__, words)) / n) >= 0.08 else -1 if c < 0.02 else 0,
        1 if 0.02 <= stops <= 0.25 else -1 if n >= 50 and stops < 0.005 else 0,
    )


def expectation_maximisation(patterns: np.ndarray, n: np.ndarray, rounds: int = 200) -> tuple[float, np.ndarray, np.ndarray]:
    """Votes (pattern x labeller in -1, 0, 1) and their counts -> share of good, P(vote | class), posteriors of good.

    Starts from the majority vote, so the first class is the good one; a labeller may turn out to say nothing.
    """
    post = 1 / (1 + np.exp(-patterns.sum(1).astype(float)))
    table_ = np.zeros((2, patterns.shape[1], 3))
    share = 0.5
    for _ in range(rounds):
        for c, w in ((0, n * (1 - post)), (1, n * post)):
            for v in (-1, 0, 1):
                table_[c, :, v + 1] = (w[:, None] * (patterns == v)).sum(0) + 1.0
        table_ /= table_.sum(2, keepdims=True)
        share = float(np.clip((n * post).sum() / max(1.0, n.sum()), 0.01, 0.99))
        logs = [np.log(table_[c][np.arange(patterns.shape[1]), patterns + 1]).sum(1) for c in (0, 1)]
        new = 1 / (1 + np.exp(np.clip(logs[0] + np.log(1 - share) - logs[1] - np.log(share), -50, 50)))
        if np.abs(new - post).max(initial=0) < 1e-6:
            post = new
            break
        post = new
    return share, table_, post


_SHAPE = re.compile(rb"[A-Z]|[a-z]+|[0-9]+|[\x80-\xff]+")
#: Characters to one of their kind, so that many words have one form and few forms need their shape sought.
_KINDS = bytes(65 if chr(c) in "ABCDEFGHIJKLMNOPQRSTUVWXYZ" else 97 if chr(c) in "abcdefghijklmnopqrstuvwxyz" else 48 if chr(c) in "0123456789" else min(c, 128) for c in range(256))
_MASK = (1 << BITS) - 1


class Shapes(dict):
    """The place of a form's shape, by the form; remembered up to a bound."""

    def __missing__(self, form: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        shape = _SHAPE.sub(lambda m: b"A" if m[0][:1].isupper() else b"a" if m[0][:1].isalpha() else b"0" if m[0][:1].isdigit() else b"a", form)
        self[form] = out = xxhash.xxh3_64_intdigest(shape, seed=1) & _MASK
        return out


class Features(dict):
    """A word's places among the hashed features: the word itself, and its shape; remembered up to a bound."""

    def __init__(self):
        super().__init__()
        self.shapes = Shapes()

    def __missing__(self, word: bytes) -> tuple[int, int]:
        if len(self) > 500_000:
            self.clear()
        self[word] = out = (xxhash.xxh3_64_intdigest(word) & _MASK, self.shapes[word.translate(_KINDS)])
        return out


def vector(words: list[bytes], known: Features) -> tuple[np.ndarray, np.ndarray]:
    """Places and values: square roots of counts, at length 1."""
    if not words:
        return np.empty(0, np.int64), np.empty(0)
    places, counts = np.unique(np.fromiter(chain.from_iterable(map(known.__getitem__, words)), np.int64, 2 * len(words)), return_counts=True)
    value = np.sqrt(counts)
    return places, value / np.sqrt((value**2).sum())


def fit(texts: list[str | None], labels: np.ndarray, epochs: int = 5, rate: float = 0.5) -> np.ndarray:
    """Logistic regression on posteriors by stochastic steps with shrinking rate; the last weight is the bias."""
    known = Features()
    rows = [vector(words_of(t), known) for t in texts]
    w = np.zeros((1 << BITS) + 1)
    square = np.full(len(w), 1e-8)
    order = np.random.default_rng(7)
    for _ in range(epochs):
        for i in order.permutation(len(rows)).tolist():
            at, x = rows[i]
            slip = 1 / (1 + np.exp(-np.clip(w[at] @ x + w[-1], -30, 30))) - labels[i]
            step = slip * x
            square[at] += step**2
            square[-1] += slip**2
            w[at] -= rate * step / np.sqrt(square[at])
            w[-1] -= 0.1 * rate * slip / np.sqrt(square[-1])
    return w


def _votes(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("doc_id", pa.int64()), ("th", pa.int64()), ("pattern", pa.int32())])
    for part in filter(len, parts):
        rows = []
        for doc, text, th in zip(*(part.column(i).to_pylist() for i in range(3))):
            rows.append((doc, th, sum((v + 1) * 3**i for i, v in enumerate(votes(text)))))
        yield _batch(rows, schema)


def _scores(weights: np.ndarray, post: dict[int, float], keep: float):
    schema = pa.schema([("doc_id", pa.int64()), ("posterior", pa.float64()), ("score", pa.float64()), ("kept", pa.bool_())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Features()
        for part in filter(len, parts):
            rows = []
            for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                words = words_of(text)
                at, x = vector(words, known)
                score = float(1 / (1 + np.exp(-np.clip(weights[at] @ x + weights[-1], -30, 30))))
                p = post[sum((v + 1) * 3**i for i, v in enumerate(votes(text, words)))]
                rows.append((doc, p, score, score >= keep or p >= keep))
            yield _batch(rows, schema)

    return run


def classify(docs: DataFrame, sample: int = SAMPLE, keep: float = KEEP) -> DataFrame:
    """doc_id, posterior (of the votes), score (of the scorer), kept: a row for each row of docs.

    A document is dropped where both find it bad. sample bounds the documents that fit the scorer.
    """
    lean = docs.select("doc_id", "text", F.xxhash64("text").alias("th"))
    voted = stored(lean.mapInArrow(_votes, "doc_id long, th long, pattern int"), "votes")
    counted = voted.groupBy("pattern").agg(F.count("*").alias("n")).orderBy("pattern").collect()  # 3 ** 8 rows at most
    out = "doc_id long, posterior double, score double, kept boolean"
    if not counted:
        return docs.sparkSession.createDataFrame([], out)
    codes = np.array([r["pattern"] for r in counted])
    patterns = codes[:, None] // 3 ** np.arange(len(LABELLERS)) % 3 - 1
    _, _, post = expectation_maximisation(patterns, np.array([r["n"] for r in counted], float))
    of = dict(zip(codes.tolist(), post.tolist()))
    rank = F.xxhash64("doc_id", "th")
    edge = voted.select(rank.alias("h")).orderBy("h").limit(sample).agg(F.max("h")).first()[0]
    lesson = lean.where(rank <= edge).select("text", rank.alias("h")).orderBy("h").limit(sample)
    texts = [r["text"] for r in lesson.toLocalIterator()]
    labels = np.array([of[sum((v + 1) * 3**i for i, v in enumerate(votes(t)))] for t in texts])
    weights = fit(texts, labels)
    return lean.select("doc_id", "text").mapInArrow(_scores(weights, of, keep), out)


def op9_quality_classifier(spark, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"))
