"""Document quality by a linear-chain conditional random field over lines.

Every line that isn't blank is good or bad. Its evidence is a few counts of the line
itself and of the lines before and after it; neighbouring labels influence each other
through transition weights. Document quality is the mean of the lines' probabilities of
being good, weighted by length, mapped by a logistic curve to the probability of label 1.

The labels are of documents, so the lines of a bad document start as bad; after a first
fit its lines that look good are relabelled, the most suspicious half of its length
excepted, and the field is fitted again.

Fitting uses a sample of at most ``max_docs`` labelled documents of ``max_bytes`` of text in
all, taken by a hash of the id; scoring covers every text. Nulls and blank texts have one empty line. Rows with a null
``doc_id`` are scored and never fitted on. Rows of ``labels`` with null quality are
ignored; an id labelled twice has the larger label. With no labels, or one kind only, all
scores are that label's share (0.5 without any), and ``accepted`` keeps all rows, as nothing
tells good from bad. Repeated rows each give a row; an empty table gives none. A text of
any length is scored by one task, in memory in proportion to its length.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chroma_rounds.llm.common import fresh_name, parts

MAX_DOCS = 3_000
MAX_BYTES = 32 << 20
ACCEPT = 0.7
CHUNK = 64
#: u upper case, l lower case or beyond ASCII, d digit, p common punctuation, s other signs, b blank.
KINDS = bytes(
    ord("u") if 65 <= c <= 90 else ord("l") if 97 <= c <= 122 or c >= 128 else ord("d") if 48 <= c <= 57 else ord("b") if c in (32, 9, 10, 11, 12, 13) else ord("p") if chr(c) in ".,;:'\"?()-" else ord("s")
    for c in range(256)
)
N_FEATURES = 12


def line_features(line: str) -> tuple[float, ...]:
    """Shares and counts of one line; all 0 for an empty one."""
    words = line.split()
    n = len(words)
    if not n:
        return (0.0,) * N_FEATURES
    raw = line.encode("utf-8", "surrogatepass").translate(KINDS)
    size = len(raw)
    low, up, signs, digits, stops = raw.count(b"l"), raw.count(b"u"), raw.count(b"s"), raw.count(b"d"), raw.count(b"p")
    again = sum(map(operator.eq, words, words[1:]))
    return (
        min(6.0, n**0.25),
        signs / size,
        min(1.0, signs / n),
        up / (up + low + 1),
        sum(map(str.isupper, words)) / n,
        digits / size,
        stops / size,
        again / n,
        1 - len(set(words)) / n,
        min(3.0, size / n / 8),
        line.count("|") / n,
        line.count("!") / n,
    )


def lines_of(texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of all lines, their lengths, and the number of lines by text."""
    rows, sizes, counts = [], [], []
    for text in texts:
        own = [x for x in (text or "").splitlines() if x and not x.isspace()] or [""]
        rows += map(line_features, own)
        sizes += map(len, own)
        counts.append(len(own))
    return np.array(rows, np.float64).reshape(-1, N_FEATURES), np.maximum(1, np.array(sizes, np.float64)), np.array(counts, np.int64)


def with_neighbours(x: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Each line's features with those of the line before and after it in its text, and two flags for a missing one."""
    ends = np.cumsum(counts)
    first, last = ends - counts, ends - 1
    before, after = np.roll(x, 1, 0), np.roll(x, -1, 0)
    before[first], after[last] = 0, 0
    edge = np.zeros((len(x), 2))
    edge[first, 0], edge[last, 1] = 1, 1
    return np.concatenate([x, before, after, edge], 1)


def marginals(unary: np.ndarray, counts: np.ndarray, step: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """P(good) of each line, the expected number of each transition, and the log partition function, for chains of ``counts`` lines.

    ``unary``: good's score less bad's. ``step[a, b]``: score of b after a (0 bad, 1 good). Chains advance together, longest first.
    """
    order = np.argsort(-counts, kind="stable")
    n, starts = counts[order], (np.cumsum(counts) - counts)[order]
    longest = int(n[0]) if len(n) else 0
    alive = np.searchsorted(-n, -np.arange(1, longest + 1), "right")
    ahead = np.zeros((len(unary), 2))
    back = np.zeros((len(unary), 2))
    ahead[starts, 1] = unary[starts]
    for t in range(1, longest):
        at = starts[: alive[t]] + t
        prev = ahead[at - 1]
        ahead[at, 0] = np.logaddexp(prev[:, 0] + step[0, 0], prev[:, 1] + step[1, 0])
        ahead[at, 1] = np.logaddexp(prev[:, 0] + step[0, 1], prev[:, 1] + step[1, 1]) + unary[at]
    for t in range(longest - 1, 0, -1):
        at = starts[: alive[t]] + t
        nxt, u = back[at], unary[at]
        for a in (0, 1):
            back[at - 1, a] = np.logaddexp(step[a, 0] + nxt[:, 0], step[a, 1] + u + nxt[:, 1])
    both = ahead + back
    log_z = np.logaddexp(both[:, 0], both[:, 1])
    inner = np.ones(len(unary), bool)
    inner[starts] = False
    at = np.flatnonzero(inner)
    moves = np.zeros((2, 2))
    for a in (0, 1):
        for b in (0, 1):
            moves[a, b] = np.exp(ahead[at - 1, a] + step[a, b] + b * unary[at] + back[at, b] - log_z[at]).sum()
    return np.exp(both[:, 1] - log_z), moves, float(log_z[starts].sum())


@dataclass
class LineField:
    """A fitted field; ``weights`` is None where labels of one kind only were given."""

    mean: np.ndarray
    spread: np.ndarray
    weights: np.ndarray | None
    step: np.ndarray
    slope: float
    shift: float
    share: float

    def line_scores(self, texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """P(good) and length of all lines, and the number of lines by text."""
        x, sizes, counts = lines_of(texts)
        z = (with_neighbours(x, counts) - self.mean) / self.spread
        good, _, _ = marginals(z @ self.weights[1:] + self.weights[0], counts, self.step)
        return good, sizes, counts

    def scores(self, texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Score, number of lines, and number of lines more likely bad, by text."""
        if not texts:
            return np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)
        if self.weights is None:
            counts = lines_of(texts)[2]
            return np.full(len(texts), self.share), counts, np.zeros(len(texts), np.int64)
        good, sizes, counts = self.line_scores(texts)
        first = np.cumsum(counts) - counts
        quality = np.add.reduceat(good * sizes, first) / np.add.reduceat(sizes, first)
        return 1 / (1 + np.exp(-np.clip(self.slope * quality + self.shift, -40, 40))), counts, np.add.reduceat((good < 0.5).astype(np.int64), first)


def climb(gradient, start: np.ndarray, steps: int, rate: float) -> np.ndarray:
    """Adam ascent."""
    w, m, v = start.copy(), np.zeros_like(start), np.zeros_like(start)
    for t in range(1, steps + 1):
        g = gradient(w)
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        w += rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-9)
    return w


def fit_field(texts: list, labels: list, *, steps: int = 150, ridge: float = 1.0) -> LineField:
    """Fits the field and the curve to documents with labels 0 and 1."""
    y = np.array(labels, np.int64)
    width = 3 * N_FEATURES + 2
    if len(set(labels)) < 2:
        return LineField(np.zeros(width), np.ones(width), None, np.zeros((2, 2)), 0.0, 0.0, float(y.mean()) if len(y) else 0.5)
    x, sizes, counts = lines_of(texts)
    feats = with_neighbours(x, counts)
    mean, spread = feats.mean(0), feats.std(0) + 1e-6
    z = (feats - mean) / spread
    doc = np.repeat(np.arange(len(counts)), counts)
    chunks = np.concatenate([np.full(n // CHUNK + (n % CHUNK > 0), CHUNK) for n in counts])
    chunks[np.cumsum(-(-counts // CHUNK)) - 1] = counts - (-(-counts // CHUNK) - 1) * CHUNK
    inner = np.ones(len(z), bool)
    inner[np.cumsum(chunks) - chunks] = False
    at = np.flatnonzero(inner)
    lines = y[doc].copy()
    w = np.zeros(1 + width + 4)
    for _ in range(2):
        seen = np.zeros((2, 2))
        np.add.at(seen, (lines[at - 1], lines[at]), 1)

        def gradient(w, lines=lines, seen=seen):
            good, moves, _ = marginals(z @ w[1:-4] + w[0], chunks, w[-4:].reshape(2, 2))
            miss = lines - good
            return np.concatenate([[miss.sum()], z.T @ miss - ridge * w[1:-4], (seen - moves).ravel() - ridge * w[-4:]]) / len(lines)

        w = climb(gradient, w, steps, 0.1)
        good, _, _ = marginals(z @ w[1:-4] + w[0], chunks, w[-4:].reshape(2, 2))
        lines = y[doc].copy()
        order = np.lexsort((good, doc))
        before = np.cumsum(sizes[order]) - sizes[order]
        ends = np.cumsum(counts)
        rank = np.empty(len(z))
        rank[order] = (before - before[ends - counts][doc[order]]) / np.add.reduceat(sizes, ends - counts)[doc[order]]
        lines[(y[doc] == 0) & (good > 0.5) & (rank >= 0.5)] = 1
    field = LineField(mean, spread, w[:-4], w[-4:].reshape(2, 2), 1.0, 0.0, float(y.mean()))
    good, sizes, counts = field.line_scores(texts)
    first = np.cumsum(counts) - counts
    quality = np.add.reduceat(good * sizes, first) / np.add.reduceat(sizes, first)

    def curve(w):
        miss = y - 1 / (1 + np.exp(-np.clip(w[0] * quality + w[1], -40, 40)))
        return np.array([(miss * quality).sum() - 0.01 * w[0], miss.sum()]) / len(y)

    slope, shift = climb(curve, np.array([4.0, -2.0]), 800, 0.05)
    field.slope, field.shift = float(slope), float(shift)
    return field


def held_out(doc_id: Column) -> Column:
    """Whether crc32 of the id's text leaves 2 by 4."""
    return F.coalesce(F.crc32(doc_id.cast("long").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def train_field(docs: DataFrame, labels: DataFrame, *, max_docs: int = MAX_DOCS, max_bytes: int = MAX_BYTES) -> LineField:
    """Fits on at most ``max_docs`` labelled documents, of ``max_bytes`` in all, that aren't held out; only these come to the driver."""
    known = labels.select(F.col("doc_id").cast("long").alias("_id"), F.col("quality").cast("int").alias("_y")).filter("_id is not null and _y is not null").filter(~held_out(F.col("_id")))
    sample = known.groupBy("_id").agg(F.max("_y").alias("_y")).orderBy(F.xxhash64("_id"), "_id").limit(max_docs)
    rows = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").cast("string").alias("_t")).join(F.broadcast(sample), "_id").orderBy("_id", "_t").limit(max_docs)
    total = F.sum(F.coalesce(F.octet_length("_t"), F.lit(0)).cast("long")).over(Window.orderBy(F.xxhash64("_id"), "_id", "_t").rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumn("_total", total).filter(F.col("_total") <= max_bytes).orderBy("_id", "_t").collect()  # a window over max_docs rows at most
    return fit_field([r["_t"] for r in rows], [int(r["_y"] > 0) for r in rows])


def scored(docs: DataFrame, field: LineField, names: tuple[str, str, str] = ("score", "n_lines", "n_bad_lines")) -> DataFrame:
    """``docs`` with its score and numbers of lines in new columns; all other columns stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in parts(batch, "text"):
                s, n, bad = field.scores(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(s, pa.float64()), pa.array(n, pa.int64()), pa.array(bad, pa.int64())], names=[*part.schema.names, *names])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(run, f"{kinds}, `{names[0]}` double, `{names[1]}` bigint, `{names[2]}` bigint")


def quality_scores(docs: DataFrame, labels: DataFrame, *, max_docs: int = MAX_DOCS, accept: float = ACCEPT) -> DataFrame:
    """doc_id, held_out, score, predicted, n_lines, n_bad_lines of each row of ``docs``."""
    field = train_field(docs, labels, max_docs=max_docs)
    out = scored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), field)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= accept).cast("int").alias("predicted"), "n_lines", "n_bad_lines")


def accepted(docs: DataFrame, labels: DataFrame, *, max_docs: int = MAX_DOCS, accept: float = ACCEPT) -> DataFrame:
    """The rows of ``docs`` whose score is at least ``accept``; all of them where no two kinds of labels are given."""
    field = train_field(docs, labels, max_docs=max_docs)
    if field.weights is None:
        return docs
    names = tuple(fresh_name(docs, x) for x in ("_score", "_lines", "_bad"))
    return scored(docs, field, names).filter(F.col(names[0]) >= accept).drop(*names)
