"""Benchmark decontamination as a prefix-filtered containment join.

Every benchmark item is cut into windows of ``window`` consecutive words (one window if
it has fewer). A window occurs in a document only if its rarest shingle does, so one
prefix shingle a window, the one that the documents hold least often, is necessary; it
is looked up at each position of the documents, the window is laid over the document
by the shingle's offset (positional bound), must lie inside it (length bound), and is
then compared word by word.

The windows live in a table of fixed size limit, which each task holds (about 80 MB for a
block of the default size); items beyond ``block_bytes`` of text are taken in blocks, one
pass over the documents each.

Nulls: a null text has no words; an item without an id hits words but isn't counted.
Repeated rows each give a row, and are kept or dropped each by its own text. Items without
words have no window. An empty table gives no rows, an empty benchmark hits nothing.
Further columns are ignored, or kept by ``decontaminated``. A text of any length is taken
by one task, in memory in proportion to its length.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import discard, fresh_name, parts, stored

WINDOW = 13
SHINGLE = 5
BLOCK_BYTES = 1 << 20
#: Letters to lower case, digits and bytes from 0x80 as they are, all else a blank.
WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
STEP = np.uint64(0x9E3779B97F4A7C15)
SLOTS = 1 << 20


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(WORD_BYTES).split()


def rolled(ids: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of each run of ``k`` ids."""
    n = len(ids) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = (ids.astype(np.uint64) + np.uint64(2)) * STEP
    base ^= base >> np.uint64(29)
    out = base[:n].copy()
    for j in range(1, k):
        out *= STEP
        out += base[j : j + n]
    out ^= out >> np.uint64(32)
    return out


class Windows:
    """The windows of some items, over ids of the items' own words."""

    def __init__(self, items: list[tuple], window: int, shingle: int):
        self.vocabulary: dict[bytes, int] = {}
        self.items, self.rows = [i for i, _ in items], []
        seen: dict[tuple, set] = {}
        for k, (_, text) in enumerate(items):
            ids = [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in words_of(text)]
            for at in range(max(1, len(ids) - window + 1) if ids else 0):
                seen.setdefault(tuple(ids[at : at + window]), set()).add(k)
        self.windows = list(seen)
        self.owners = [sorted(v) for v in seen.values()]
        self.shingle = shingle

    def shingles(self) -> dict[int, np.ndarray]:
        """Distinct shingle hashes by their number of words."""
        out: dict[int, set] = {}
        for w in self.windows:
            k = min(self.shingle, len(w))
            out.setdefault(k, set()).update(rolled(np.array(w), k).tolist())
        return {k: np.array(sorted(v), np.uint64) for k, v in out.items()}

    def index(self, counts: dict[int, dict[int, int]]) -> dict[int, dict[int, list[tuple[int, int]]]]:
        """By shingle length: hash of the rarest shingle -> (window, offset)."""
        out: dict[int, dict[int, list]] = {}
        for n, w in enumerate(self.windows):
            k = min(self.shingle, len(w))
            hashes = rolled(np.array(w), k).tolist()
            at = min(range(len(hashes)), key=lambda j: (counts.get(k, {}).get(hashes[j], 0), hashes[j]))
            out.setdefault(k, {}).setdefault(hashes[at], []).append((n, at))
        return out


def id_runs(texts: list, vocabulary: dict[bytes, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids of all texts' words with -1 for others and between texts; first position and number of words by text."""
    parts, counts, gap = [], [], np.array([-1], np.int64)
    get = vocabulary.get
    for text in texts:
        words = words_of(text)
        parts += [np.fromiter(map(get, words, repeat(-1)), np.int64, len(words)), gap]
        counts.append(len(words))
    n = np.array(counts, np.int64)
    return (np.concatenate(parts) if parts else gap), np.cumsum(n + 1) - n - 1, n


def slot_table(hashes) -> np.ndarray:
    table = np.zeros(SLOTS, bool)
    table[np.fromiter((h & (SLOTS - 1) for h in hashes), np.int64, len(hashes))] = True
    return table


def found(ids: np.ndarray, k: int, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    hashes = rolled(ids, k)
    at = np.flatnonzero(table[(hashes & np.uint64(SLOTS - 1)).astype(np.int64)])
    return at, hashes[at]


def shingle_counter(windows: Windows):
    """Counts, over all texts, the benchmark's own shingles; at most one row a shingle and task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = windows.shingles()
        tables = {k: slot_table(v.tolist()) for k, v in known.items()}
        total = {k: np.zeros(len(v), np.int64) for k, v in known.items()}
        for batch in batches:
            for part in parts(batch, "text"):
                ids, _, _ = id_runs(part.column(0).to_pylist(), windows.vocabulary)
                for k, table in tables.items():
                    _, hit = found(ids, k, table)
                    pos = np.searchsorted(known[k], hit)
                    pos[pos == len(known[k])] = 0
                    total[k] += np.bincount(pos[known[k][pos] == hit], minlength=len(known[k]))
        for k, n in total.items():
            keep = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keep), k), pa.int32()), pa.array(known[k][keep].view(np.int64)), pa.array(n[keep])], names=["k", "h", "n"])

    return run


def overlay(windows: Windows, index: dict, names: tuple[str, str], finish=None):
    """Adds to each row, in columns of the two ``names``, the word intervals that windows cover and the items they come from; ``finish`` makes something else of a batch, the numbers of words, intervals and items."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = {k: slot_table(list(v)) for k, v in index.items()}
        exact = [np.array(w, np.int64) for w in windows.windows]
        for batch in batches:
            n_words, spans, items = [], [], []
            for rows in parts(batch, "text"):
                part = rows.column("text").to_pylist()
                ids, first, n = id_runs(part, windows.vocabulary)
                got: dict[int, list] = {}
                for k, table in tables.items():
                    places, hashes = found(ids, k, table)
                    whose = np.searchsorted(first, places, "right") - 1
                    for p, h, r in zip(places.tolist(), hashes.tolist(), whose.tolist(), strict=True):
                        for w, offset in index[k].get(h, ()):
                            begin, size = p - offset, len(exact[w])
                            if begin >= first[r] and begin + size <= first[r] + n[r] and np.array_equal(ids[begin : begin + size], exact[w]):
                                got.setdefault(r, []).append((begin - int(first[r]), size, w))
                for r in range(len(part)):
                    hits = got.get(r, ())
                    spans.append(sorted({x for b, s, _ in hits for x in (b << 32 | b + s,)}))
                    items.append(sorted({windows.items[i] for _, _, w in hits for i in windows.owners[w]}))
                n_words += n.tolist()
            own = [batch.schema.get_field_index(x) for x in names]
            spans, items = ([a + b for a, b in zip(batch.column(k).to_pylist(), y, strict=True)] for k, y in zip(own, (spans, items), strict=True))
            if finish is not None:
                yield finish(batch, n_words, spans, items)
            else:
                columns = list(batch.columns)
                for k, x in zip(own, (spans, items), strict=True):
                    columns[k] = pa.array(x, pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return run


def covered(spans: list[int]) -> int:
    """The words in a union of intervals."""
    total, end = 0, 0
    for x in sorted(spans):
        b, e = x >> 32, x & 0xFFFFFFFF
        total += max(0, e - max(b, end))
        end = max(end, e)
    return total


def uncontaminated(columns: list[str]):
    """Leaves the ``columns`` of rows without hits or with less than one word in twenty hit."""

    def finish(batch: pa.RecordBatch, n_words: list, all_spans: list, _) -> pa.RecordBatch:
        hits = map(covered, all_spans)
        stay = [not h or 20 * h < n for h, n in zip(hits, n_words, strict=True)]
        return batch.select(columns).filter(pa.array(stay, pa.bool_()))

    return finish


def digest(batch: pa.RecordBatch, n_words: list, all_spans: list, all_items: list) -> pa.RecordBatch:
    doc_id, hit, n_items, sha = batch.column("doc_id"), [], [], []
    for spans, items in zip(all_spans, all_items, strict=True):
        keys = sorted({str(i) for i in items if i is not None})
        hit.append(covered(spans))
        n_items.append(len(keys))
        sha.append(hashlib.sha256(",".join(keys).encode()).hexdigest())
    return pa.RecordBatch.from_arrays([doc_id, pa.array(n_words, pa.int64()), pa.array(hit, pa.int64()), pa.array(n_items, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256"])


def item_blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[tuple[bool, list[tuple]]]:
    """The items in blocks of limited size, read one block at a time, each with whether it is the last."""
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text") + 64).alias("s")).head()["s"] or 0
    n = max(1, -(-size // block_bytes))
    for b in range(n):
        yield b == n - 1, [(r["item_id"], r["text"]) for r in (rows if n == 1 else rows.filter(F.pmod(F.xxhash64("item_id"), F.lit(n)) == b)).collect()]


def laid_over(docs: DataFrame, benchmark: DataFrame, finish, schema: str, *, window: int = WINDOW, shingle: int = SHINGLE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs``, all columns, through a pass for each block of items; the last one's ``finish`` gives rows of ``schema``."""
    names = tuple(fresh_name(docs, x) for x in ("_spans", "_items"))
    rows = docs.withColumns({x: F.array().cast("array<bigint>") for x in names})
    between = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    before = None
    for last, block in item_blocks(benchmark, block_bytes):
        windows = Windows(block, window, shingle)
        counts: dict[int, dict[int, int]] = {}
        for r in docs.select(F.col("text").cast("string").alias("text")).mapInArrow(shingle_counter(windows), "k int, h bigint, n bigint").groupBy("k", "h").agg(F.sum("n").alias("n")).collect():
            counts.setdefault(r["k"], {})[r["h"] & 0xFFFFFFFFFFFFFFFF] = r["n"]
        rows = rows.mapInArrow(overlay(windows, windows.index(counts), names, finish if last else None), schema if last else between)
        if not last:
            # Each pass is stored before the next, so a task never runs two of them at once.
            rows = stored(rows, "decontamination")
            if before is not None:
                discard(before)
            before = rows
    return rows


def benchmark_overlaps(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated of each row of ``docs(doc_id, text)``.

    A word is hit if any occurrence of an item's window covers it; a document is
    contaminated if it has hits and at least one word in twenty is hit.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = laid_over(rows, benchmark, digest, "doc_id bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string", **options)
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def decontaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that aren't contaminated, each judged by its own text, with all columns."""
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return laid_over(docs, benchmark, uncontaminated(docs.columns), kinds, **options)
