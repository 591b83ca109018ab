"""Exact substring dedup by interval expansion on Burrows-Wheeler transforms.

A byte goes if a string of ``LENGTH`` bytes over it also starts earlier. Every such
string holds, among its ``GRAM``-byte strings, one of smallest hash; equal strings hold
equal ones at equal offsets. So strings are dealt by that anchor, the strings of one
anchor occurrence being one segment of text, and only segments whose anchor occurs twice
or more matter. Of equal segments the first stands for all: in the others, every string
starts earlier too.

Segments of whole anchors meet in buckets. A bucket's text is sorted by suffix, as far as
the threshold needs, and transformed; starting from the empty string, intervals of
strings are extended backward, shortest first, and each interval's end that has no common
prefix length yet gets the current one. Expansion stops at the threshold: ends without a
value then have common prefixes of at least ``LENGTH``, and runs between the others are
the groups of equal strings. In each group, all but the earliest are repeats.

Nulls: a null text is empty; a null ``doc_id`` comes before all. Rows that share
``doc_id`` and text are one document and get the same result; of rows that share only
``doc_id``, the one of smaller text hash comes first. Texts below ``LENGTH`` bytes stay. An
empty table gives no rows; further columns are ignored. Texts are anchored in chunks, so
long ones take no more memory than their bytes. Equal segments are known by two 64-bit
hashes, of their anchor and of all their bytes.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import bit_table, discard, in_bits, partitions, release, stored

LENGTH = 100
GRAM = 20
STEP = 0x9E3779B97F4A7C15
PLACE_BITS = 28
#: Bytes of one text that are anchored at once.
CHUNK_BYTES = 4 << 20
#: Segments of one anchor that meet in one list; beyond, they meet by what is beside the anchor.
HOT = 256
BUCKET_BYTES = 1 << 19
SLICE_BYTES = 1 << 20
NAMES_KEPT = 150_000
NO_ID = -(1 << 63)


def gram_hashes(buf: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of each run of ``k`` bytes, by doubling."""
    size, have = 1, buf.astype(np.uint64) + np.uint64(1)
    done, out = 0, None
    rest = k
    while rest:
        if rest & 1:
            out = have[: len(buf) - k + 1] if out is None else out * np.uint64(pow(STEP, size, 1 << 64)) + have[done : done + len(buf) - k + 1]
            done += size
        rest >>= 1
        if rest:
            have = have[:-size] * np.uint64(pow(STEP, size, 1 << 64)) + have[size:]
            size *= 2
    out = out ^ (out >> np.uint64(32))
    out = out * np.uint64(0xD6E8FEB86659FD93)
    return out ^ (out >> np.uint64(29))


def sliding_least(x: np.ndarray, w: int) -> np.ndarray:
    size = 1
    while 2 * size <= w:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return np.minimum(x[: len(x) - (w - size)], x[w - size :]) if w > size else x


def anchored(texts: list[bytes], length: int, gram: int, chunk: int = CHUNK_BYTES) -> tuple[np.ndarray, ...]:
    """Of each segment: anchor hash, text index, and, within the text, its anchor, first string and last string.

    Long texts are taken in chunks; each string is in one of them, so a segment may be cut in two.
    """
    if all(len(t) <= chunk for t in texts):
        return anchored_whole(texts, length, gram)
    found = []
    for k, t in enumerate(texts):
        for at in range(0, max(1, len(t) - length + 1), chunk):
            h, who, *places = anchored_whole([t[at : at + chunk + length - 1]], length, gram)
            found.append((h, who + k, *(x + at for x in places)))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def anchored_whole(texts: list[bytes], length: int, gram: int) -> tuple[np.ndarray, ...]:
    none = tuple(np.zeros(0, np.int64) for _ in range(5))
    sizes = np.array([len(t) for t in texts], np.int64)
    starts = np.cumsum(sizes) - sizes
    buf = np.frombuffer(b"".join(texts), np.uint8)
    if len(buf) < length:
        return none
    hashes = gram_hashes(buf, gram)
    low = np.uint64((1 << PLACE_BITS) - 1)
    mixed = (hashes & ~low) | np.arange(len(hashes), dtype=np.uint64)
    least = (sliding_least(mixed, length - gram + 1) & low).astype(np.int64)
    counts = np.maximum(0, sizes - length + 1)
    total = int(counts.sum())
    if not total:
        return none
    owner = np.repeat(np.arange(len(texts)), counts)
    at = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + starts[owner]
    place = least[at]
    new = np.ones(total, bool)
    new[1:] = (place[1:] != place[:-1]) | (owner[1:] != owner[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], total) - 1
    who = owner[first]
    return hashes[place[first]].view(np.int64), who, place[first] - starts[who], at[first] - starts[who], at[last] - starts[who]


def slices(batch: pa.RecordBatch, column: str) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Parts of a batch of limited size, with their texts as bytes."""
    texts, first, size = [], 0, 0
    for k, text in enumerate(batch.column(column).to_pylist()):
        raw = (text or "").encode("utf-8", "surrogatepass")
        if texts and (size + len(raw) > SLICE_BYTES or len(texts) >= 2048):
            yield batch.slice(first, len(texts)), texts
            texts, first, size = [], k, 0
        texts.append(raw)
        size += len(raw)
    if texts:
        yield batch.slice(first, len(texts)), texts


def anchor_counts(length: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in slices(batch, "text"):
                h, n = np.unique(anchored(texts, length, gram)[0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(n)], names=["anchor", "n"])

    return run


def segment_rows(length: int, gram: int, table):
    """Segments whose anchor may occur twice: where they are and, if a task hasn't given them yet, their bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        given: set[int] = set()
        for batch in batches:
            for part, texts in slices(batch, "text"):
                found = anchored(texts, length, gram)
                keep = in_bits(found[0], table.value)
                h, who, place, first, last = (x[keep] for x in found)
                bodies = [texts[w][a : b + length] for w, a, b in zip(who.tolist(), first.tolist(), last.tolist(), strict=True)]
                lead = place - first
                names = [xxhash.xxh3_64_intdigest(x) for x in bodies]
                seg = np.array(names, np.uint64).view(np.int64)
                fresh = []
                for x, body in zip(names, bodies, strict=True):
                    fresh.append(None if x in given else body)
                    given.add(x)
                if len(given) > NAMES_KEPT:
                    given.clear()
                owner = pa.array(who)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h), pa.array(seg), part.column("key").take(owner), part.column("twin").take(owner), pa.array(place), pa.array((lead << 16 | last - first + length).astype(np.int32)), pa.array(fresh, pa.binary())],
                    names=["anchor", "seg", "key", "twin", "place", "shape", "body"],
                )

    return run


def suffix_order(text: np.ndarray, least: int) -> np.ndarray:
    """Suffixes sorted by their first ``least`` symbols or more; symbols are below 512 and the last is the only 0."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(7, text.dtype)]).astype(np.int64)
    key = padded[:n].copy()
    for j in range(1, 7):
        key = (key << 9) | padded[j : j + n]
    order = np.argsort(key, kind="stable")
    sorted_key = key[order]
    rank = np.empty(n, np.int64)
    new = np.ones(n, bool)
    new[1:] = sorted_key[1:] != sorted_key[:-1]
    rank[order] = np.cumsum(new) - 1
    done = 7
    while done < least and not new.all():
        ahead = np.zeros(n, np.int64)
        ahead[: n - done] = rank[done:] + 1
        tied = ~new
        tied[:-1] |= ~new[1:]
        at = np.flatnonzero(tied)
        own = order[at]
        key = rank[own] * (n + 1) + ahead[own]
        own = own[np.argsort(key, kind="stable")]
        order[at] = own
        key = rank[own] * (n + 1) + ahead[own]
        split = np.ones(len(at), bool)
        split[1:] = key[1:] != key[:-1]
        new[at] |= split
        rank[order] = np.cumsum(new) - 1
        done *= 2
    return order


def short_prefix_ends(text: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """For each place of the suffix order, whether its common prefix with the one before is shorter than ``length``.

    Breadth first over intervals of strings of growing length: an interval whose end has
    no value yet gives it one and is extended backward in turn.
    """
    n = len(order)
    bwt = text[order - 1].astype(np.int64)
    by_symbol = np.argsort(bwt.astype(np.uint16), kind="stable")
    step = np.empty(n, np.int64)
    step[by_symbol] = np.arange(n)
    ended = np.zeros(n + 1, bool)
    low, high = np.zeros(1, np.int64), np.full(1, n, np.int64)
    ended[0] = True
    for _ in range(length):
        if not len(low):
            break
        one = high - low == 1
        a = step[low[one]]
        new_low, new_high = [a], [a + 1]
        low, high = low[~one], high[~one]
        if len(low):
            sizes = high - low
            which = np.repeat(np.arange(len(low)), sizes)
            within = np.arange(len(which)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            key = np.sort((((which << 9) | bwt[low[which] + within]) << 31) | within)
            head = np.ones(len(key), bool)
            head[1:] = key[1:] >> 31 != key[:-1] >> 31
            first = np.flatnonzero(head)
            count = np.diff(first, append=len(key))
            picked = key[first]
            a = step[low[picked >> 40] + (picked & ((1 << 31) - 1))]
            new_low.append(a)
            new_high.append(a + count)
        low, high = np.concatenate(new_low), np.concatenate(new_high)
        fresh = ~ended[high]
        low, high = low[fresh], high[fresh]
        ended[high] = True
    return ended[:n]


def repeated_starts(bodies: list[bytes], ages: np.ndarray, length: int) -> list[np.ndarray]:
    """For each segment, the starts of strings that a segment of smaller age holds too."""
    sizes = np.array([len(b) for b in bodies], np.int64)
    ends = np.cumsum(sizes + 1)
    text = np.ones(int(ends[-1]) + 1, np.uint16)
    raw = np.frombuffer(b"".join(bodies), np.uint8)
    owner = np.repeat(np.arange(len(bodies)), sizes)
    text[np.arange(len(raw)) + owner] = raw.astype(np.uint16) + 2
    text[-1] = 0
    order = suffix_order(text, length)
    group = np.cumsum(short_prefix_ends(text, order, length)) - 1
    whose = np.minimum(np.searchsorted(ends, order, "right"), len(bodies) - 1)
    start = order - (ends - sizes - 1)[whose]
    whole = start + length <= sizes[whose]
    group, whose, start = group[whole], whose[whole], start[whole]
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(bodies)
    if not len(group):
        return out
    heads = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
    youngest = np.minimum.reduceat(ages[whose], heads)
    late = ages[whose] > np.repeat(youngest, np.diff(heads, append=len(group)))
    whose, start = whose[late], start[late]
    by = np.lexsort((start, whose))
    whose, start = whose[by], start[by]
    for k in np.unique(whose).tolist():
        out[k] = start[np.searchsorted(whose, k) : np.searchsorted(whose, k, "right")]
    return out


def merged(starts: np.ndarray, length: int) -> list[int]:
    """Starts of strings as packed ranges of bytes, (first << 32) | end."""
    if not len(starts):
        return []
    new = np.append(True, np.diff(starts) > length)
    first = starts[new]
    end = np.append(starts[np.flatnonzero(new)[1:] - 1], starts[-1]) + length
    return ((first << 32) | end).tolist()


def sharing(bodies: list[bytes], leads: list[int], length: int, gram: int) -> list[bool]:
    """Which segments may share a string with another: a string reaches half of what it has beside its anchor to the left of it, or to the right, so that much must be equal."""
    half = (length - gram) // 2
    left = [b[p - half : p + gram] if p >= half else None for b, p in zip(bodies, leads, strict=True)]
    right = [b[p : p + gram + half] if p + gram + half <= len(b) else None for b, p in zip(bodies, leads, strict=True)]
    times_left, times_right = Counter(left), Counter(right)
    return [a is not None and times_left[a] > 1 or b is not None and times_right[b] > 1 for a, b in zip(left, right, strict=True)]


def deals(length: int, gram: int, hot: int) -> Column:
    """The keys that a segment is dealt by: its anchor, or, where that has more than ``hot`` segments, what is on the left of it and what is on the right.

    A string has ``length - gram`` bytes beside its anchor, so it reaches half of them to
    one side, and two segments that share it are equal there: they meet by that side.
    """
    half = (length - gram) // 2
    left = F.when(F.col("lead") >= half, F.xxhash64("anchor", F.lit(1), F.expr(f"substring(body, lead - {half} + 1, {half})")))
    right = F.when(F.octet_length("body") >= F.col("lead") + gram + half, F.xxhash64("anchor", F.lit(2), F.expr(f"substring(body, lead + {gram} + 1, {half})")))
    return F.when(F.col("n") <= hot, F.array("anchor")).otherwise(F.array_compact(F.array(left, right)))


def bucket_rows(length: int, gram: int, bucket_bytes: int):
    """Segments come sorted by the key that they are dealt by; whole keys are gathered to buckets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, last = 0, None

        def flush() -> pa.RecordBatch:
            nonlocal held, size
            rows = list({(r[1], r[2]): r for r in held}.values())
            rows = [r for r, ok in zip(rows, sharing([r[6] for r in rows], [r[7] for r in rows], length, gram), strict=True) if ok]
            order = sorted(range(len(rows)), key=lambda i: rows[i][3:6])
            ages = np.empty(len(rows), np.int64)
            ages[order] = np.arange(len(rows))
            found = repeated_starts([r[6] for r in rows], ages, length) if rows else []
            held, size = [], 0
            return pa.RecordBatch.from_arrays([pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()), pa.array([merged(s, length) for s in found], pa.list_(pa.int64()))], names=["anchor", "seg", "ranges"])

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size >= bucket_bytes and row[0] != last:
                    yield flush()
                held.append(row)
                size += len(row[6]) + 1
                last = row[0]
        if held:
            yield flush()

    return run


def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Takes the ranges of bytes out of each text."""
    for batch in batches:
        n, gone, runs, sha, kept = [], [], [], [], []
        for text, ranges in zip(batch.column("text").to_pylist(), batch.column("ranges").to_pylist(), strict=True):
            raw = (text or "").encode("utf-8", "surrogatepass")
            left, end, spans = [], 0, 0
            for x in sorted(ranges or ()):
                a, b = x >> 32, x & 0xFFFFFFFF
                if a > end or not spans:
                    left.append(raw[end:a])
                    spans += 1
                end = max(end, b)
            left.append(raw[end:])
            body = b"".join(left)
            n.append(len(raw))
            gone.append(len(raw) - len(body))
            runs.append(spans)
            sha.append(hashlib.sha256(body).hexdigest())
            kept.append(body)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.int64()), pa.array(sha, pa.string()), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def without_repeats(docs: DataFrame, *, length: int = LENGTH, gram: int = GRAM, bucket_bytes: int = BUCKET_BYTES, hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and the ``kept`` bytes of each row of ``docs(doc_id, text)``."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(NO_ID)))
    # Text hashes tell rows of one id apart; where ids are unique, a constant in their place takes no room in shuffles.
    unique = rows.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").isEmpty()
    rows = rows.withColumn("twin", F.lit(0).cast("long") if unique else F.xxhash64("text"))
    counts = rows.select("text").mapInArrow(anchor_counts(length, gram), "anchor bigint, n bigint")
    twice = stored(counts.groupBy("anchor").agg(F.sum("n").alias("n")).filter("n > 1").select("anchor"), "suffix-anchors")
    release(spark)
    table = spark.sparkContext.broadcast(bit_table(twice))
    discard(twice)
    found = rows.select("key", "twin", "text").mapInArrow(segment_rows(length, gram, table), "anchor bigint, seg bigint, key bigint, twin bigint, place bigint, shape int, body binary")
    segments = stored(found, "suffix-segments")
    here = F.struct("key", "twin", "place")
    first = stored(segments.groupBy("anchor", "seg").agg(F.min(here).alias("origin"), F.count("*").alias("copies")), "suffix-origins")
    release(spark)
    shared = stored(first.groupBy("anchor").agg(F.count("*").alias("n")).filter("n > 1"), "suffix-shared")
    needed = stored(first.join(shared, "anchor").select("anchor", "seg", "n", "origin.*"), "suffix-needed")
    release(spark)
    bodies = segments.filter("body is not null").select("anchor", "seg", "body", F.shiftright("shape", 16).alias("lead")).join(needed, ["anchor", "seg"]).withColumn("deal", F.explode(deals(length, gram, hot))).select("deal", "anchor", "seg", "key", "twin", "place", "body", "lead")
    dealt = bodies.repartition(partitions(spark), "deal").sortWithinPartitions("deal")
    found = dealt.mapInArrow(bucket_rows(length, gram, bucket_bytes), "anchor bigint, seg bigint, ranges array<bigint>").filter(F.size("ranges") > 0)
    repeats = stored(found.groupBy("anchor", "seg").agg(F.flatten(F.collect_list("ranges")).alias("ranges")), "suffix-repeats")
    release(spark)

    discard(needed, shared)
    # A segment that is alone and repeats nothing takes nothing away.
    origins = first.join(repeats, ["anchor", "seg"], "left").filter("copies > 1 or ranges is not null").drop("copies")
    origins = stored(origins, "suffix-ranges")
    begin = F.col("place") - F.shiftright("shape", 16)
    all_of = F.array(F.shiftleft(begin, 32) + begin + F.col("shape").bitwiseAND(0xFFFF))
    moved = F.transform("ranges", lambda r: r + F.shiftleft(begin, 32) + begin)
    hits = segments.drop("body").join(origins, ["anchor", "seg"]).select("key", "twin", F.when(here == F.col("origin"), moved).otherwise(all_of).alias("ranges")).filter("ranges is not null")
    gone = stored(hits.groupBy("key", "twin").agg(F.flatten(F.collect_set("ranges")).alias("ranges")), "suffix-gone")
    discard(segments, repeats, first, origins)
    release(spark)
    joined = rows.join(gone, ["key", "twin"], "left").select("doc_id", "text", "ranges")
    return joined.mapInArrow(cut, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, kept binary")
