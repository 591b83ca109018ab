"""Substring dedup by sliding sentence spans.

A text is cut into sentences; one of more than ``REACH`` words is cut further after each
word whose hash is the least of some ``REACH`` consecutive words of it. A cut depends on
the ``REACH - 1`` words at either side alone, and no piece has more than ``REACH`` words:
two copies of a passage of 46 words or more have a span in common, whatever stands around
them. From
each sentence a span runs over at least ``run`` consecutive sentences and ``min_words``
words. All spans are hashed, to 96 bits, and joined over the whole table, and the sentences of every
span but the first (by ``doc_id``, then position) of a hash are removed.

Nulls: a null text is empty; a null ``doc_id`` counts as the smallest. Rows that share
``doc_id`` and text are one document and get the same result. Texts of fewer sentences or
words than a span have none and stay whole. An empty table gives no rows; further columns
are ignored. A text is cut by one task, in memory in proportion to its length.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import parts, stored

RUN = 3
MIN_WORDS = 15
REACH = 8
SENTENCE = re.compile(r"[^.!?\n]*[.!?\n]+\s*|[^.!?\n]+")
PIECE = re.compile(r"\S+\s*|\s+")
BASE = 0x9E3779B97F4A7C15
SECOND = 0xD6E8FEB86659FD93
INVERSE = pow(BASE, -1, 1 << 64)


def pieces_of(texts: list) -> list[list[str]]:
    """The pieces of each text, which make it up again when joined."""
    cuts, long, words, owner, gaps, held = [], [], [], [], [], 0
    for text in texts:
        cuts.append(SENTENCE.findall(text or ""))
        for s in cuts[-1]:
            own = s.split()
            long.append(len(own) + s[0].isspace() > REACH)
            if long[-1]:
                body = s.rstrip()
                # Words with single blanks between them are joined again by these; others keep what is around them.
                single = " ".join(own) == body
                if not single:
                    own = PIECE.findall(s)
                words += own
                owner.append(len(own))
                gaps.append((" ", s[len(body) :]) if single else ("", ""))
    sizes = np.array(owner, np.int64)
    chosen = np.zeros(len(words), bool)
    if owner:
        bare, at = [], 0
        for n, (gap, _) in zip(owner, gaps, strict=True):
            bare += words[at : at + n] if gap else [w.strip() for w in words[at : at + n]]
            at += n
        hashes = np.fromiter(map(xxhash.xxh32_intdigest, bare), np.int64, len(bare))
        sentence = np.repeat(np.arange(len(sizes)), sizes)
        n = len(words) - REACH + 1
        least, at = hashes[:n].copy(), np.arange(n)
        for k in range(1, REACH):
            less = hashes[k : k + n] <= least
            least = np.where(less, hashes[k : k + n], least)
            at[less] = np.flatnonzero(less) + k
        chosen[at[sentence[:n] == sentence[REACH - 1 :]]] = True
    chosen[np.cumsum(sizes) - 1] = True
    ends = (np.flatnonzero(chosen) + 1).tolist()
    sizes, gaps, is_long, out, next_end = iter(owner), iter(gaps), iter(long), [], 0
    for whole in cuts:
        parts = []
        for s in whole:
            if next(is_long):
                last, (gap, rest) = held, next(gaps)
                held += next(sizes)
                while last < held:
                    end = ends[next_end]
                    parts.append(gap.join(words[last:end]) + (gap if end < held else rest))
                    last, next_end = end, next_end + 1
            else:
                parts.append(s)
        out.append(parts)
    return out


def sentences(text: str) -> list[str]:
    """Pieces that make up ``text`` again when joined."""
    return pieces_of([text])[0]


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1), modulo 2**64."""
    out = np.ones(max(1, n), np.uint64)
    done = 1
    while done < n:
        k = min(done, n - done)
        out[done : done + k] = out[:k] * np.uint64(pow(base, done, 1 << 64))
        done += k
    return out[:n]


def spans_of(texts: list, run: int, min_words: int) -> tuple[np.ndarray, ...]:
    """Text index, first sentence, number of sentences, and two hashes (of 64 and 32 bits) of each span."""
    hashes, words, counts = [], [], []
    for pieces in pieces_of(texts):
        parts = [" ".join(p.split()) for p in pieces]
        hashes.extend(map(xxhash.xxh3_64_intdigest, parts))
        words.extend([p.count(" ") + 1 if p else 0 for p in parts])
        counts.append(len(parts))
    n = np.array(counts, np.int64)
    total = int(n.sum())
    if not total:
        z = np.zeros(0, np.int64)
        return z, z, z, z, z.astype(np.int32)
    owner = np.repeat(np.arange(len(n)), n)
    last = np.cumsum(n)[owner]
    up = powers(BASE, total)
    own = np.array(hashes, np.uint64)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(own * up, dtype=np.uint64)])
    own = (own ^ (own >> np.uint64(32))) * np.uint64(SECOND)
    other = np.concatenate([np.zeros(1, np.uint64), np.cumsum((own ^ (own >> np.uint64(29))) * up, dtype=np.uint64)])
    run_words = np.concatenate([np.zeros(1, np.int64), np.cumsum(np.array(words, np.int64))])
    at = np.arange(total)
    end = np.maximum(at + run, np.searchsorted(run_words, run_words[:-1] + min_words))
    ok = end <= last
    at, end, owner = at[ok], end[ok], owner[ok]
    down = powers(INVERSE, total)[at]
    h, check = (sums[end] - sums[at]) * down, (other[end] - other[at]) * down
    h ^= h >> np.uint64(31)
    h = (h + (end - at).astype(np.uint64)) * np.uint64(BASE)
    check = (check * np.uint64(SECOND) >> np.uint64(32)).astype(np.uint32)
    return owner, at - (last[ok] - n[owner]), end - at, h.view(np.int64), check.view(np.int32)


def span_rows(run: int, min_words: int):
    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in parts(batch, "text"):
                owner, first, size, h, check = spans_of(part.column("text").to_pylist(), run, min_words)
                keys = part.column("key").take(pa.array(owner))
                twins = part.column("twin").take(pa.array(owner))
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(check), keys, twins, pa.array(first.astype(np.int32)), pa.array(size.astype(np.int32))], names=["h", "check", "key", "twin", "first", "size"])

    return make


def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Takes the sentences of the spans in ``covered`` out of each text."""
    for batch in batches:
        for part in parts(batch, "text"):
            n, gone, words, kept, sha = [], [], [], [], []
            for pieces, covered in zip(pieces_of(part.column("text").to_pylist()), part.column("covered").to_pylist(), strict=True):
                out = np.zeros(len(pieces) + 1, np.int64)
                for x in covered or ():
                    out[x >> 32] += 1
                    out[(x >> 32) + (x & 0xFFFFFFFF)] -= 1
                drop = (np.cumsum(out)[:-1] > 0).tolist()
                left = "".join(p for p, d in zip(pieces, drop, strict=True) if not d)
                n.append(len(pieces))
                gone.append(sum(drop))
                words.append(sum(len(p.split()) for p, d in zip(pieces, drop, strict=True) if d))
                kept.append(left)
                sha.append(hashlib.sha256(left.encode("utf-8", "surrogatepass")).hexdigest())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(words, pa.int64()), pa.array(sha, pa.string()), pa.array(kept, pa.string())], names=["doc_id", "n_sentences", "n_removed", "n_words_removed", "kept_sha256", "text"])


def without_repeated_spans(docs: DataFrame, *, run: int = RUN, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, n_sentences, n_removed, n_words_removed, kept_sha256 and the kept ``text`` of each row of ``docs``."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumns({"key": F.coalesce("doc_id", F.lit(-(1 << 63))), "twin": F.xxhash64("text")})
    spans = rows.select("key", "twin", "text").mapInArrow(span_rows(run, min_words), "h bigint, check int, key bigint, twin bigint, first int, size int")
    origin = F.struct("key", "twin", "first")
    first = stored(spans.groupBy("h", "check").agg(F.min(origin).alias("origin"), F.max(origin).alias("other")).filter("origin < other").select("h", "check", "origin"), "span-origins")  # a stored side lets the join split a large group
    later = spans.join(first, ["h", "check"]).filter(origin != F.col("origin"))
    covered = later.groupBy("key", "twin").agg(F.collect_set(F.shiftleft(F.col("first").cast("long"), 32) + F.col("size")).alias("covered"))
    joined = rows.join(covered, ["key", "twin"], "left")
    return joined.select("doc_id", "text", "covered").mapInArrow(cut, "doc_id bigint, n_sentences bigint, n_removed bigint, n_words_removed bigint, kept_sha256 string, text string")
