"""Jaccard self-join of word n-gram sets over token-combination prefixes.

Two documents link when their sets of distinct five-word shingles have a Jaccard
similarity of at least 80/100. All sets share one order of shingles: by how often they
occur, then by hash. A set of n may miss e = n - ceil(0.8 n) of its shingles in a partner,
so a prefix of its rarest e + 1 shingles meets the partner's. Frequent shingles are dealt
into classes and only pairs of one class are indexed; each class then costs the prefix
one shingle more. Number of classes grows with the set's size, in bands that partners
share. Equal sets are one node throughout.

Before texts are compared, a pair's shared signatures are counted: rare shingles of the
prefix that aren't shared can't be in the partner, and too many of these rule it out.

A short list of sets under one signature is compared member by member. In a long one, members are
first compared with one of them, then with a few members of the list's largest component
alone, others and some more each round. Only lists whose members are
still apart after these rounds are compared member by member, so a group of n near copies
costs about n comparisons a round and not n². That gives the components. Links between
different sets of one component are then all counted: its sets are dealt into blocks by size,
and blocks whose sizes may link are compared whole, each set with each. Sets of a component
of many blocks are first measured against a middle set of it; where two sets differ so
little from it that they must link, they are counted by these numbers and not compared.

How often a shingle occurs is taken from a table of counts by hash, of a size that is
fixed by the number of documents up to a limit; it only orders shingles, so results don't
depend on it.

Nulls: texts without words link with nothing and are their own component; a null
``doc_id`` counts as smaller than all and comes back as null. Rows that share a ``doc_id``
are versions of one document and share its component only if they link or have equal sets.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chroma_rounds.llm.common import bit_table, fresh_name, give_back, in_bits, parts, release, stored
from chroma_rounds.llm.components import components

SHINGLE = 5
PERCENT = 80
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
STEP = np.uint64(0x9E3779B97F4A7C15)
MIX = np.uint64(0xD6E8FEB86659FD93)
MOST_SLOTS = 1 << 24
IN_WORD = np.array([c not in b" \t\n\v\f\r" for c in range(256)])
#: Masks of a word's last 0 to 8 bytes.
LOW_BYTES = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Words of more bytes are hashed one by one.
LONG_WORD = 256
BLOCK = 1 << 14
SOME = 48
NO_ID = -(1 << 63)
FULL = (1 << 64) - 1
#: So many names of sets that a task has counted are remembered, so that copies count once there.
SEEN = 100_000
EVEN = np.uint64(0xFFFFFFFFFFFFFFFE)
#: Where a prefix holds all rare shingles of its set.
ALL = (1 << 63) - 1
#: So many wanted rows, of a few long numbers, are broadcast; more are joined by a shuffle of the texts that a Bloom filter of them lets through.
FEW_ROWS = 500_000
#: Lists of at most so many sets are compared member by member at once; longer ones with their last set, then by rounds.
MOST_SHORT = 12
SHORT_LIST, LONG_LIST, PAIR, END = range(4)
#: About how many members of a long list's largest component the others are compared with, by round.
PIVOTS = (8, 64)
#: Shingles of a block of sets that is compared with others at once; a set counts as ``LEAST`` at least.
BLOCK_SHINGLES = 1 << 17
LEAST = 512


def mixed_bits(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * MIX
    return h ^ (h >> np.uint64(29))


def word_hashes(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where each word of ``raw`` begins, and a 64-bit hash of it: eight bytes at a time, all words side by side."""
    padded = raw + bytes(8)
    edges = np.flatnonzero(np.diff(IN_WORD[np.frombuffer(raw, np.uint8)], prepend=False, append=False))
    starts, sizes = edges[::2], edges[1::2] - edges[::2]
    eight = np.ndarray((len(raw) + 1,), "<u8", padded, strides=(1,))
    h = mixed_bits(sizes.astype(np.uint64) * STEP)
    for i in np.flatnonzero(sizes > LONG_WORD).tolist():
        h[i] = xxhash.xxh3_64_intdigest(raw[starts[i] : starts[i] + sizes[i]])
    todo, done = np.flatnonzero(sizes <= LONG_WORD), 0
    while len(todo):
        h[todo] = mixed_bits((h[todo] ^ (eight[starts[todo] + done] & LOW_BYTES[np.minimum(sizes[todo] - done, 8)])) * STEP)
        done += 8
        todo = todo[sizes[todo] > done]
    return starts, h


def shingle_sets(texts: list, k: int = SHINGLE) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text; fewer than ``k`` words are one shingle, none are none."""
    raws = [(text or "").encode("utf-8", "surrogatepass") for text in texts]
    begins = np.cumsum([0, *(len(raw) + 1 for raw in raws)])
    starts, ids = word_hashes(b" ".join(raws).translate(LOWER))
    first = np.searchsorted(starts, begins).tolist()

    def hashed(size: int, at: int, n: int) -> np.ndarray:
        h = ids[at : at + n - size + 1].copy()
        for j in range(1, size):
            h *= STEP
            h += ids[at + j : at + j + n - size + 1]
        return mixed_bits(h + np.uint64(size))

    whole, out = hashed(k, 0, len(ids)) if len(ids) >= k else None, []
    for at, end in zip(first, first[1:], strict=False):
        n = end - at
        if n < k:
            out.append(hashed(n, at, n) if n else np.zeros(0, np.uint64))
            continue
        h = np.sort(whole[at : end - k + 1])
        fresh = np.ones(len(h), bool)
        np.not_equal(h[1:], h[:-1], out=fresh[1:])
        out.append(h[fresh])
    return out


def set_hashes(s: np.ndarray, mask: int = FULL, shared: frozenset = frozenset()) -> tuple[int, int]:
    """A set's name, and another hash of it, which is the name where the first is in ``shared``."""
    raw = s.tobytes()
    name, other = xxhash.xxh3_64_intdigest(raw, 1) & mask, xxhash.xxh3_64_intdigest(raw, 2)
    return (other if name in shared else name), other


def slots_for(n_docs: int) -> int:
    return 1 << min(MOST_SLOTS.bit_length() - 1, max(BLOCK.bit_length() - 1, (16 * max(1, n_docs)).bit_length()))


def outline(slots: int, mask: int = FULL):
    """A row for each document with its set's size and hash, and at the end of a task its counts of shingles by slot, in blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, seen = np.zeros(slots, np.uint32), set()
        names = ["key", "twin", "n", "c", "check", "block", "counts"]
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary()]
        for batch in batches:
            for part in parts(batch, "text"):
                sets = shingle_sets(part.column(2).to_pylist())
                c, check = zip(*(set_hashes(s, mask) for s in sets), strict=True)
                fresh = [s for s, h in zip(sets, check, strict=True) if len(s) and h not in seen]
                seen.update(check)
                if len(seen) > SEEN:
                    seen.clear()
                if fresh:
                    np.add.at(counts, (np.concatenate(fresh) & np.uint64(slots - 1)).astype(np.int64), np.uint32(1))
                m = part.num_rows
                signed = lambda xs: pa.array(np.array(xs, np.uint64).view(np.int64))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([len(s) for s in sets], pa.int64()), signed(c), signed(check), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary())], names=names)
        for b in range(slots // BLOCK):
            own = counts[b * BLOCK : (b + 1) * BLOCK]
            if own.any():
                row = [[None], [None], [None], [None], [None], [b], [zlib.compress(np.minimum(own, 65535).astype("<u2").tobytes(), 1)]]
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, kinds, strict=True)], names=names)
        del counts, seen
        give_back()

    return run


def summed(table):
    """One block's counts over all tasks."""
    total = np.zeros(BLOCK, np.uint32)
    for raw in table.column("counts").to_pylist():
        total += np.frombuffer(zlib.decompress(raw), "<u2")
    return pa.table({"block": pa.array(table.column("block").to_pylist()[:1], pa.int32()), "counts": pa.array([zlib.compress(np.minimum(total, 65535).astype("<u2").tobytes(), 1)], pa.binary())})


def band(n: int) -> int:
    """0 below 64 shingles, then one more for each factor of 4."""
    return 0 if n < 64 else 1 + ((n // 64).bit_length() - 1) // 2


def classes(b: int) -> int:
    """Into how many classes a band's frequent shingles are dealt."""
    return 1 if b == 0 else 4**b


def prefix_signatures(s: np.ndarray, level: np.ndarray, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray, int, int]:
    """Signatures of a set, the place of each one, the number of rare shingles in the prefix, and where in the common order they are complete.

    The place is how many shingles before a signature aren't shared if it is the first one
    that is: all before a single shingle; for a pair, whose first shingles may be shared
    alone in their classes, the rare ones and those before its second that aren't the first
    of their class.

    ``level``: 0 for rare shingles, more for more frequent ones. Signatures of single
    shingles are even, those of pairs odd.
    """
    n = len(s)
    need = n - (percent * n + 99) // 100 + 1
    order = np.lexsort((s, level))
    s, level = s[order], level[order]
    rare = int(np.searchsorted(level, 1))
    single = s[: min(need, rare)]
    sigs, places = [mixed_bits(single + np.uint64(7)) & EVEN], [np.arange(len(single))]
    if need <= rare or n == 1:
        return sigs[0], places[0], len(single), int(single[-1] >> np.uint64(1)) if need <= rare else ALL
    need -= rare
    lo, hi = (percent * n + 99) // 100, 100 * n // percent
    often = s[rare:]
    for b in sorted({band(lo), band(n), band(hi)}):
        m = classes(b)
        kind = ((often >> np.uint64(17)) % np.uint64(m)).astype(np.int64)
        seen: dict[int, list[int]] = {}
        left, before = need, []
        for at, q in enumerate(kind.tolist()):
            own = seen.setdefault(q, [])
            before.append(need - left)
            left -= bool(own)
            own.append(at)
            if not left:
                break
        repeats = np.array(before)
        for own in seen.values():
            if len(own) > 1:
                i, j = np.triu_indices(len(own), 1)
                at = np.array(own)
                first, second = often[at[i]], often[at[j]]
                sigs.append(mixed_bits(mixed_bits(first + np.uint64(11 + b)) * STEP + second) | np.uint64(1))
                places.append(rare + repeats[at[j]])
    return np.concatenate(sigs), np.concatenate(places), rare, ALL


def signature_rows(table, some: int, mask: int = FULL, shared: frozenset = frozenset()):
    """sig, c, n, place of every signature; and for each set a row of place -1 less its rare shingles in the prefix, with their end as sig."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = table.value
        rank = np.zeros(65536, np.int8)
        rank[some:] = 1 + np.log2(np.arange(some, 65536) / some).astype(np.int8)
        slot = np.uint64(len(counts) - 1)
        for batch in batches:
            for part in parts(batch, "text"):
                sigs, places, owner, c, n = [], [], [], [], []
                for s in shingle_sets(part.column(0).to_pylist()):
                    if len(s):
                        a, p, rare, end = prefix_signatures(s, rank[counts[(s & slot).astype(np.int64)]])
                        sigs += [a.view(np.int64), np.array([end])]
                        places += [p, np.array([-1 - rare])]
                        owner.append(len(a) + 1)
                        c.append(set_hashes(s, mask, shared)[0])
                        n.append(len(s))
                if sigs:
                    rows = [np.concatenate(sigs), np.repeat(np.array(c, np.uint64).view(np.int64), owner), np.repeat(np.array(n, np.int32), owner), np.concatenate(places).astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in rows], names=["sig", "c", "n", "place"])

    return run


def shared_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (sig, c, n, place) in this order: members of signatures that several sets have, first pairs to compare, and the ends.

    ``kind`` SHORT_LIST and LONG_LIST: members. PAIR: sets ``c`` and ``sig``, of a short list
    each two that could link, of a long one its last set with the others. END: the rows of
    place below 0, one a set, with its rare shingles as place.
    """

    def made(kind, *columns) -> pa.RecordBatch:
        kind = np.full(len(columns[0]), kind, np.int32) if np.isscalar(kind) else kind.astype(np.int32)
        arrays = [kind, *(x.astype(t) for x, t in zip(columns, (np.int64, np.int64, np.int32, np.int32), strict=True))]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in arrays], names=["kind", "sig", "c", "n", "place"])

    def run(chunks: list) -> Iterator[pa.RecordBatch]:
        sig, c, n, place = (np.concatenate(x) for x in zip(*chunks, strict=True))
        same = np.zeros(len(sig), bool)
        same[1:] = (sig[1:] == sig[:-1]) & (c[1:] == c[:-1]) & ((place[1:] < 0) == (place[:-1] < 0))
        end = ~same & (place < 0)
        if end.any():
            yield made(END, sig[end], c[end], n[end], -1 - place[end])
        keep = ~same & (place >= 0)
        sig, c, n, place = (x[keep] for x in (sig, c, n, place))
        if not len(sig):
            return
        first = np.flatnonzero(np.append(True, sig[1:] != sig[:-1]))
        held = np.diff(np.append(first, len(sig)))
        last, size = np.repeat(first + held - 1, held), np.repeat(held, held)
        keep = np.flatnonzero(size > 1)
        if not len(keep):
            return
        yield made(np.where(size[keep] > MOST_SHORT, LONG_LIST, SHORT_LIST), sig[keep], c[keep], n[keep], place[keep])
        i = np.flatnonzero((size > MOST_SHORT) & (last > np.arange(len(sig))))
        found = [(i, last[i])]
        for d in range(1, MOST_SHORT):
            i = np.flatnonzero((size <= MOST_SHORT) & (np.arange(len(sig)) + d <= last))
            found.append((i, i + d))
        i, j = (np.concatenate(x) for x in zip(*found, strict=True))
        n, place = n.astype(np.int64), place.astype(np.int64)
        low, high, rest = np.minimum(n[i], n[j]), np.maximum(n[i], n[j]), np.minimum(n[i] - place[i], n[j] - place[j])
        ok = (100 * low >= PERCENT * high) & ((100 + PERCENT) * rest >= PERCENT * (low + high))
        a, b = c[i[ok]], c[j[ok]]
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        fresh = np.ones(len(a), bool)
        fresh[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
        if fresh.any():
            none = np.zeros(int(fresh.sum()), np.int32)
            yield made(PAIR, b[fresh], a[fresh], none, none)

    pending: list = []
    for batch in batches:
        columns = [x.to_numpy(zero_copy_only=False) for x in batch.columns]
        if not len(columns[0]):
            continue
        cut = int(np.searchsorted(columns[0], columns[0][-1]))
        if cut or pending and pending[-1][0][-1] != columns[0][-1]:
            yield from run([*pending, [x[:cut] for x in columns]])
            pending = []
        pending.append([x[cut:].copy() for x in columns])
    if pending:
        yield from run(pending)


def verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The pairs whose sets are similar enough, of rows (a, c, text) with each ``a``'s own text first."""
    last: tuple = (None, None)
    for batch in (part for whole in batches for part in parts(whole, "text")):
        a, c, texts = (x.to_pylist() for x in batch.columns)
        keep = []
        for own, other, y in zip(a, c, shingle_sets(texts), strict=True):
            if own == other:
                last = (own, y)
                keep.append(False)
                continue
            assert last[0] == own
            x = last[1]
            both = np.concatenate([x, y])
            both.sort()
            shared = int((both[1:] == both[:-1]).sum())
            keep.append(100 * shared >= PERCENT * (len(x) + len(y) - shared))
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("c")], names=["u", "v"]).filter(pa.array(keep, pa.bool_()))


def could_link(n1: str, p1: str, n2: str, p2: str) -> str:
    """SQL: sizes are near enough, and what may be shared besides the places is enough."""
    return f"100 * least({n1}, {n2}) >= {PERCENT} * greatest({n1}, {n2}) and (100 + {PERCENT}) * least({n1} - {p1}, {n2} - {p2}) >= {PERCENT} * ({n1} + {n2})"


def size_bands(ratio: int = PERCENT, most: int = 1 << 31) -> list[int]:
    """First sizes of bands; sizes near enough to link are in one band or in neighbouring ones."""
    out = [1]
    while out[-1] < most:
        out.append(100 * out[-1] // ratio + 1)
    return out


def banded(n: str) -> Column:
    """The band of a size."""
    return F.size(F.filter(F.array(*map(F.lit, size_bands())), lambda first: first <= F.col(n)))


def within_reach(a: str, b: str) -> str:
    """SQL: the shared rare shingles, with all that may still be shared, are enough.

    The set whose rare prefix is complete first has decided each of its shingles: those
    that aren't shared signatures aren't in the other set.
    """
    rest_a, rest_b = f"{a}.n - {a}.rare", f"{b}.n - {b}.rare"
    rest = f"case when {a}.end = {ALL} and {b}.end = {ALL} then least({rest_a}, {rest_b}) when {a}.end < {b}.end then {rest_a} when {b}.end < {a}.end then {rest_b} else greatest({rest_a}, {rest_b}) end"
    return f"(100 + {PERCENT}) * (size(array_intersect({a}.singles, {b}.singles)) + {rest}) >= {PERCENT} * ({a}.n + {b}.n)"


def rows_of(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """``rows`` joined with ``wanted(key, twin, ...)``, a stored table; texts that aren't wanted stay where they are."""
    if wanted.count() <= FEW_ROWS:
        return rows.join(F.broadcast(wanted), ["key", "twin"])
    table = rows.sparkSession.sparkContext.broadcast(bit_table(wanted.select(F.xxhash64("key", "twin"))))

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.select(["key", "twin", "text"]).filter(pa.array(in_bits(batch.column("name").to_numpy(zero_copy_only=False), table.value)))

    kept = rows.select("key", "twin", "text", F.xxhash64("key", "twin").alias("name")).mapInArrow(some, "key bigint, twin bigint, text string")
    return kept.join(wanted, ["key", "twin"])


def similar_sets(rows: DataFrame, outlines: DataFrame, table, label: str = "ngram", mask: int = FULL, shared: frozenset = frozenset()) -> tuple[DataFrame, DataFrame]:
    """Verified links (u, v) between set hashes that connect all that link, and components (u, root)."""
    spark = rows.sparkSession
    made = rows.select("text").mapInArrow(signature_rows(table, max(SOME, int(3 * table.value.mean())), mask, shared), "sig bigint, c bigint, n int, place int")
    # One shuffle brings the members of a list together, and the ends of equal sets.
    made = made.repartition(F.when(F.col("place") < 0, F.col("c")).otherwise(F.col("sig"))).sortWithinPartitions("sig", "c", "place")
    lists = stored(made.mapInArrow(shared_lists, "kind int, sig bigint, c bigint, n int, place int"), f"{label}-lists")
    release(spark)
    singles = lists.filter(F.col("kind") < PAIR).groupBy("c").agg(F.collect_list(F.when(F.col("sig") % 2 == 0, F.col("sig"))).alias("singles"))
    ends = lists.filter(F.col("kind") == END).select("c", "n", F.col("place").alias("rare"), F.col("sig").alias("end"))
    known = stored(ends.join(singles, "c"), f"{label}-known")
    one = stored(outlines.groupBy("c").agg(F.min(F.struct("key", "twin")).alias("row")).select("c", "row.key", "row.twin"), f"{label}-rows")

    def check(pairs: DataFrame) -> DataFrame:
        a, b = (known.select(F.col("c").alias(x), F.struct("n", "rare", "end", "singles").alias(f"of_{x}")) for x in ("a", "b"))
        near = stored(pairs.distinct().join(b, "b").join(a, "a").filter(within_reach("of_a", "of_b")).select("a", "b"), f"{label}-pairs")
        release(spark)
        # A text goes once to each set that it is compared with.
        wanted = near.select("a", F.col("a").alias("c")).distinct().unionByName(near.select("a", F.col("b").alias("c")))
        wanted = stored(wanted.join(one, "c"), f"{label}-wanted")
        texts = rows_of(rows, wanted).select("a", "c", "text")
        texts = texts.repartition("a").sortWithinPartitions("a", F.col("a") != F.col("c"))
        return stored(texts.mapInArrow(verified, "u bigint, v bigint").distinct(), f"{label}-links")

    links = check(lists.filter(F.col("kind") == PAIR).select(F.col("c").alias("a"), F.col("sig").alias("b")))
    roots = components(links, f"{label}-roots")
    left = lists.filter(F.col("kind") == LONG_LIST).select("sig", "c", "n", "place")
    for turn, reps in enumerate(PIVOTS):
        placed = left.join(roots.select(F.col("u").alias("c"), "root"), "c", "left").withColumn("root", F.coalesce("root", "c"))
        placed = stored(placed, f"{label}-placed")
        held = placed.groupBy("sig", "root").agg(F.count("*").alias("size"))
        apart = held.groupBy("sig").agg(F.max(F.struct("size", "root")).alias("top"), F.count("*").alias("roots")).filter("roots > 1")
        apart = stored(apart.select("sig", F.col("top.root").alias("top")), f"{label}-apart")
        left = stored(placed.join(apart, "sig"), f"{label}-left")
        release(spark)
        if left.isEmpty():
            return links, roots
        sizes = left.filter("root = top").select("root", "c").distinct().groupBy("root").agg(F.count("*").alias("size"))
        chance = F.pmod(F.xxhash64("c", F.lit(turn)), F.lit(1 << 30)) / float(1 << 30)
        top = left.filter("root = top").join(stored(sizes, f"{label}-sizes"), "root").filter(chance * F.col("size") < reps)
        top = top.select("sig", F.col("c").alias("rep"), F.col("n").alias("rep_n"), F.col("place").alias("rep_place"))
        pairs = left.filter("root <> top").join(top, "sig").filter(could_link("n", "place", "rep_n", "rep_place"))
        found = check(pairs.select(F.least("rep", "c").alias("a"), F.greatest("rep", "c").alias("b")))
        left = left.select("sig", "c", "n", "place")
        if found.isEmpty():
            break
        links = stored(links.unionByName(found).distinct(), f"{label}-links")
        roots = components(links, f"{label}-roots")

    placed = left.join(roots.select(F.col("u").alias("c"), "root"), "c", "left").withColumn("root", F.coalesce("root", "c"))
    placed = stored(placed, f"{label}-placed")
    apart = stored(placed.groupBy("sig").agg(F.min("root").alias("r1"), F.max("root").alias("r2")).filter("r1 < r2").select("sig"), f"{label}-apart")
    left = stored(placed.join(apart, "sig"), f"{label}-left")
    release(spark)
    # By bands of sizes, so that a long list falls apart; the smaller set of a pair looks into its own band and the next.
    left = left.withColumn("band", banded("n"))
    l, r = (left.select("sig", "band", *[F.col(x).alias(f"{x}{i}") for x in ("c", "n", "place", "root")]) for i in (1, 2))
    l = l.withColumn("band", F.explode(F.array(F.col("band"), F.col("band") + 1)))
    pairs = l.join(r, ["sig", "band"]).filter("(n1 < n2 or n1 = n2 and c1 < c2) and root1 <> root2").filter(could_link("n1", "place1", "n2", "place2"))
    more = check(pairs.select(F.least("c1", "c2").alias("a"), F.greatest("c1", "c2").alias("b")))
    if more.isEmpty():
        return links, roots
    links = stored(links.unionByName(more).distinct(), f"{label}-links")
    return links, components(links, f"{label}-roots")


def nearness(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``near`` of each set of rows (root, c, text, middle): two of one root whose ``near`` add up to 0 or more link.

    Of a middle set of m shingles, one of n has l lost. Two sets share m - l1 - l2 at least,
    and they link if (100 + PERCENT) times what they share is PERCENT * (n1 + n2) or more.
    """
    last: tuple = (None, None)
    for part in (part for batch in batches for part in parts(batch, "text", "middle")):
        middles, near = part.column("middle").to_pylist(), []
        for text, own in zip(middles, shingle_sets(part.column("text").to_pylist()), strict=True):
            if last[0] != text:
                last = (text, shingle_sets([text])[0])
            m, lost = len(last[1]), len(np.setdiff1d(last[1], own, assume_unique=True))
            near.append((100 + PERCENT) * (m - 2 * lost) - 2 * PERCENT * len(own))
        yield pa.RecordBatch.from_arrays([part.column("root"), part.column("c"), pa.array(near, pa.int64())], names=["root", "c", "near"])


def linked_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """c, far: how many rows of other sets each set links with, between two blocks or within one, but for pairs that ``near`` tells.

    Rows (root, b1, b2, side, c, copies, near, text) come in order.
    """

    def links(members: list[tuple], sets: list[np.ndarray], first: int) -> pa.RecordBatch:
        ids = np.unique(np.concatenate(sets), return_inverse=True)[1]
        c, copies, near = (np.array(x, np.int64) for x in zip(*members, strict=True))
        sizes = np.array([len(s) for s in sets])
        starts = np.append(0, np.cumsum(sizes))
        mark, far = np.zeros(len(ids), np.int32), np.zeros(len(sets), np.int64)
        for k in range(first or len(sets)):
            other = first or k + 1
            if other < len(sets):
                own = ids[starts[k] : starts[k + 1]]
                mark[own] = 1
                shared = np.add.reduceat(mark[ids[starts[other] :]], starts[other:-1] - starts[other])
                mark[own] = 0
                hit = other + np.flatnonzero((100 * shared >= PERCENT * (sizes[k] + sizes[other:] - shared)) & (near[k] + near[other:] < 0))
                far[k] += copies[hit].sum()
                far[hit] += copies[k]
        some = far > 0
        return pa.RecordBatch.from_arrays([pa.array(c[some]), pa.array(far[some])], names=["c", "far"])

    last, members, sets, first = None, [], [], 0
    for part in (part for batch in batches for part in parts(batch, "text")):
        *columns, texts = (x.to_pylist() for x in part.columns)
        for *group, side, c, copies, near, own in zip(*columns, shingle_sets(texts), strict=True):
            if group != last:
                if sets:
                    yield links(members, sets, first)
                last, members, sets, first = group, [], [], 0
            if members and members[-1][0] == c:
                continue
            if side and not first:
                first = len(members)
            members.append((c, copies, near))
            sets.append(own)
    if sets:
        yield links(members, sets, first)


def blocks_of(sets: DataFrame, order: list) -> DataFrame:
    """``sets`` with ``block``, numbered within ``root`` and ``close``; those of close sets are below 0."""
    before = F.sum(F.greatest("n", F.lit(LEAST))).over(Window.partitionBy("root", "close").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1))
    block = F.coalesce(F.floor(before / BLOCK_SHINGLES), F.lit(0)).cast("long")
    return sets.withColumn("block", F.when(F.col("close"), -1 - block).otherwise(block))


def link_weights(rows: DataFrame, outlines: DataFrame, links: DataFrame, roots: DataFrame, label: str = "ngram") -> DataFrame:
    """c, far: with how many rows of other sets each set of a component links.

    Two sets alone are one link. In larger components sets are compared block by block, and
    those of several blocks are first measured against a middle set, which tells most links
    of near copies by number alone; pairs that it doesn't tell are compared.
    """
    one = outlines.filter("n > 0").groupBy("c").agg(F.min(F.struct("key", "twin")).alias("row"), F.first("n").alias("n"), F.count("*").alias("copies"))
    many = roots.groupBy("root").agg(F.count("*").alias("m"))
    sets = roots.withColumnRenamed("u", "c").join(many, "root").join(one, "c").select("root", "c", "m", "n", "copies", "row.key", "row.twin")
    sets = stored(sets, f"{label}-joined")
    two = sets.filter("m = 2").groupBy("root").agg(F.sum("copies").alias("all"))
    two = sets.filter("m = 2").join(two, "root").select("c", (F.col("all") - F.col("copies")).alias("far"))

    alone = F.lit(-(1 << 60))
    more = sets.filter("m > 2")
    held = more.groupBy("root").agg(F.sum(F.greatest("n", F.lit(LEAST))).alias("held"))
    wide = stored(held.filter(F.col("held") > BLOCK_SHINGLES).select("root", F.lit(True).alias("wide")), f"{label}-wide")
    far = [two]
    if wide.isEmpty():
        more = more.withColumns({"near": alone, "close": F.lit(False)})
    else:
        ends = links.select(F.explode(F.array("u", "v")).alias("c")).groupBy("c").agg(F.count("*").alias("d"))
        middle = more.join(wide, "root").join(ends, "c").groupBy("root").agg(F.max(F.struct("d", "c", "key", "twin")).alias("x")).select("root", "x.key", "x.twin")
        middle = stored(rows_of(rows, stored(middle, f"{label}-middle")).dropDuplicates(["root"]).select("root", F.col("text").alias("middle")), f"{label}-middle")
        texts = stored(rows_of(rows, stored(more.join(wide, "root").select("key", "twin", "root", "c"), f"{label}-wide-sets")).dropDuplicates(["c"]).select("root", "c", "text"), f"{label}-wide-texts")
        near = stored(texts.join(middle, "root").select("root", "c", "text", "middle").mapInArrow(nearness, "root bigint, c bigint, near bigint"), f"{label}-near")
        more = more.join(near.select("c", "near"), "c", "left").withColumn("near", F.coalesce("near", alone)).withColumn("close", F.col("near") >= 0)
        more = stored(more, f"{label}-measured")
        # For each set, the copies in its component's sets of at least its ``near`` below 0, less its own.
        known = more.filter(F.col("near") > alone)
        at = known.groupBy("root", "near").agg(F.sum("copies").alias("copies"))
        points = at.select("root", F.col("near").alias("at"), "copies", F.lit(0).alias("asks")).unionByName(at.select("root", (-F.col("near")).alias("at"), F.lit(0).cast("long").alias("copies"), F.lit(1).alias("asks")))
        told = points.withColumn("told", F.sum("copies").over(Window.partitionBy("root").orderBy(F.desc("at"), "asks").rowsBetween(Window.unboundedPreceding, Window.currentRow)))
        told = told.filter("asks = 1").select("root", (-F.col("at")).alias("near"), "told")
        far.append(known.join(told, ["root", "near"]).select("c", (F.col("told") - F.when(F.col("close"), F.col("copies")).otherwise(0)).alias("far")))

    # Close sets are alike in size and dealt by nearness, the others by size.
    more = stored(blocks_of(more, [F.when(F.col("close"), -F.col("near")).otherwise(F.col("n")), "n", "c"]), f"{label}-blocks")
    spans = more.groupBy("root", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.min("near").alias("near"))
    a, b = (spans.select("root", *[F.col(x).alias(f"{x}{i}") for x in ("block", "low", "high", "near")]) for i in (1, 2))
    deals = a.join(b, "root").filter(f"block1 <= block2 and near1 + near2 < 0 and 100 * high1 >= {PERCENT} * low2 and 100 * high2 >= {PERCENT} * low1")
    deals = stored(deals.select("root", F.col("block1").alias("b1"), F.col("block2").alias("b2")), f"{label}-deals")
    sides = deals.withColumn("side", F.explode(F.when(F.col("b1") < F.col("b2"), F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0))))).withColumn("block", F.when(F.col("side") == 0, F.col("b1")).otherwise(F.col("b2")))
    needed = more.join(sides.select("root", "block").distinct(), ["root", "block"])
    needed = stored(needed.select("key", "twin", "root", "block", "c", "copies", "near"), f"{label}-needed")
    texts = rows_of(rows, needed).select("root", "block", "c", "copies", "near", "text")
    dealt = stored(texts, f"{label}-texts").join(sides, ["root", "block"]).select("root", "b1", "b2", "side", "c", "copies", "near", "text")
    dealt = dealt.repartition("root", "b1", "b2").sortWithinPartitions("root", "b1", "b2", "side", "c")
    far.append(dealt.mapInArrow(linked_blocks, "c bigint, far bigint"))
    out = far[0]
    for x in far[1:]:
        out = out.unionByName(x)
    return stored(out.groupBy("c").agg(F.sum("far").alias("far")), f"{label}-weights")


def similar_documents(docs: DataFrame, mask: int = FULL) -> DataFrame:
    """doc_id, n_shingles, component_id, n_links, n_copies of each row of ``docs(doc_id, text)``.

    An empty table gives no rows; a text of any length is one set of shingles, held by one
    task at a time; further columns of ``docs`` are ignored. ``mask`` is put on the names
    of sets, for tests of names that sets share.

    ``n_links``: the number of other rows that the row links with, those with an equal set
    included.
    """
    outlines, links, roots = similar_rows(docs, mask)
    return classed(outlines, link_weights(keyed(docs), outlines, links, roots), roots)


def keyed(docs: DataFrame) -> DataFrame:
    """``docs`` with ``key`` and ``twin``, which tell rows apart."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumns({"key": F.coalesce("doc_id", F.lit(NO_ID)), "twin": F.xxhash64("text")})


def similar_rows(docs: DataFrame, mask: int = FULL) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Outlines (key, twin, n, c) of all rows, links between sets, and components of sets."""
    spark = docs.sparkSession
    rows = keyed(docs)
    n_docs = rows.count()
    slots = slots_for(n_docs)
    both = stored(rows.select("key", "twin", "text").mapInArrow(outline(slots, mask), "key bigint, twin bigint, n bigint, c bigint, check bigint, block int, counts binary"), "ngram-outline")
    counts = np.zeros(slots, "<u2")
    parts = both.filter("block is not null").select("block", "counts")
    for r in parts.groupBy("block").applyInArrow(summed, "block int, counts binary").collect():
        counts[r["block"] * BLOCK : (r["block"] + 1) * BLOCK] = np.frombuffer(zlib.decompress(r["counts"]), "<u2")
    table = spark.sparkContext.broadcast(counts)
    outlines = both.filter("block is null").select("key", "twin", "n", "c", "check")
    # Of n sets about n * n / 2**65 pairs share a name: some thousand of 10**12.
    clash = [r["c"] for r in outlines.groupBy("c").agg(F.min("check").alias("x"), F.max("check").alias("y")).filter("x <> y").select("c").collect()]
    if clash:
        named = spark.createDataFrame([(c,) for c in clash], "c bigint").withColumn("shared", F.lit(True))
        outlines = outlines.join(F.broadcast(named), "c", "left").withColumn("c", F.when(F.col("shared"), F.col("check")).otherwise(F.col("c"))).drop("shared")
        outlines = stored(outlines.select("key", "twin", "n", "c", "check"), "ngram-outline")
    links, roots = similar_sets(rows, outlines, table, mask=mask, shared=frozenset(c % (1 << 64) for c in clash))
    return outlines, links, roots


def classed(outlines: DataFrame, weight: DataFrame, roots: DataFrame) -> DataFrame:
    """A row for each outline with its component."""
    sets = outlines.filter("n > 0").groupBy("c").agg(F.min("key").alias("low"), F.count("*").alias("copies"))
    rooted = sets.join(roots.select(F.col("u").alias("c"), "root"), "c", "left").withColumn("root", F.coalesce("root", "c"))
    lowest = rooted.groupBy("root").agg(F.min("low").alias("component"))
    by_set = stored(rooted.join(lowest, "root").join(weight, "c", "left").select("c", "component", "copies", F.coalesce("far", F.lit(0)).alias("far")), "ngram-sets")
    out = outlines.join(by_set, "c", "left")
    own = F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("key"))
    real = lambda c: F.when(c != NO_ID, c)
    return out.select(
        real(F.col("key")).alias("doc_id"),
        F.col("n").alias("n_shingles"),
        real(own).alias("component_id"),
        F.when(F.col("n") > 0, F.col("far") + F.col("copies") - 1).otherwise(0).cast("long").alias("n_links"),
        F.when(F.col("n") > 0, F.col("copies")).otherwise(1).cast("long").alias("n_copies"),
    )


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each component: that of its smallest ``doc_id``, then of the smallest text hash.

    Rows are told apart by ``doc_id`` and text, so one without an id stands for itself
    (after all that have one), and of equal rows one stays. Rows without words, linked with
    nothing, all stay. An empty table stays empty; all columns are kept.
    """
    outlines, _, roots = similar_rows(docs)
    order = F.struct((F.col("key") == NO_ID).alias("none"), "key", "twin")
    sets = outlines.filter("n > 0").groupBy("c").agg(F.min(order).alias("first"))
    rooted = sets.join(roots.select(F.col("u").alias("c"), "root"), "c", "left").withColumn("root", F.coalesce("root", "c"))
    best = stored(rooted.groupBy("root").agg(F.min("first").alias("best")).select("best.key", "best.twin"), "ngram-best")
    rows = outlines.filter("n > 0").groupBy("key", "twin").agg(F.count("*").alias("m"))
    rows = stored(rows.join(best.withColumn("stays", F.lit(True)), ["key", "twin"], "left").filter("stays is null or m > 1"), "ngram-others")
    k, t, v, m = (fresh_name(docs, x) for x in ("_key", "_twin", "_stays", "_times"))
    named = docs.withColumns({k: F.coalesce(docs["doc_id"].cast("long"), F.lit(NO_ID)), t: F.xxhash64(docs["text"].cast("string"))})
    others = rows.select(F.col("key").alias(k), F.col("twin").alias(t), F.coalesce("stays", F.lit(False)).alias(v), F.col("m").alias(m))
    tagged = named.join(F.broadcast(others) if rows.count() <= FEW_ROWS else others, [k, t], "left")
    alone = tagged.filter(F.col(m).isNull()).select(*docs.columns)
    if rows.filter("stays").isEmpty():
        return alone
    # Equal rows share text and id, so few columns differ; any one of them stays.
    again = tagged.filter(F.col(v)).dropDuplicates([k, t]).select(*docs.columns)
    return alone.unionByName(again)
