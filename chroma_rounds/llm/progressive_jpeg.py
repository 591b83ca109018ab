"""Progressive JPEG: coefficient storage, scan decoding, and full-resolution RGB tensors.

A payload of bytes is kept as quantised coefficients, the unit that the format stores
without loss: byte k of a 64-byte block is the coefficient at zigzag place k, by a fixed
map from bytes to values other than 0. Blocks fill the units of a 4:2:0 image, four luma
blocks and two chroma blocks each. The file is an ordinary progressive one: DC and the
highest band come by successive approximation, the other bands by spectral selection,
and restart markers cut each scan into parts that can be decoded side by side.

Decoding takes the scans of many files at once: all parts advance together, one symbol a
step, and scans add up in one array of coefficients. Pixels come by the inverse transform
as one product with an integer basis, which is exact in any order, so equal files give
equal pixels; chroma is repeated to full resolution.

The decoder reads files of three components, 2x2 luma sampling, eight bits, progressive
scans in any script, any Huffman and quantisation tables, with or without restart markers.

Nulls: a null text is empty. Every payload is padded, so the empty one has 576 bytes.
"""

from __future__ import annotations

import hashlib
import zlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import stored

UNIT = 576
ROW_UNITS = 128
RESTART = 32
BATCH_BYTES = 1_500_000
#: Bytes by how often padded European texts have them; the others follow in order.
COMMON = b" e\xffntaiorshdlucmgpbfvwy.,\n\xc3\xa9qkzxjTSAEIR"
BYTES = np.array([*COMMON, *(b for b in range(256) if b not in COMMON)], np.int64)
VALUE_OF = np.zeros(256, np.int64)
VALUE_OF[BYTES] = [(r // 2 + 1) * (1 if r % 2 == 0 else -1) for r in range(256)]
BYTE_OF = np.zeros(257, np.uint8)
BYTE_OF[VALUE_OF + 128] = np.arange(256)
#: The scan script: components, first and last place, previous and own shift.
SCRIPT = [((0, 1, 2), 0, 0, 0, 1), ((0,), 1, 5, 0, 0), ((0,), 6, 59, 0, 0), ((1,), 1, 59, 0, 0), ((2,), 1, 59, 0, 0), ((0,), 60, 63, 0, 1), ((1,), 60, 63, 0, 1), ((2,), 60, 63, 0, 1), ((0, 1, 2), 0, 0, 1, 0), ((0,), 60, 63, 1, 0), ((1,), 60, 63, 1, 0), ((2,), 60, 63, 1, 0)]


def zigzag() -> np.ndarray:
    """Row-major place of each zigzag place."""
    cells = sorted(((i, j) for i in range(8) for j in range(8)), key=lambda c: (c[0] + c[1], c[0] if (c[0] + c[1]) % 2 else c[1]))
    return np.array([i * 8 + j for i, j in cells])


def basis(bits: int) -> np.ndarray:
    """Inverse transform of a zigzag block as an integer matrix, ``bits`` of fraction."""
    u = np.arange(8)
    c = np.cos((2 * u[:, None] + 1) * u[None, :] * np.pi / 16) * np.where(u == 0, np.sqrt(0.125), 0.5)
    full = np.einsum("xu,yv->uvxy", c, c).reshape(64, 64)
    return np.rint(full[zigzag()] * (1 << bits))


BASIS_BITS = 14
BASIS = basis(BASIS_BITS)


def code_lengths(weights: dict[int, float]) -> dict[int, int]:
    """Huffman code lengths, no code being all ones."""
    heap = sorted((w, n, (s,)) for n, (s, w) in enumerate({**weights, -1: 0.0}.items()))
    depth = dict.fromkeys([*weights, -1], 0)
    count = len(heap)
    while len(heap) > 1:
        (a, _, x), (b, _, y), *heap = heap
        for s in x + y:
            depth[s] += 1
        heap = sorted([*heap, (a + b, count, x + y)])
        count += 1
    longest = max(depth.values())
    if longest > 16:
        return code_lengths({s: w + sum(weights.values()) / 1000 for s, w in weights.items()})
    return {s: d for s, d in depth.items() if s >= 0}  # the dummy's place, the last of the longest, is all ones


def table(weights: dict[int, float]) -> tuple[bytes, bytes]:
    """Counts by length and symbols in order."""
    depth = code_lengths(weights)
    order = sorted(depth, key=lambda s: (depth[s], s))
    return bytes(sum(d == n for d in depth.values()) for n in range(1, 17)), bytes(order)


def codes(counts: bytes, symbols: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Code and length by symbol."""
    code, size, at, now = np.zeros(256, np.int64), np.zeros(256, np.int64), 0, 0
    for n in range(1, 17):
        for _ in range(counts[n - 1]):
            code[symbols[at]], size[symbols[at]] = now, n
            now, at = now + 1, at + 1
        now <<= 1
    return code, size


HARD = 1 << 9


def lookup(counts: bytes, symbols: bytes) -> np.ndarray:
    """By the next 16 bits: bits used, the run << 5, and the value + 32768 << 10 of the symbol with its extra bits.

    Where a symbol has no value, or more bits than 16, ``HARD`` is set instead: bits of
    the code alone, and the symbol << 10.
    """
    out, at, now = np.full(65536, HARD, np.int64), 0, 0
    for n in range(1, 17):
        for _ in range(counts[n - 1]):
            symbol = symbols[at]
            size, run = symbol & 15, symbol >> 4
            own = np.arange(now << (16 - n), (now + 1) << (16 - n))
            if size and n + size <= 16:
                extra = (own >> (16 - n - size)) & ((1 << size) - 1)
                out[own] = (n + size) | run << 5 | (extended(extra, size) + 32768) << 10
            else:
                out[own] = n | HARD | symbol << 10
            now, at = now + 1, at + 1
        now <<= 1
    return out


def extended(raw: np.ndarray, size) -> np.ndarray:
    return np.where((size > 0) & (raw < (1 << np.maximum(size - 1, 0))), raw - (1 << size) + 1, raw)


SHARE = {1: 0.27, 2: 0.25, 3: 0.26, 4: 0.1, 5: 0.05, 6: 0.04, 7: 0.03, 8: 0.001}
DC = table({s: w for s, w in zip(range(12), [0.05, 0.1, 0.15, 0.2, 0.2, 0.15, 0.1, 0.03, 0.01, 0.005, 1e-4, 1e-5], strict=True)})
AC = [
    table({0: 0.01, **SHARE}),
    table({0: 0.05, **{r << 4 | s: w * 0.3**r for r in range(4) for s, w in SHARE.items() if s < 8}}),
    table({0: 0.5, **{r << 4 | 1: 0.4 * 0.5**r for r in range(4)}}),
]


def ac_table(lo: int, high: int) -> int:
    return 2 if high else 1 if lo >= 60 else 0


def segment(marker: int, body: bytes) -> bytes:
    return bytes([0xFF, marker]) + (len(body) + 2).to_bytes(2, "big") + body


def scan_header(parts: tuple, lo: int, hi: int, high: int, low: int) -> bytes:
    ids = b"".join(bytes([c + 1, 0 if lo == 0 else ac_table(lo, high)]) for c in parts)
    return segment(0xDA, bytes([len(parts)]) + ids + bytes([lo, hi, high << 4 | low]))


#: What precedes the frame header, and what follows it up to the first scan.
BEFORE = b"\xff\xd8" + segment(0xDB, b"\x00" + bytes([1]) * 64)
AFTER = segment(0xC4, b"\x00" + DC[0] + DC[1] + b"".join(bytes([0x10 + i]) + t[0] + t[1] for i, t in enumerate(AC))) + segment(0xDD, RESTART.to_bytes(2, "big"))
HEADERS = [scan_header(*s) for s in SCRIPT]


def layout(units: int) -> tuple[int, int]:
    """Units by row and rows of an image of at least ``units`` units."""
    w = min(units, ROW_UNITS)
    return w, -(-units // w)


def luma_order(w: int, h: int) -> np.ndarray:
    """Places in unit order, six blocks a unit, of the luma blocks in raster order."""
    row, col = np.divmod(np.arange(4 * w * h), 2 * w)
    return 6 * ((row // 2) * w + col // 2) + 2 * (row % 2) + col % 2


ORDERS: dict[tuple[int, int], list[np.ndarray]] = {}


def block_orders(w: int, h: int) -> list[np.ndarray]:
    """By component, the places in unit order of its blocks in raster order."""
    if (w, h) not in ORDERS:
        if len(ORDERS) > 500:
            ORDERS.clear()
        ORDERS[w, h] = [luma_order(w, h), 6 * np.arange(w * h) + 4, 6 * np.arange(w * h) + 5]
    return ORDERS[w, h]


SIZE_OF = np.array([abs(v).bit_length() for v in range(-2048, 2048)])


def magnitude_bits(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Size category and the extra bits of each value."""
    size = SIZE_OF[v + 2048]
    return size, v + ((1 << size) - 1) * (v < 0)


def packed(value: np.ndarray, size: np.ndarray, lane: np.ndarray, lanes: int) -> tuple[np.ndarray, np.ndarray]:
    """Bits of each lane filled up with ones to whole bytes and stuffed: all bytes, and where lanes start (and end)."""
    bits = np.bincount(lane, size, lanes).astype(np.int64)
    room = (bits + 7) // 8
    first = np.cumsum(room) - room
    ends = np.cumsum(size)
    lane_bits = np.cumsum(bits) - bits
    at = ends - size - lane_bits[lane] + 8 * first[lane]
    total = int(room.sum())
    words = np.zeros(total // 8 + 2, np.uint64)
    keep = size > 0
    value, size, at = value[keep].astype(np.uint64), size[keep], at[keep]
    word, shift = at >> 6, 64 - (at & 63) - size
    over = shift < 0
    top = np.where(over, value >> np.where(over, -shift, 0).astype(np.uint64), value << np.where(over, 0, shift).astype(np.uint64))
    if len(word):
        head = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
        words[word[head]] = np.bitwise_or.reduceat(top, head)
        words[word[over] + 1] |= value[over] << (64 + shift[over]).astype(np.uint64)
    raw = words.byteswap().view(np.uint8)[:total]
    spare = 8 * room - bits
    raw[(first + room - 1)[room > 0]] |= ((1 << spare) - 1)[room > 0].astype(np.uint8)
    full = raw == 255
    moved = np.cumsum(full) - full
    out = np.zeros(total + int(full.sum()), np.uint8)
    out[np.arange(total) + moved] = raw
    before = np.append(0, np.cumsum(full))
    edges = np.append(first, total)
    return out, edges + before[edges]


def coded_scan(v: np.ndarray, lane: np.ndarray, lo: int, high: int, low: int, lanes: int) -> tuple[np.ndarray, np.ndarray]:
    """An AC scan of blocks ``v`` (their band only) in lanes."""
    code, length = codes(*AC[ac_table(lo, high)])
    n, width = v.shape
    block, place = np.arange(n)[:, None], np.arange(width)[None, :]
    if not high:
        w = np.sign(v) * (np.abs(v) >> low)
        row, col = np.nonzero(w)
        x = w[row, col]
        head = np.append(True, row[1:] != row[:-1]) if len(row) else np.zeros(0, bool)
        run = col - np.where(head, -1, np.append(0, col[:-1])) - 1
        size, extra = magnitude_bits(x)
        symbol = (run << 4 | size).astype(np.int64)
        last = np.full(n, -1)
        last[row] = col
        end = np.flatnonzero(last < width - 1)
        if run.size and (run.max() > 15 or (length[symbol] == 0).any()):
            raise ValueError("the payload's tables have no code for this run")
        value = np.append(code[symbol] << size | extra, np.full(len(end), code[0]))
        bits = np.append(length[symbol] + size, np.full(len(end), length[0]))
        key = np.append(row * 64 + col, end * 64 + 63)
        owner = np.append(row, end)
    else:
        size_now = np.abs(v)
        fresh, seen, zero = size_now == 1, size_now > 1, size_now == 0
        group = np.cumsum(fresh, 1) - fresh
        zeros = np.cumsum(zero, 1)
        row, col = np.nonzero(fresh)
        zeros_at = zeros[row, col]
        head = np.append(True, row[1:] != row[:-1]) if len(row) else np.zeros(0, bool)
        run = zeros_at - np.where(head, 0, np.append(0, zeros_at[:-1]))
        symbol = run << 4 | 1
        after = np.where(fresh.any(1), width - 1 - np.argmax(fresh[:, ::-1], 1), -1)
        end = np.flatnonzero(after < width - 1)
        fix_row, fix_col = np.nonzero(seen)
        value = np.concatenate([code[symbol] << 1 | (v[row, col] > 0), np.full(len(end), code[0]), size_now[fix_row, fix_col] & 1])
        bits = np.concatenate([length[symbol] + 1, np.full(len(end), length[0]), np.ones(len(fix_row), np.int64)])
        groups = np.concatenate([group[row, col], fresh.sum(1)[end], group[fix_row, fix_col]])
        owner = np.concatenate([row, end, fix_row])
        key = (owner * 16 + groups) * 128 + np.concatenate([np.zeros(len(row) + len(end), np.int64), 1 + fix_col])
    order = np.argsort(key, kind="stable")
    del block, place
    return packed(value[order], bits[order], lane[owner[order]], lanes)


def encode_images(blocks: np.ndarray, counts: np.ndarray) -> list[bytes]:
    """Progressive files of images whose blocks, 64 zigzag coefficients each, follow each other, ``counts`` by image."""
    units = -(-counts // 6)
    shapes = [layout(int(u)) for u in units]
    cells = np.array([w * h for w, h in shapes], np.int64)
    starts = np.cumsum(6 * cells) - 6 * cells
    full = np.zeros((int(6 * cells.sum()), 64), np.int64)
    source = np.repeat(starts - (np.cumsum(counts) - counts), counts) + np.arange(len(blocks))
    full[source] = blocks
    places = [np.concatenate([block_orders(*s)[c] + at for s, at in zip(shapes, starts, strict=True)]) for c in range(3)]
    pieces: list[list] = []
    for parts, lo, hi, high, low in SCRIPT:
        if lo == 0:
            size = 6 * cells
            per = RESTART * 6
            order = np.arange(len(full))
        else:
            size = (4, 1, 1)[parts[0]] * cells
            per = RESTART
            order = places[parts[0]]
        lanes_by = -(-size // per)
        lane_first = np.cumsum(lanes_by) - lanes_by
        within = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        lane = np.repeat(lane_first, size) + within // per
        lanes = int(lanes_by.sum())
        if lo == 0 and not high:
            dc = full[:, 0] >> low
            part = np.arange(len(dc)) % 6
            diff = np.empty_like(dc)
            opening = within % per
            diff[:] = dc
            luma = part < 4
            prev = np.where(part == 0, 3, 1)  # the luma block before is three places back over the two chroma blocks
            back = np.where(luma, prev, 6)
            ok = np.where(luma, opening > 0, opening >= 6)
            at = np.flatnonzero(ok)
            diff[at] = dc[at] - dc[at - back[at]]
            bits, extra = magnitude_bits(diff)
            code, length = codes(*DC)
            body, edges = packed(code[bits] << bits | extra, length[bits] + bits, lane, lanes)
        elif lo == 0:
            body, edges = packed(full[:, 0] & 1, np.ones(len(full), np.int64), lane, lanes)
        else:
            body, edges = coded_scan(full[order, lo : hi + 1], lane, lo, high, low, lanes)
        raw, edge = body.tobytes(), edges.tolist()
        pieces.append([raw, edge, lane_first.tolist(), lanes_by.tolist()])
    out = []
    for k, (w, h) in enumerate(shapes):
        frame = b"\x08" + (16 * h).to_bytes(2, "big") + (16 * w).to_bytes(2, "big") + b"\x03\x01\x22\x00\x02\x11\x00\x03\x11\x00"
        body = [BEFORE, segment(0xC2, frame), AFTER]
        for head, (raw, edge, first, many) in zip(HEADERS, pieces, strict=True):
            body.append(head)
            a, n = first[k], many[k]
            for j in range(n):
                body.append(raw[edge[a + j] : edge[a + j + 1]])
                if j + 1 < n:
                    body.append(bytes([0xFF, 0xD0 + j % 8]))
        body.append(b"\xff\xd9")
        out.append(b"".join(body))
    return out


def parse(raw: bytes, markers: list, at: int, tables: dict, known: list) -> dict:
    """Headers of one file that starts at ``at`` of the buffer that ``markers`` are from; scans with where their data are."""
    pos, out = 2, {"scans": [], "restart": 0, "quant": np.ones(64)}
    dc, ac = {}, {}
    while True:
        kind = raw[pos + 1]
        if kind == 0xD9:
            return out
        size = int.from_bytes(raw[pos + 2 : pos + 4], "big")
        body = raw[pos + 4 : pos + 2 + size]
        pos += 2 + size
        if kind == 0xC2:
            if body[0] != 8 or body[5] != 3 or bytes(body[i] for i in (7, 10, 13)) != b"\x22\x11\x11":
                raise ValueError("only 4:2:0 images of eight bits are read")
            out["h"], out["w"] = int.from_bytes(body[1:3], "big"), int.from_bytes(body[3:5], "big")
            out["ids"] = [body[6], body[9], body[12]]
        elif kind == 0xC4:
            while body:
                n = sum(body[1:17])
                key = body[1 : 17 + n]
                if key not in tables:
                    tables[key] = len(known)
                    known.append(lookup(key[:16], key[16:]))
                (ac if body[0] >> 4 else dc)[body[0] & 15] = tables[key]
                body = body[17 + n :]
        elif kind == 0xDB:
            out["quant"] = np.frombuffer(body[1:65], np.uint8).astype(np.float64)
        elif kind == 0xDD:
            out["restart"] = int.from_bytes(body, "big")
        elif kind == 0xDA:
            n = body[0]
            parts = [out["ids"].index(body[1 + 2 * i]) for i in range(n)]
            choice = body[2]
            lo, hi, step = body[1 + 2 * n :]
            end = markers[bisect_left(markers, at + pos)]
            out["scans"].append((tuple(parts), lo, hi, step >> 4, step & 15, dc.get(choice >> 4, 0) if lo == 0 else ac[choice & 15], at + pos, end))
            pos = end - at


class Bits:
    """Reads up to 32 bits at any place of a buffer."""

    def __init__(self, buf: np.ndarray):
        padded = np.concatenate([buf, np.full(8, 255, np.uint8)]).astype(np.uint64)
        self.words = np.zeros(len(buf) + 1, np.uint64)
        for j in range(6):
            self.words |= padded[j : j + len(self.words)] << np.uint64(40 - 8 * j)

    def peek(self, at: np.ndarray) -> np.ndarray:
        """The next 32 bits."""
        return (self.words[at >> 3] >> (16 - (at & 7)).astype(np.uint64)) & np.uint64(0xFFFFFFFF)


def decode_dc(bits: Bits, known: np.ndarray, lanes: dict, coef: np.ndarray) -> None:
    """First DC scans: lanes advance block by block through units of six."""
    at, block, left, kind, low = (lanes[k].copy() for k in ("at", "block", "blocks", "table", "low"))
    pred = np.zeros((len(at), 3), np.int64)
    t = 0
    live = np.arange(len(at))
    while len(live := live[left[live] > t]):
        c = max(0, t % 6 - 3)
        now = bits.peek(at[live]).astype(np.int64)
        hit = known[kind[live], now >> 16]
        used, value = hit & 31, (hit >> 10) - 32768
        if len(hard := np.flatnonzero(hit & HARD)):
            size = hit[hard] >> 10
            value[hard] = extended((now[hard] >> (32 - used[hard] - size)) & ((1 << size) - 1), size)
            used[hard] += size
        pred[live, c] += value
        coef[block[live] + t, 0] = pred[live, c] << low[live]
        at[live] += used
        t += 1


def decode_ac(bits: Bits, known: np.ndarray, lanes: dict, coef: np.ndarray) -> None:
    """First AC scans: one symbol a step in all lanes."""
    flat, lut = coef.reshape(-1), known.reshape(-1)
    at, seq, stop, low, lo, hi, order = (lanes[k].copy() for k in ("at", "seq", "stop", "low", "lo", "hi", "order"))
    kind = lanes["table"] << 16
    base = order[seq] * 64
    k = lo.copy()
    while len(at):
        now = bits.peek(at)
        hit = lut[kind + (now >> np.uint64(16)).astype(np.int64)]
        at += hit & 31
        hard = np.flatnonzero(hit & HARD)
        if len(hard):
            easy = np.flatnonzero(hit & HARD == 0)
            k[easy] += (hit[easy] >> 5) & 15
            flat[base[easy] + k[easy]] = ((hit[easy] >> 10) - 32768) << low[easy]
            k[easy] += 1
            h, n = hit[hard], now[hard].astype(np.int64)
            symbol, used = (h >> 10) & 255, h & 31
            size, run = symbol & 15, symbol >> 4
            width = np.where(size > 0, size, np.where(run < 15, run, 0))
            extra = (n >> (32 - used - width)) & ((1 << width) - 1)
            at[hard] += width
            long, ended = size > 0, (size == 0) & (run < 15)
            k[hard] += run
            p = hard[long]
            flat[base[p] + k[p]] = extended(extra[long], size[long]) << low[p]
            k[hard] += 1
            e = hard[ended]
            seq[e] += (1 << run[ended]) + extra[ended] - 1
            k[e] = 64
        else:
            k += (hit >> 5) & 15
            flat[base + k] = ((hit >> 10) - 32768) << low
            k += 1
        done = np.flatnonzero(k > hi)
        if len(done):
            seq[done] += 1
            k[done] = lo[done]
            live = seq < stop
            if not live.all():
                at, seq, stop, kind, low, lo, hi, k, base = (x[live] for x in (at, seq, stop, kind, low, lo, hi, k, base))
                base = order[seq] * 64
            else:
                base[done] = order[seq[done]] * 64


def refine_ac(bits: Bits, known: np.ndarray, lanes: dict, coef: np.ndarray) -> None:
    """Later AC scans: one coefficient a step in all lanes; a lane without a run reads a symbol first."""
    flat = coef.reshape(-1)
    at, seq, stop, kind, low, lo, hi, order = (lanes[k].copy() for k in ("at", "seq", "stop", "table", "low", "lo", "hi", "order"))
    k, run, ends, fresh = lo.copy(), np.full(len(at), -1), np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    while len(at):
        need = np.flatnonzero((run < 0) & (ends == 0))
        if len(need):
            now = bits.peek(at[need]).astype(np.int64)
            hit = known[kind[need], now >> 16]
            used, hard = hit & 31, (hit & HARD) > 0
            symbol = np.where(hard, hit >> 10, 1)
            size, r = symbol & 15, np.where(hard, (symbol >> 4) & 15, (hit >> 5) & 15)
            width = np.where(hard, np.where(size > 0, 1, np.where(r < 15, r, 0)), 0)
            extra = (now >> (32 - used - width)) & ((1 << width) - 1)
            at[need] += used + width
            sign = np.where(hard, np.where(extra > 0, 1, -1), np.sign((hit >> 10) - 32768))
            fresh[need] = np.where(size > 0, sign, 0)
            block_end = (size == 0) & (r < 15)
            ends[need] = np.where(block_end, (1 << np.where(block_end, r, 0)) + extra, 0)
            run[need] = np.where(block_end, -1, r)
        place = order[seq] * 64 + k
        old = flat[place]
        one = 1 << low
        known_one = old != 0
        bit = (bits.peek(at) >> np.uint64(31)).astype(np.int64)
        grow = np.where(old > 0, one, -one) * bit * (np.abs(old) & one == 0)
        at += known_one
        land = ~known_one & (run == 0)
        flat[place] = np.where(known_one, old + grow, np.where(land, fresh * one, old))
        run = np.where(known_one, run, np.maximum(run - 1, -1))
        k += 1
        done = k > hi
        if done.any():
            seq += done
            k = np.where(done, lo, k)
            ends = np.where(done & (ends > 0), ends - 1, ends)
            run = np.where(done, -1, run)
            live = seq < stop
            if not live.all():
                at, seq, stop, kind, low, lo, hi, k, run, ends, fresh = (x[live] for x in (at, seq, stop, kind, low, lo, hi, k, run, ends, fresh))


def decode_images(files: list[bytes]) -> tuple[np.ndarray, list[dict]]:
    """Quantised coefficients of all files, blocks in unit order; by file, its headers, ``first`` block and number of units."""
    buf = np.frombuffer(b"".join(files), np.uint8)
    ff = np.flatnonzero(buf[:-1] == 255)
    after = buf[ff + 1]
    stuffed = ff[after == 0] + 1
    restarts = ff[(after & 0xF8) == 0xD0].tolist()
    markers = ff[(after != 0) & ((after & 0xF8) != 0xD0) & (after != 255)].tolist()
    keep = np.ones(len(buf), bool)
    keep[stuffed] = False
    moved = np.append(0, np.cumsum(keep))
    bits = Bits(buf[keep])
    tables: dict = {}
    known: list = []
    infos, at, blocks, places, seen = [], 0, 0, [], 0
    rows: dict[int, list[tuple]] = {}
    for raw in files:
        info = parse(raw, markers, at, tables, known)
        w, h = -(-info["w"] // 16), -(-info["h"] // 16)
        info |= {"first": blocks, "units": w * h, "cols": w}
        base = []
        for own in block_orders(w, h):
            base.append(seen)
            places.append(own + blocks)
            seen += len(own)
        for number, (parts, lo, hi, high, low, kind, a, b) in enumerate(info["scans"]):
            joint = len(parts) == 3
            size = 6 * w * h if joint else (4, 1, 1)[parts[0]] * w * h
            per = (info["restart"] * (6 if joint else 1)) or size
            begins = [a, *(x + 2 for x in restarts[bisect_left(restarts, a) : bisect_left(restarts, b)])] if size > per else [a]
            lane, start = rows.setdefault(number, []), 0 if joint else base[parts[0]]
            for j, p in enumerate(begins):
                first = j * per
                last = min(size, first + per)
                lane.append((p, start + first, start + last, blocks + first, last - first, kind, low, lo, hi, high))
        blocks += 6 * w * h
        at += len(raw)
        infos.append(info)
    coef = np.zeros((blocks, 64), np.int64)
    order = np.concatenate(places) if places else np.zeros(0, np.int64)
    lut = np.stack(known) if known else np.zeros((1, 65536), np.int64)

    def run(group: list[list]) -> None:
        all_lanes = np.array([x for g in group for x in g], np.int64).T
        joined = dict(zip(("at", "seq", "stop", "block", "blocks", "table", "low", "lo", "hi", "high"), all_lanes, strict=True))
        joined["at"] = moved[joined["at"]] * 8
        kinds = (joined["lo"] > 0) * 2 + (joined["high"] > 0)
        for kind, work in ((0, decode_dc), (2, decode_ac), (3, refine_ac)):
            pick = kinds == kind
            if pick.any():
                work(bits, lut, {**{x: v[pick] for x, v in joined.items()}, "order": order}, coef)
        pick = np.flatnonzero(kinds == 1)
        if len(pick):
            many = joined["blocks"][pick]
            within = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
            bit = (bits.peek(np.repeat(joined["at"][pick], many) + within) >> np.uint64(31)).astype(np.int64)
            coef[np.repeat(joined["block"][pick], many) + within, 0] |= bit << np.repeat(joined["low"][pick], many)

    # Scans that refine nothing meet different coefficients, so they may run together; each later one after those before it.
    batch: list[list] = []
    for number in sorted(rows):
        later = any(x[-1] for x in rows[number])
        if batch and later and not all(x[-1] for g in batch for x in g):
            run(batch)
            batch = []
        batch.append(rows[number])
    if batch:
        run(batch)
    return coef, infos


def planes(coef: np.ndarray, quant) -> list[np.ndarray]:
    """Red, green and blue of units of six blocks at full resolution: (units, 16, 16), unsigned bytes."""
    n = len(coef) // 6
    samples = (coef * quant).astype(np.float64) @ BASIS
    samples = np.clip((samples.astype(np.int64) >> BASIS_BITS) + 128, 0, 255).astype(np.int32).reshape(n, 6, 8, 8)
    luma = (samples[:, :4].reshape(n, 2, 2, 8, 8).transpose(0, 1, 3, 2, 4).reshape(n, 16, 16) << 16) + 32768
    blue, red = samples[:, 4] - 128, samples[:, 5] - 128
    full = lambda x: x.repeat(2, 1).repeat(2, 2)
    parts = (full(91881 * red), full(-22554 * blue - 46802 * red), full(116130 * blue))
    return [np.clip((luma + x) >> 16, 0, 255).astype(np.uint8) for x in parts]


def tensor(rgb: list[np.ndarray], cols: int) -> np.ndarray:
    """Units of one image as (height, width, 3)."""
    return np.stack(rgb, -1).reshape(-1, cols, 16, 16, 3).transpose(0, 2, 1, 3, 4).reshape(-1, 16 * cols, 3)


def tensors(coef: np.ndarray, infos: list[dict]) -> Iterator[np.ndarray]:
    """The (height, width, 3) tensor of each image of ``decode_images``."""
    for i in infos:
        rgb = tensor(planes(coef[i["first"] : i["first"] + 6 * i["units"]], i["quant"]), i["cols"])
        yield np.ascontiguousarray(rgb[: i["h"], : i["w"]])


def payload_of(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw + b"\xff" * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw))


def gathered(sizes: list[int]) -> Iterator[tuple[int, int]]:
    """Row ranges of limited total size."""
    first = total = 0
    for k, n in enumerate(sizes):
        if k > first and total + n > BATCH_BYTES:
            yield first, k
            first, total = k, 0
        total += n
    if sizes:
        yield first, len(sizes)


def encode_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column("text").to_pylist()
        for a, b in gathered([len(t or "") + UNIT for t in texts]):
            own = [payload_of(t) for t in texts[a:b]]
            blocks = VALUE_OF[np.frombuffer(b"".join(p for _, p in own), np.uint8)].reshape(-1, 64)
            media = encode_images(blocks, np.array([len(p) // 64 for _, p in own], np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(a, b - a), pa.array([n for n, _ in own], pa.int64()), pa.array([len(p) for _, p in own], pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "payload_bytes", "media"])


def encode_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, payload_bytes, media of each row of ``docs(doc_id, text)``."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(encode_rows, "doc_id bigint, n_bytes bigint, payload_bytes bigint, media binary")


def digest_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        files, sizes = batch.column("media").to_pylist(), batch.column("payload_bytes").to_pylist()
        for a, b in gathered([len(f) for f in files]):
            coef, infos = decode_images(files[a:b])
            raw = BYTE_OF[(coef + 128).clip(0, 256)].tobytes()
            sha, crc, feats, pixels = [], [], [], []
            for rgb, info, n in zip(tensors(coef, infos), infos, sizes[a:b], strict=True):
                payload = raw[64 * info["first"] : 64 * info["first"] + n]
                sha.append(hashlib.sha256(payload).hexdigest())
                crc.append(zlib.crc32(payload[-32:]))
                flat = rgb.reshape(-1, 3).astype(np.int64)
                sums, squares = flat.sum(0), np.einsum("ij,ij->j", flat, flat)
                feats.append(f"{rgb.shape[1]}x{rgb.shape[0]};sum=" + ",".join(map(str, sums)) + ";sq=" + ",".join(map(str, squares)))
                pixels.append(hashlib.sha256(rgb).hexdigest())
            own = files[a:b]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c).slice(a, b - a) for c in ("doc_id", "n_bytes", "payload_bytes")), pa.array(sha), pa.array(crc, pa.int64()), pa.array([len(f) for f in own], pa.int64()), pa.array([hashlib.sha256(f).hexdigest() for f in own]), pa.array(feats), pa.array(pixels)],
                names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "rgb_sha256"],
            )


DIGEST = "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, rgb_sha256 string"


def media_digest(docs: DataFrame) -> DataFrame:
    """Encodes, stores, reads back and decodes: a row of digests for each row of ``docs``, with sums and the hash of its RGB tensor."""
    return stored(encode_media(docs), "media").mapInArrow(digest_rows, DIGEST)


def tensor_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        files = batch.column("media").to_pylist()
        for a, b in gathered([len(f) for f in files]):
            coef, infos = decode_images(files[a:b])
            images = list(tensors(coef, infos))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(a, b - a), pa.array([x.shape[0] for x in images], pa.int32()), pa.array([x.shape[1] for x in images], pa.int32()), pa.array([x.tobytes() for x in images], pa.binary())], names=["doc_id", "height", "width", "rgb"])


def media_tensors(media: DataFrame) -> DataFrame:
    """doc_id, height, width, rgb (row-major bytes, three a pixel) of each row of ``media(doc_id, media)``."""
    return media.select("doc_id", "media").mapInArrow(tensor_rows, "doc_id bigint, height int, width int, rgb binary")
