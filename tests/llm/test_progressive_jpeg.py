import hashlib
import random
import zlib

import numpy as np
import pytest

from chroma_rounds.llm import progressive_jpeg as pj
from tests.llm.helpers import SCHEMA, frame, odd_frame, odd_texts


class Reader:
    """Bit by bit."""

    def __init__(self, data):
        self.bits = "".join(f"{b:08b}" for b in data)
        self.at = 0

    def take(self, n):
        out = int(self.bits[self.at : self.at + n] or "0", 2)
        self.at += n
        return out

    def symbol(self, table):
        code = n = 0
        while True:
            code, n = code << 1 | self.take(1), n + 1
            if (n, code) in table:
                return table[n, code]

    def value(self, size):
        v = self.take(size)
        return v if not size or v >> (size - 1) else v - (1 << size) + 1


def plain_decode(raw):
    """Coefficients by component and block, one scan after the other, by the standard's rules."""
    pos, dc, ac, restart = 2, {}, {}, 0
    while True:
        kind, size = raw[pos + 1], int.from_bytes(raw[pos + 2 : pos + 4], "big")
        if kind == 0xD9:
            return [grid[c] for c in range(3)], w, h
        body, pos = raw[pos + 4 : pos + 2 + size], pos + 2 + size
        if kind == 0xC2:
            h, w = -(-int.from_bytes(body[1:3], "big") // 16), -(-int.from_bytes(body[3:5], "big") // 16)
            grid = [np.zeros((2 * h, 2 * w, 64), int), np.zeros((h, w, 64), int), np.zeros((h, w, 64), int)]
        elif kind == 0xDD:
            restart = int.from_bytes(body, "big")
        elif kind == 0xC4:
            while body:
                table, code, at = {}, 0, 17
                for n in range(1, 17):
                    for _ in range(body[n]):
                        table[n, code] = body[at]
                        code, at = code + 1, at + 1
                    code <<= 1
                (ac if body[0] >> 4 else dc)[body[0] & 15] = table
                body = body[at:]
        elif kind == 0xDA:
            parts = [body[1 + 2 * i] - 1 for i in range(body[0])]
            lo, hi, high, low = body[-3], body[-2], body[-1] >> 4, body[-1] & 15
            end = pos
            while not (raw[end] == 0xFF and raw[end + 1] not in (0, *range(0xD0, 0xD8))):
                end += 1
            data, pieces, i = raw[pos:end], [b""], 0
            while i < len(data):
                if data[i] == 0xFF:
                    if data[i + 1] == 0:
                        pieces[-1] += b"\xff"
                    else:
                        pieces.append(b"")
                    i += 2
                else:
                    pieces[-1] += data[i : i + 1]
                    i += 1
            pos = end
            if len(parts) == 3:
                order = [[(0, 2 * y + j, 2 * x + i) for j in (0, 1) for i in (0, 1)] + [(1, y, x), (2, y, x)] for y in range(h) for x in range(w)]
            else:
                c = parts[0]
                order = [[(c, y, x)] for y in range(grid[c].shape[0]) for x in range(grid[c].shape[1])]
            for n, piece in enumerate(pieces):
                bits, pred, run = Reader(piece), [0, 0, 0], 0
                for unit in order[n * restart : (n + 1) * restart] if restart else order:
                    for c, y, x in unit:
                        block = grid[c][y, x]
                        if lo == 0 and not high:
                            pred[c] += bits.value(bits.symbol(dc[0]))
                            block[0] = pred[c] << low
                        elif lo == 0:
                            block[0] |= bits.take(1) << low
                        else:
                            k, table = lo, ac[body[2] & 15]
                            while k <= hi:
                                if run:
                                    s, r, run = 0, 64, run - 1
                                else:
                                    r, s = divmod(bits.symbol(table), 16)
                                    if s == 0 and r < 15:
                                        run, r = (1 << r) + bits.take(r) - 1, 64
                                fresh = bits.value(s) if s else 0
                                while k <= hi:
                                    if high and block[k]:
                                        if bits.take(1) and not abs(block[k]) >> low & 1:
                                            block[k] += (1 if block[k] > 0 else -1) << low
                                    elif r == 0:
                                        block[k] = fresh << low if fresh >= 0 else -(-fresh << low)
                                        k += 1
                                        break
                                    else:
                                        r -= 1
                                    k += 1
                                if r >= 48:
                                    break


def made(texts):
    own = [pj.payload_of(t) for t in texts]
    blocks = pj.VALUE_OF[np.frombuffer(b"".join(p for _, p in own), np.uint8)].reshape(-1, 64)
    return [p for _, p in own], pj.encode_images(blocks, np.array([len(p) // 64 for _, p in own]))


def test_files_decode_alike_by_the_plain_rules():
    rng = random.Random(1)
    texts = ["", "plain words and some more " * 90, "".join(chr(rng.randint(1, 0x7FF)) for _ in range(900)), "\x00\xff" * 20]
    _, files = made(texts)
    coef, infos = pj.decode_images(files)
    for raw, info in zip(files, infos, strict=True):
        want, w, h = plain_decode(raw)
        own = coef[info["first"] : info["first"] + 6 * info["units"]]
        for c, places in enumerate(pj.block_orders(w, h)):
            assert (own[places] == want[c].reshape(-1, 64)).all()


def test_inverse_transform_and_chroma():
    rng = np.random.default_rng(0)
    coef = rng.integers(-20, 20, (6, 64))
    u = np.arange(8)
    c = np.cos((2 * u[:, None] + 1) * u * np.pi / 16) * np.where(u, 0.5, np.sqrt(0.125))
    flat = np.zeros((6, 64))
    flat[:, pj.zigzag()] = coef
    own = np.clip(np.floor(c @ flat.reshape(6, 8, 8) @ c.T + 128), 0, 255)
    luma = np.block([[own[0], own[1]], [own[2], own[3]]])
    cb, cr = (np.kron(own[k], np.ones((2, 2))) - 128 for k in (4, 5))
    want = np.stack([luma + 1.402 * cr, luma - 0.344136 * cb - 0.714136 * cr, luma + 1.772 * cb], -1).clip(0, 255)
    got = pj.tensor(pj.planes(coef, 1.0), 1)
    assert got.shape == (16, 16, 3) and np.abs(got - want).max() <= 4 and np.abs(got - want).mean() < 0.6
    assert pj.zigzag()[:6].tolist() == [0, 1, 8, 16, 9, 2]


@pytest.mark.parametrize("size", [0, 1, 575, 576, 577, 20000, 200000])
def test_payload_round_trip(size):
    rng = random.Random(size)
    texts = ["".join(rng.choice("ab é\n\U0001f600z") for _ in range(size))]
    payloads, files = made(texts)
    coef, infos = pj.decode_images(files)
    assert pj.BYTE_OF[coef + 128].tobytes()[: len(payloads[0])] == payloads[0]
    assert infos[0]["restart"] == pj.RESTART


def test_digest_and_tensors(spark):
    texts = odd_texts()
    got = {r["doc_id"]: r for r in pj.media_digest(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        n, p = pj.payload_of(t)
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (n, len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
    assert tuple(got[4])[1:] == tuple(got[5])[1:] and tuple(got[0])[1:] == tuple(got[1])[1:]
    media = pj.encode_media(frame(spark, texts))
    for r in pj.media_tensors(media).collect():
        rgb = np.frombuffer(r["rgb"], np.uint8).reshape(r["height"], r["width"], 3)
        assert got[r["doc_id"]]["feature"].split(";")[1] == "sum=" + ",".join(map(str, rgb.sum((0, 1), dtype=np.int64)))


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    assert pj.media_digest(docs).count() == docs.count()
    assert pj.media_digest(spark.createDataFrame([], SCHEMA)).count() == 0


def test_the_digest_is_read_from_the_tensors(spark):
    docs = frame(spark, [None, "a few words", "more words " * 300, "é" * 5_000])
    rows = {r["doc_id"]: r for r in pj.media_digest(docs).collect()}
    for t in pj.media_tensors(pj.encode_media(docs)).collect():
        rgb = np.frombuffer(t["rgb"], np.uint8).reshape(t["height"], t["width"], 3).astype(np.int64)
        row = rows[t["doc_id"]]
        assert row["rgb_sha256"] == hashlib.sha256(t["rgb"]).hexdigest()
        assert row["feature"] == f"{t['width']}x{t['height']};sum={','.join(map(str, rgb.sum((0, 1))))};sq={','.join(map(str, (rgb * rgb).sum((0, 1))))}"
