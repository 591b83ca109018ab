"""Token ids in bit-plane shuffled segments.

A segment holds the ids of whole documents in ascending ``doc_id`` order. Its ids are
cut into blocks of a fixed number of ids; a block is transposed into bit (or byte)
planes, each plane is compressed by zstandard by itself, and the segment keeps an
index of plane sizes by block, so that any block can be read alone. Segments are rows
that Spark's Parquet writer commits, so a lost executor costs only its own tasks.

Texts go through a table of pieces where the tokenizer's own file shows that blanks part
its tokens, and whole to the tokenizer where it doesn't.

Nulls: a null text is empty and gives the end id alone; a null ``doc_id`` sorts first.
Rows with one ``doc_id`` stay apart, ordered by text. An empty table gives no segments.
Further columns are ignored. A text of any length is encoded by one task, and its ids lie
in one segment.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chroma_rounds.llm.common import partitions, parts, stored, worker_cache

END_ID = 1
BLOCK_IDS = 16_384
SEGMENT_IDS = 524_288
WORDS_KEPT = 500_000
#: Beyond these, lower case may depend on more than the letter.
BEYOND_LATIN = re.compile("[^\\x00-\u012f\u0131-\u017f]")
WIDTH = 32
#: Byte-level vocabularies write a byte as the sign of its number, or, where that doesn't print, as the next sign from 256 on.
PLAIN = {*range(33, 127), *range(161, 173), *range(174, 256)}
BYTE_SIGNS = {b: 256 + n for n, b in enumerate(b for b in range(256) if b not in PLAIN)}
SEGMENTS = "shard int, seq int, doc_ids array<bigint>, counts array<bigint>, n_ids bigint, planes string, plane_sizes array<int>, body binary"


def pack(ids: np.ndarray, planes: str = "bit", block_ids: int = BLOCK_IDS) -> tuple[list[int], bytes]:
    """Plane sizes in block order, and the compressed planes; an all-zero plane has size 0."""
    squeeze, sizes, out = zstandard.ZstdCompressor(level=1), [], []
    for at in range(0, len(ids), block_ids):
        raw = ids[at : at + block_ids].astype("<u4").view(np.uint8).reshape(-1, 4)
        rows = np.ascontiguousarray(raw.T)
        if planes == "bit":
            rows = np.concatenate([transposed_bits(row) for row in rows])
        for row in rows:
            piece = squeeze.compress(row.tobytes()) if row.any() else b""
            sizes.append(len(piece))
            out.append(piece)
    return sizes, b"".join(out)


def transposed_bits(row: np.ndarray) -> np.ndarray:
    """The 8 bit planes of a byte plane, lowest bit first."""
    if not row.any():
        return np.zeros((8, (len(row) + 7) // 8), np.uint8)
    return np.stack([np.packbits((row >> k) & 1) for k in range(8)])


def unpack(n_ids: int, sizes: list[int], body: bytes, planes: str = "bit", block_ids: int = BLOCK_IDS) -> np.ndarray:
    """The ids that ``pack`` was given."""
    out, at, k, expand = np.zeros(n_ids, "<u4"), 0, 0, zstandard.ZstdDecompressor()
    each = WIDTH if planes == "bit" else WIDTH // 8
    for first in range(0, n_ids, block_ids):
        n = min(block_ids, n_ids - first)
        rows = np.zeros((n, 4), np.uint8)
        for j in range(each):
            if size := sizes[k + j]:
                plane = np.frombuffer(expand.decompress(body[at : at + size]), np.uint8)
                at += size
                if planes == "bit":
                    rows[:, j // 8] |= np.unpackbits(plane, count=n) << (j % 8)
                else:
                    rows[:, j] = plane
        k += each
        out[first : first + n] = rows.view("<u4").ravel()
    return out


#: Fixed value: the pattern of tokens (some contractions, letters, single numerals, runs of other signs) that `WordIds` knows to stop at blanks.
SPLIT = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"


def parted_by_blanks(spec: dict) -> bool:
    """Whether a tokenizer's file has just the steps that ``WordIds`` takes short cuts through."""
    steps = (spec.get("normalizer") or {}).get("normalizers") or [{}]
    cuts = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
    model = spec.get("model") or {}
    return (
        [s.get("type") for s in steps] == ["NFC", "Replace", "Lowercase"]
        and steps[1].get("pattern") == {"Regex": "\\s+"}
        and steps[1].get("content") == " "
        and [c.get("type") for c in cuts] == ["Split", "ByteLevel"]
        and cuts[0].get("pattern") == {"Regex": SPLIT}
        and (cuts[0].get("behavior"), cuts[0].get("invert")) == ("Removed", True)
        and (cuts[1].get("add_prefix_space"), cuts[1].get("use_regex")) == (False, False)
        and model.get("type") == "BPE"
        and not model.get("dropout")
        and not any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] or re.search("\\s", t["content"]) for t in spec.get("added_tokens") or ())
    )


class WholeTexts:
    """Ids of texts from the tokenizer alone, whatever its steps are."""

    def __init__(self, path: str, end_id: int):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.end_id = Tokenizer.from_file(path), end_id
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids with an end id after each text, and the number of ids by text."""
        rows = [[*e.ids, self.end_id] for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        return np.fromiter((i for r in rows for i in r), np.uint32), np.array([len(r) for r in rows], np.int64)


def text_ids(path: str, end_id: int) -> WordIds | WholeTexts:
    """The encoder that the tokenizer's file allows for; the worker process keeps it."""

    def make() -> WordIds | WholeTexts:
        with open(path, encoding="utf-8") as f:
            return (WordIds if parted_by_blanks(json.load(f)) else WholeTexts)(path, end_id)

    return worker_cache(("text ids", path, end_id), make)


class WordIds(dict):
    """Ids of texts by way of their pieces between ASCII blanks, each piece encoded once.

    Right for tokenizers that drop white space and let no token span it; a piece's ids
    then don't depend on its neighbours. Beyond ``kept`` pieces, the rarer half goes; the
    worker process keeps the rest for its next tasks.
    """

    def __init__(self, path: str, end_id: int, kept: int = WORDS_KEPT):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.end_id, self.kept = Tokenizer.from_file(path), end_id, kept
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        # Added tokens are found before anything is lower-cased, so texts that may hold one keep their case.
        self.added = re.compile("|".join(map(re.escape, added)), re.IGNORECASE) if added else None
        self.new: list[tuple[int, str]] = []
        self.joint: list[tuple[int, int, int]] = []
        self.direct = True
        probe = ["the", "größe", "naïveté", "àáâãåæçèéêëìíîïñòóôõöøùúûüýþÿ", "zzyzxqjw"]
        self.direct = self.ids_of(probe) == [self.tokenizer.encode(w, add_special_tokens=False).ids for w in probe]
        self.pool, self.first, self.count, self.used = np.array([end_id], np.uint32), np.zeros(1, np.int64), np.ones(1, np.int64), np.zeros(1, np.int64)

    def __missing__(self, piece: str) -> int:
        if piece[-1:] in (".", ",") and piece[-2:-1].isalpha() and not BEYOND_LATIN.match(piece[-2]):
            joint = (self[piece[:-1]], self[piece[-1]])  # a letter and a stop never share a token
            self[piece] = n = len(self) + 1
            self.joint.append((n, *joint))
        else:
            self[piece] = n = len(self) + 1
            self.new.append((n, piece))
        return n

    def ids_of(self, pieces: list[str]) -> list[list[int]]:
        """Pieces of letters alone go straight to the merges, as one token run; the others take the whole way."""
        tokenize, out, slow = self.tokenizer.model.tokenize, [], []
        for k, piece in enumerate(pieces):
            if self.direct and piece.isalpha() and piece.islower() and not BEYOND_LATIN.search(piece):
                mapped = piece if piece.isascii() else piece.encode().decode("latin-1").translate(BYTE_SIGNS)
                out.append([t.id for t in tokenize(mapped)])
            else:
                out.append([])
                slow.append(k)
        for k, e in zip(slow, self.tokenizer.encode_batch_fast([pieces[k] for k in slow], add_special_tokens=False), strict=True):
            out[k] = e.ids
        return out

    def shrink(self) -> None:
        """Keeps the end id and the pieces met most often, half of ``kept`` at most."""
        half = self.kept // 2
        least = max(2, int(np.partition(self.used, -half)[-half])) if len(self.used) > half else 2
        stay = [(w, k) for w, k in self.items() if self.used[k] > least]
        old = np.array([0, *(k for _, k in stay)], np.int64)
        first, count = self.first[old], self.count[old]
        ends = np.cumsum(count)
        self.pool = self.pool[np.repeat(first - (ends - count), count) + np.arange(int(ends[-1]))]
        self.first, self.count, self.used = ends - count, count, self.used[old] // 2
        self.clear()
        self.update((w, n) for n, (w, _) in enumerate(stay, 1))

    def learn(self) -> None:
        if not self.new and not self.joint:
            return
        fresh = len(self) + 1 - len(self.first)
        self.first, self.count, self.used = (np.concatenate([x, np.zeros(fresh, np.int64)]) for x in (self.first, self.count, self.used))
        got = self.ids_of([w for _, w in self.new])
        self.put(np.fromiter((n for n, _ in self.new), np.int64, len(got)), np.fromiter(map(len, got), np.int64, len(got)), np.fromiter((i for x in got for i in x), np.uint32))
        if self.joint:
            at, stem, stop = np.array(self.joint, np.int64).T
            pair = np.stack([stem, stop], 1).ravel()
            count = self.count[pair]
            ends = np.cumsum(count)
            self.put(at, count.reshape(-1, 2).sum(1), self.pool[np.repeat(self.first[pair] - (ends - count), count) + np.arange(int(ends[-1]))])
        self.new, self.joint = [], []

    def put(self, at: np.ndarray, counts: np.ndarray, ids: np.ndarray) -> None:
        self.first[at] = len(self.pool) + np.cumsum(counts) - counts
        self.count[at] = counts
        self.pool = np.concatenate([self.pool, ids])

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids with an end id after each text, and the number of ids by text."""
        if len(self) > self.kept:
            self.shrink()
        parts, words, end = [], np.zeros(len(texts), np.int64), np.zeros(1, np.int64)
        for k, text in enumerate(texts):
            if (text.isascii() or not BEYOND_LATIN.search(text)) and not (self.added and self.added.search(text)):
                text = text.lower()  # noqa: PLW2901
            pieces = text.replace("\n", " ").replace("\t", " ").replace("\r", " ").split(" ")
            parts += [np.fromiter(map(self.__getitem__, pieces), np.int64, len(pieces)), end]
            words[k] = len(pieces) + 1
        self.learn()
        at = np.concatenate(parts) if parts else end[:0]
        self.used += np.bincount(at, minlength=len(self.used))
        lens = self.count[at]
        ends = np.cumsum(lens)
        total = int(ends[-1]) if len(ends) else 0
        ids = self.pool[np.repeat(self.first[at] - (ends - lens), lens) + np.arange(total)]
        last = ends[np.cumsum(words) - 1]
        return ids, np.diff(last, prepend=0)


def segment_writer(path: str, end_id: int, planes: str, block_ids: int, segment_ids: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        shard, seq, ids_of = TaskContext.get().partitionId(), 0, text_ids(path, end_id)
        held: list[tuple] = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal held, size, seq
            ids = np.concatenate([x[2] for x in held])
            sizes, body = pack(ids, planes, block_ids)
            row = [[shard], [seq], [[x[0] for x in held]], [[x[1] for x in held]], [len(ids)], [planes], [sizes], [body]]
            held, size, seq = [], 0, seq + 1
            kinds = [pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.string(), pa.list_(pa.int32()), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, kinds, strict=True)], names=["shard", "seq", "doc_ids", "counts", "n_ids", "planes", "plane_sizes", "body"])

        for batch in batches:
            for part in parts(batch, "text", rows=512):
                keys = part.column(0).to_pylist()
                ids, counts = ids_of.encode(part.column(1).to_pylist())
                ends = np.cumsum(counts)
                for key, end, n in zip(keys, ends.tolist(), counts.tolist(), strict=True):
                    held.append((key, n, ids[end - n : end]))
                    size += n
                    if size >= segment_ids:
                        yield flush()
        if held:
            yield flush()

    return run


def write_token_segments(docs: DataFrame, tokenizer_path: str, *, order: list | None = None, end_id: int = END_ID, planes: str = "bit", block_ids: int = BLOCK_IDS, segment_ids: int = SEGMENT_IDS) -> DataFrame:
    """Encodes ``docs(doc_id, text)`` and stores the segments; returns them as read back from the shared folder.

    ``order``: columns to write by, ``doc_id`` if not given; documents equal in them are ordered by text.
    """
    keys = [F.col(c) for c in order or ["doc_id"]]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), *[k.alias(f"_k{i}") for i, k in enumerate(keys)])
    names = [f"_k{i}" for i in range(len(keys))]
    dealt = rows.repartitionByRange(partitions(docs.sparkSession), *names).sortWithinPartitions(*names, "text").select("doc_id", "text")
    return stored(dealt.mapInArrow(segment_writer(tokenizer_path, end_id, planes, block_ids, segment_ids), SEGMENTS), "token-segments")


def segment_starts(segments: DataFrame) -> DataFrame:
    """``segments`` with ``start``, the number of ids before each; windows never hold more than a shard's segments or one row a shard."""
    shards = segments.groupBy("shard").agg(F.sum("n_ids").alias("_n"))
    before = shards.select("shard", (F.sum("_n").over(Window.orderBy("shard")) - F.col("_n")).alias("_before"))
    own = F.sum("n_ids").over(Window.partitionBy("shard").orderBy("seq")) - F.col("n_ids")
    offsets = segments.select("shard", "seq", "n_ids").select("shard", "seq", own.alias("_own")).join(F.broadcast(before), "shard")
    return segments.join(F.broadcast(offsets), ["shard", "seq"]).withColumn("start", F.col("_own") + F.col("_before")).drop("_own", "_before")


def read_documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for row in batch.to_pylist():
            ids = unpack(row["n_ids"], row["plane_sizes"], row["body"], row["planes"], row["block_ids"])
            counts = np.array(row["counts"], np.int64)
            ends = np.cumsum(counts)
            crcs = [zlib.crc32(ids[e - n : e].tobytes()) for e, n in zip(ends.tolist(), counts.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(row["doc_ids"], pa.int64()), pa.array(row["start"] + ends - counts, pa.int64()), pa.array(counts, pa.int64()), pa.array(crcs, pa.int64())],
                names=["doc_id", "start", "n_tokens", "ids_crc32"],
            )


def token_digest(segments: DataFrame, block_ids: int = BLOCK_IDS) -> DataFrame:
    """Reads stored segments back: doc_id, start, n_tokens, ids_crc32 of each document."""
    rows = segment_starts(segments).withColumn("block_ids", F.lit(block_ids))
    return rows.mapInArrow(read_documents, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")
