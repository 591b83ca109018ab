import hashlib
import random

import numpy as np
import pytest

from chroma_rounds.llm import suffix_dedup as sd
from tests.llm.helpers import SCHEMA, frame, odd_frame, sentence


def brute(texts, length):
    seen, out = set(), []
    for t in texts:
        raw = (t or "").encode()
        gone = np.zeros(len(raw) + 1, bool)
        for i in range(len(raw) - length + 1):
            w = raw[i : i + length]
            if w in seen:
                gone[i : i + length] = True
            seen.add(w)
        gone = gone[:-1]
        runs = int((np.diff(gone.astype(int), prepend=0) == 1).sum())
        kept = bytes(np.frombuffer(raw, np.uint8)[~gone])
        out.append((len(raw), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return dict(enumerate(out))


def corpus(seed, n=80):
    rng = random.Random(seed)
    passages = [" ".join(sentence(rng, 9) for _ in range(k)) for k in (1, 2, 3, 6, 9)] + ["ab" * 150, "x" * 333, "né" * 90]
    texts = [None, "", "x" * 99, "x" * 100, "x" * 101]
    for _ in range(n):
        parts = [sentence(rng, rng.randint(1, 9)) for _ in range(rng.randint(0, 7))]
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(passages)
            a = rng.randint(0, len(p) // 3)
            parts.insert(rng.randint(0, len(parts)), p[a : len(p) - rng.randint(0, len(p) // 3)])
        texts.append(rng.choice(["", " "]).join(parts))
    return texts + texts[10:20]


@pytest.mark.parametrize("seed", [1, 2])
def test_against_brute_force(spark, seed):
    texts = corpus(seed)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in sd.without_repeats(frame(spark, texts), bucket_bytes=4000).collect()}
    assert got == brute(texts, 100)


def test_hot_anchors_are_split_by_their_sides(spark):
    texts = corpus(4, 50) + [f"{k:03d}" * 13 + "the same twenty bytes and a few more of them here" + f"{k % 7:03d}" * (10 + k % 9) for k in range(40)]
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in sd.without_repeats(frame(spark, texts), bucket_bytes=4000, hot=2).collect()}
    assert got == brute(texts, 100)


def test_chunks_of_long_texts_hold_the_same_strings():
    rng = np.random.default_rng(6)
    texts = [bytes(rng.integers(97, 100, n).astype(np.uint8)) for n in (5000, 99, 0, 700, 1300)]
    strings = lambda found: sorted((int(h), int(w), int(p), s) for h, w, p, a, b in zip(*found) for s in range(a, b + 1))
    assert strings(sd.anchored(texts, 100, 20, 512)) == strings(sd.anchored(texts, 100, 20))


def test_ends_equal_common_prefixes():
    rng = np.random.default_rng(3)
    for alphabet, n, length in ((2, 60, 5), (3, 300, 9), (200, 400, 3), (1, 50, 20)):
        text = np.append(rng.integers(1, alphabet + 1, n), 0).astype(np.uint16)
        order = sd.suffix_order(text, length)
        tails = [tuple(text[i : i + length]) for i in order]
        assert tails == sorted(tails)
        want = [True] + [a != b for a, b in zip(tails, tails[1:])]
        assert sd.short_prefix_ends(text, order, length).tolist() == want


def test_anchors_are_those_of_the_string_alone():
    rng = np.random.default_rng(5)
    text = bytes(rng.integers(97, 100, 900).astype(np.uint8)) + b"z" * 200
    h, _, place, first, last = sd.anchored([b"q" * 50, text], 100, 20)
    assert last[-1] == len(text) - 100 and first[0] == 0 and (first[1:] == last[:-1] + 1).all()
    for a, p, s, e in zip(h, place, first, last):
        for at in (s, e):
            own = sd.anchored([text[at : at + 100]], 100, 20)
            assert own[0][0] == a and own[2][0] == p - at


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    got = sd.without_repeats(docs).collect()
    assert len(got) == docs.count() and sum(r["n_removed"] > 0 for r in got) == 3
    assert sd.without_repeats(spark.createDataFrame([], SCHEMA)).count() == 0
