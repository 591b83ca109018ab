import itertools
import random
import zlib

import numpy as np

from chroma_rounds.llm import line_quality as lq
from tests.llm.helpers import SCHEMA, WORDS, frame, odd_frame, text

LABELS = "doc_id long, quality int, toxic int"


def junk(rng):
    w = [rng.choice(WORDS) for _ in range(40)]
    return rng.choice([" | ".join(w), " ".join(x + "###" for x in w), " ".join(x.upper() + "!!" for x in w), " ".join(x for x in w for _ in "ab")])


def corpus(n=240):
    rng = random.Random(7)
    texts, labels = [], []
    for i in range(n):
        bad = rng.random() < 0.3
        texts.append(text(rng, 2) + "\n" + junk(rng) if bad else text(rng))
        labels.append((i, int(not bad), 0))
    return texts, labels


def test_marginals_against_enumeration():
    rng = np.random.default_rng(1)
    counts = np.array([1, 4, 3])
    unary, step = rng.normal(size=8), rng.normal(size=(2, 2))
    good, moves, log_z = lq.marginals(unary, counts, step)
    want, want_moves, want_z, at = np.zeros(8), np.zeros((2, 2)), 0.0, 0
    for n in counts:
        total = 0.0
        own, own_moves = np.zeros(n), np.zeros((2, 2))
        for path in itertools.product((0, 1), repeat=int(n)):
            p = np.exp(sum(unary[at + i] * s for i, s in enumerate(path)) + sum(step[a, b] for a, b in itertools.pairwise(path)))
            total += p
            own += p * np.array(path)
            for a, b in itertools.pairwise(path):
                own_moves[a, b] += p
        want[at : at + n] = own / total
        want_moves += own_moves / total
        want_z += np.log(total)
        at += n
    assert np.allclose(good, want) and np.allclose(moves, want_moves) and np.isclose(log_z, want_z)


def test_held_out_accuracy(spark):
    texts, labels = corpus()
    out = lq.quality_scores(frame(spark, texts), spark.createDataFrame(labels, LABELS)).collect()
    truth = {i: q for i, q, _ in labels}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for r in out)
    held = [r for r in out if r["held_out"]]
    assert held and np.mean([r["predicted"] == truth[r["doc_id"]] for r in held]) > 0.95


def test_odd_and_empty_tables(spark):
    texts, labels = corpus(80)
    some = spark.createDataFrame(labels + [(None, 1, 0), (3, None, None), (3, 1, 0)], LABELS)
    docs = odd_frame(spark)
    assert lq.quality_scores(docs, some).count() == docs.count()
    assert lq.accepted(docs, some).columns == docs.columns
    none = spark.createDataFrame([], LABELS)
    assert {r["score"] for r in lq.quality_scores(docs, none).collect()} == {0.5}
    assert lq.quality_scores(spark.createDataFrame([], SCHEMA), some).count() == 0
