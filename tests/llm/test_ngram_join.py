import itertools
import random

import numpy as np

from chroma_rounds.llm import ngram_join as nj
from chroma_rounds.llm.components import components
from tests.llm.helpers import SCHEMA, WORDS, frame, odd_frame


def shingles(text):
    import re

    w = re.findall("[^\x20\x09-\x0d]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(texts):
    sets = [shingles(t) for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(range(len(texts)), 2):
        if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return {i: (len(s), find(i)) for i, s in enumerate(sets)}


def corpus(seed, n=150):
    rng = random.Random(seed)
    words = lambda k: [rng.choice(WORDS) + str(rng.randint(0, 30)) for _ in range(k)]
    passage, texts = words(60), [None, "", "   ", "one two", "One  two", "a b c d e f", "a b c d e g"]
    bases = [words(rng.choice([3, 5, 6, 8, 20, 60, 90, 200, 350])) for _ in range(20)]
    while len(texts) < n:
        w = list(rng.choice(bases))
        if rng.random() < 0.3:
            w = passage + w[: rng.randint(0, 20)]
        for _ in range(rng.choice([0, 1, 1, 2, 3, 5])):
            at = rng.randrange(len(w))
            w[at : at + rng.randint(0, 2)] = words(rng.randint(0, 2))
            w = w or ["x"]
        texts.append(rng.choice([" ", "  ", "\n"]).join(w))
    return texts


def test_components_equal_brute_force(spark):
    for seed, some in ((1, 48), (2, 2), (3, 1)):
        nj.SOME, old = some, nj.SOME
        texts = corpus(seed)
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in nj.similar_documents(frame(spark, texts)).collect()}
        nj.SOME = old
        assert got == brute(texts), seed


def test_pairs_with_rare_tails_at_the_threshold(spark):
    texts = []
    for k, (n, tail) in enumerate([(80, 20)] * 30 + [(120, 30)] * 10 + [(80, 21)] * 3):
        words = [f"w{k}x{i}" for i in range(n + tail + 4)]
        texts += [" ".join(words[: n + 4]), " ".join(words)]
    nj.SOME, old = 2, nj.SOME
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in nj.similar_documents(frame(spark, texts)).collect()}
    nj.SOME = old
    assert got == brute(texts)
    assert sum(c < k for k, (_, c) in got.items()) == 40


def test_prefixes_of_similar_sets_share_a_signature():
    rng = np.random.default_rng(0)
    for _ in range(400):
        n = int(rng.choice([2, 5, 9, 30, 63, 64, 70, 250, 300, 1100]))
        x = rng.choice(1 << 40, n, replace=False).astype(np.uint64)
        y = np.unique(np.concatenate([x[rng.random(n) > rng.choice([0, 0.05, 0.1])], rng.integers(0, 1 << 40, int(rng.integers(0, n // 9 + 1))).astype(np.uint64)]))
        x = np.unique(x)
        if 100 * len(np.intersect1d(x, y)) < 80 * len(np.union1d(x, y)):
            continue
        cut = rng.choice([0, 2, 5, 10])
        level = lambda s: ((s >> np.uint64(5)) % np.uint64(10) < cut).astype(np.int64) * (1 + ((s >> np.uint64(9)) % np.uint64(3)).astype(np.int64))  # noqa: B023, E731
        (a, pa_, rare_a, end_a), (b, pb, rare_b, end_b) = (nj.prefix_signatures(s, level(s)) for s in (x, y))
        places = [(pa_[a == s][0], pb[b == s][0]) for s in np.intersect1d(a, b)]
        shared = np.intersect1d(a[a % 2 == 0], b[b % 2 == 0])
        rest = {(True, False): len(x) - rare_a, (False, True): len(y) - rare_b}.get((end_a < end_b, end_b < end_a), max(len(x) - rare_a, len(y) - rare_b))
        assert len(shared) + rest >= len(np.intersect1d(x, y))
        assert any(180 * min(len(x) - p, len(y) - q) >= 80 * (len(x) + len(y)) for p, q in places)


def test_components_of_chains_and_stars(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 60)] + [(7, 7), (205, 203), (203, 204)]
    got = {r["u"]: r["root"] for r in components(spark.createDataFrame(links, "u long, v long")).collect()}
    assert got == {**dict.fromkeys(range(41), 0), **dict.fromkeys(range(100, 160), 100), **dict.fromkeys((203, 204, 205), 203)}


def test_links_copies_and_kept_rows(spark):
    base = " ".join(f"w{i}" for i in range(40))
    texts = [base, base, base + " tail", "other words here that stand alone ok", base]
    docs = frame(spark, texts, 5)
    got = {r["doc_id"]: (r["component_id"], r["n_links"], r["n_copies"]) for r in nj.similar_documents(docs).collect()}
    assert got == {5: (5, 3, 3), 6: (5, 3, 3), 7: (5, 3, 1), 8: (8, 0, 1), 9: (5, 3, 3)}
    assert sorted(r["doc_id"] for r in nj.one_of_each(docs).collect()) == [5, 8]


def test_sets_that_share_a_name(spark):
    texts = corpus(5, 60)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in nj.similar_documents(frame(spark, texts), mask=15).collect()}
    assert got == brute(texts)


def test_size_bands_hold_all_sizes_that_may_link():
    first = nj.size_bands(most=5000)
    band = lambda n: sum(f <= n for f in first)
    assert all(0 <= band(100 * n // 80) - band(n) <= 1 for n in range(1, 3000))


def test_one_row_of_each_group_whatever_its_id(spark):
    base = " ".join(f"w{i}" for i in range(40))
    rows = [(1, base), (1, base + " tail"), (1, "alone in its group of words here"), (None, base), (None, "no id and alone in words"), (7, base), (7, base), (8, ""), (8, ""), (9, "twice the same row of words"), (9, "twice the same row of words"), (None, "without id but a copy of one that has"), (12, "without id but a copy of one that has")]
    got = sorted(((r["doc_id"] or 0, r["text"]) for r in nj.one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert sum(t in (base, base + " tail") for _, t in got) == 1
    assert sorted(t for _, t in got if not t.startswith(base)) == sorted(["alone in its group of words here", "no id and alone in words", "", "", "twice the same row of words", "without id but a copy of one that has"])
    assert (12, "without id but a copy of one that has") in got


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    rows = nj.similar_documents(docs.unionByName(docs)).collect()
    assert len(rows) == 2 * docs.count() and {r["component_id"] for r in rows if r["doc_id"] is None} == {None}
    assert nj.one_of_each(docs).columns == docs.columns
    assert nj.similar_documents(spark.createDataFrame([], SCHEMA)).count() == 0


def test_every_link_between_different_sets_is_counted(spark):
    rng = random.Random(11)
    base = [f"w{i}" for i in range(120)]
    texts = corpus(4, 60)
    for _ in range(70):
        w = list(base)
        for at in rng.sample(range(120), rng.choice([1, 1, 2, 3])):
            w[at] = f"x{rng.randrange(6)}"
        texts.append(" ".join(w))
    texts += texts[-3:]
    sets = [shingles(t) for t in texts]
    want = {i: sum(j != i and bool(a and b) and 100 * len(a & b) >= 80 * len(a | b) for j, b in enumerate(sets)) for i, a in enumerate(sets)}
    nj.BLOCK_SHINGLES, old = 2_500, nj.BLOCK_SHINGLES
    got = {r["doc_id"]: r["n_links"] for r in nj.similar_documents(frame(spark, texts)).collect()}
    nj.BLOCK_SHINGLES = old
    assert got == want and max(want.values()) > 20


def test_links_of_many_near_copies_are_counted_without_a_row_each(spark):
    rng = random.Random(17)
    base = [f"w{i}" for i in range(150)]
    texts = []
    for k in range(160):
        w = list(base)
        for at in rng.sample(range(150), rng.choice([0, 1, 1, 1, 2, 3, 5])):
            w[at] = f"y{k}"
        texts.append(" ".join(w[: rng.choice([150, 150, 145, 130])]))
    texts += texts[:5]
    sets = [shingles(t) for t in texts]
    want = {i: sum(j != i and 100 * len(a & b) >= 80 * len(a | b) for j, b in enumerate(sets)) for i, a in enumerate(sets)}
    made, whole = [], nj.stored
    nj.BLOCK_SHINGLES, old = 10_000, nj.BLOCK_SHINGLES
    nj.stored = lambda df, label: (lambda out: made.append((label, out)) or out)(whole(df, label))
    got = {r["doc_id"]: r["n_links"] for r in nj.similar_documents(frame(spark, texts)).collect()}
    nj.BLOCK_SHINGLES, nj.stored = old, whole
    assert got == want and max(want.values()) > 100
    assert max(df.count() for label, df in made if "link" in label or "weight" in label) < 10 * len(texts)


def test_components_in_one_task_and_by_rounds_are_equal(spark):
    from chroma_rounds.llm import components as cc

    rng = random.Random(3)
    links = spark.createDataFrame([(rng.randrange(300), rng.randrange(300) - 150) for _ in range(200)], "u long, v long")
    one = {r["u"]: r["root"] for r in components(links).collect()}
    cc.FEW_LINKS, old = 0, cc.FEW_LINKS
    rounds = {r["u"]: r["root"] for r in components(links).collect()}
    cc.FEW_LINKS = old
    assert one == rounds and len(set(one.values())) > 5


def test_lists_are_whole_whatever_the_batches():
    import pyarrow as pa

    rng = random.Random(8)
    rows = sorted({(rng.choice([-5, 0, 3, 3, 9, *range(20, 60)]), rng.randrange(40), 50, 0) for _ in range(400)} | {(3, 7, 50, -4), (99, 8, 50, -1)})
    by_sig = {}
    for sig, c, _, place in rows:
        if place >= 0:
            by_sig.setdefault(sig, []).append(c)
    by_sig = {sig: cs for sig, cs in by_sig.items() if len(cs) > 1}
    pairs = {p for cs in by_sig.values() for p in (itertools.combinations(cs, 2) if len(cs) <= nj.MOST_SHORT else ((c, cs[-1]) for c in cs[:-1]))}
    assert max(map(len, by_sig.values())) > nj.MOST_SHORT
    for size in (1, 7, 1000):
        batches = [pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows[k : k + size], strict=True), (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)], names=["sig", "c", "n", "place"]) for k in range(0, len(rows), size)]
        got = [tuple(r.values()) for b in nj.shared_lists(iter(batches)) for r in b.to_pylist()]
        assert sorted((sig, c) for kind, sig, c, _, _ in got if kind < nj.PAIR) == sorted((sig, c) for sig, cs in by_sig.items() for c in cs)
        assert {(c, sig) for kind, sig, c, _, _ in got if kind == nj.PAIR} == pairs
        assert sorted((sig, c, place) for kind, sig, c, _, place in got if kind == nj.END) == [(3, 7, 3), (99, 8, 0)]


def test_texts_that_are_not_wanted_stay_where_they_are(spark):
    rows = nj.keyed(frame(spark, [f"text {k}" for k in range(3000)]))
    wanted = nj.stored(rows.filter("doc_id % 300 = 0").select("key", "twin", (rows["doc_id"] * 2).alias("x")), "wanted")
    nj.FEW_ROWS, old = 0, nj.FEW_ROWS
    far = nj.rows_of(rows, wanted)
    nj.FEW_ROWS = old
    want = sorted((2 * k, f"text {k}") for k in range(0, 3000, 300))
    assert sorted((r["x"], r["text"]) for r in far.collect()) == want
    assert sorted((r["x"], r["text"]) for r in nj.rows_of(rows, wanted).collect()) == want
