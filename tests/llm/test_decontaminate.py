import hashlib
import random
import re

from chroma_rounds.llm import decontaminate as dc
from tests.llm.helpers import SCHEMA, WORDS, frame, odd_frame

ITEMS = "item_id long, text string"


def brute(text, items):
    low = lambda s: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in s or ""))
    words, hit, ids = low(text), set(), set()
    for key, item in items:
        w = low(item)
        for at in range(max(1, len(w) - 12) if w else 0):
            win = w[at : at + 13]
            for p in range(len(words) - len(win) + 1):
                if words[p : p + len(win)] == win:
                    hit |= set(range(p, p + len(win)))
                    ids.add(str(key))
    return len(words), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(words)


def cases():
    rng = random.Random(3)
    some = lambda n: [rng.choice(WORDS) for _ in range(n)]
    items = [(i, " ".join(some(rng.choice([1, 2, 4, 6, 12, 13, 14, 30])))) for i in range(20)] + [(50, None), (51, "...")]
    texts = [None, ""]
    for _ in range(60):
        w = some(rng.randint(0, 60))
        for _ in range(rng.randint(0, 3)):
            at, it = rng.randint(0, len(w)), rng.choice(items)[1] or ""
            w[at:at] = it.split()[rng.randint(0, 3) :]
        texts.append(", ".join(w).upper() if rng.random() < 0.3 else " ".join(w))
    return texts, items


def test_against_brute_force(spark):
    texts, items = cases()
    for block_bytes in (1 << 20, 600):
        out = dc.benchmark_overlaps(frame(spark, texts), spark.createDataFrame(items, ITEMS), block_bytes=block_bytes)
        got = {r["doc_id"]: tuple(r)[1:] for r in out.collect()}
        assert got == {i: brute(t, items) for i, t in enumerate(texts)}


def test_kept_rows_are_judged_each_by_its_text(spark):
    texts, items = cases()
    rows = [(None if i % 3 == 0 else i // 2, t, f"s{i}") for i, t in enumerate(texts)]
    bench = spark.createDataFrame(items, ITEMS)
    want = sorted((str(k), str(t), s) for k, t, s in rows if not brute(t, items)[4])
    for block_bytes in (1 << 20, 300):
        got = dc.decontaminated(spark.createDataFrame(rows, "doc_id long, text string, _spans string"), bench, block_bytes=block_bytes).collect()
        assert sorted((str(k), str(t), s) for k, t, s in got) == want


def test_odd_and_empty_tables(spark):
    docs, none = odd_frame(spark), spark.createDataFrame([], ITEMS)
    assert dc.benchmark_overlaps(docs, none).filter("n_hit > 0").count() == 0
    items = spark.createDataFrame([(1, "no id here"), (None, "one")], ITEMS)
    assert dc.benchmark_overlaps(docs, items).filter("contaminated").count() == 3
    assert dc.decontaminated(docs, items).columns == docs.columns
    assert dc.benchmark_overlaps(spark.createDataFrame([], SCHEMA), items).count() == 0
