import hashlib
import random
import re

import pytest

from chroma_rounds.llm import private_data as pd_
from tests.llm.helpers import SCHEMA, WORDS, frame, odd_frame

RULES = [
    ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    ("card", r"[0-9]([\x20-]?[0-9])+"),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"),
]


def luhn(d):
    return sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def brute(text):
    out = []
    for kind, rule in RULES:
        for m in re.finditer(rule, text or "", re.ASCII):
            d = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m.group().split(".")), "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def bits(rng):
    d = "".join(rng.choice("0123456789") for _ in range(15))
    card = next(d + c for c in "0123456789" if luhn(d + c))
    return rng.choice([
        "a.b%c@d-e.co.uk", "x@y", "@z.com", "q@w.e%r@t.yy", "1.2.3.4", "1.2.3.4.5.6.7.8", "300.1.1.1", "0001.002.3.255", "1" * 30 + ".1.1.1", card, " ".join(card[i : i + 4] for i in range(0, 16, 4)), card + "1", "-".join(card), "+1 (017) 555-7713", "+44 20 7946 0958.", "+1234", "+1..........2",
        'token = "9b0b3c6a43eb78aa99cbd7049c572391524f37a8"', "(212) 555-0199", "me [at] site [dot] com", rng.choice(WORDS), "\U0001f600", "éà", "\n", "call", "100 200 300",
    ])


def test_base_spans_against_brute_force(spark):
    rng = random.Random(11)
    texts = [None, "", "1.2.3.4"] + [rng.choice(["", " ", ", "]).join(bits(rng) for _ in range(rng.randint(1, 14))) for _ in range(400)] + [" ".join(bits(rng) for _ in range(3000))]
    for r in pd_.private_spans(frame(spark, texts)).collect():
        want = brute(texts[r["doc_id"]])
        assert r["base_sha256"] == hashlib.sha256(",".join(want).encode()).hexdigest(), texts[r["doc_id"]]
        assert [r[f"n_{k}"] for k, _ in RULES] == [sum(w.startswith(k + ":") for w in want) for k, _ in RULES]
        got = [s for s in r["spans"].split(",") if s]
        assert set(want) <= set(got) and len(got) == len(want) + r["n_added"]
        assert got == sorted(got, key=lambda s: (pd_.KINDS.index(s.split(":")[0]), int(s.split(":")[1])))


def test_secrets_are_added_and_plain_numbers_left(spark):
    rng = random.Random(3)
    texts = [f"{rng.choice(WORDS)} token = \"{rng.randbytes(20).hex()}\" {rng.choice(WORDS)}" for _ in range(30)] + [f"in {rng.randint(1000, 2030)} there were {rng.randint(1, 99)} of 12345" for _ in range(30)]
    got = {r["doc_id"]: r for r in pd_.private_spans(frame(spark, texts)).collect()}
    assert all("secret:" in got[i]["spans"] for i in range(30)) and all(got[i]["spans"] == "" for i in range(30, 60))
    clean = {r["doc_id"]: r["text"] for r in pd_.redacted(frame(spark, texts), pd_.private_spans(frame(spark, texts))).collect()}
    assert "#" * 48 in clean[0] and len(clean[0]) == len(texts[0]) and clean[40] == texts[40]


def test_reliabilities_follow_agreement():
    counts = [(0, (1, 1, 0, 1, 0), 90), (0, (-1, -1, 0, -1, 0), 80), (0, (1, -1, 0, -1, 0), 9)]
    post = pd_.reliabilities(counts)
    assert post[0, (1, 1, 0, 1, 0)] > 0.9 and post[0, (-1, -1, 0, -1, 0)] < 0.1 and post[0, (1, -1, 0, -1, 0)] < 0.5
    assert pd_.reliabilities([]) == {} and pd_.train_classifier([]) == pytest.approx([0.0] * 14)


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    assert pd_.private_spans(docs).filter("spans = ''").count() == docs.count()
    assert pd_.private_spans(spark.createDataFrame([], SCHEMA)).count() == 0


def test_long_texts_take_time_in_proportion(spark):
    import time

    texts = ["a" * 400_000 + "[at]", "a[at]" * 60_000, "1" * 300_000, "+1" + "(" * 300_000, "token=" + "ab" * 200_000, "x@" * 100_000]
    began = time.time()
    rows = {r["doc_id"]: r for r in pd_.private_spans(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert len(rows) == 6 and time.time() - began < 120
