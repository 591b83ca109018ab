import random

from chroma_rounds.llm import sentence_spans as ss
from tests.llm.helpers import SCHEMA, WORDS, frame, odd_frame, sentence, text


def brute(texts, run, min_words):
    """Kept texts: spans in order, every later copy's sentences go."""
    seen, out = set(), []
    for t in texts:
        parts, drop = ss.sentences(t or ""), set()
        for i in range(len(parts)):
            end = i
            while end < len(parts) and (end - i < run or sum(len(p.split()) for p in parts[i:end]) < min_words):
                end += 1
            if end - i < run or sum(len(p.split()) for p in parts[i:end]) < min_words:
                continue
            key = tuple(" ".join(p.split()) for p in parts[i:end])
            if key in seen:
                drop |= set(range(i, end))
            seen.add(key)
        out.append(("".join(p for k, p in enumerate(parts) if k not in drop), len(drop)))
    return out


def test_sentences_join_to_the_text():
    rng = random.Random(0)
    for t in [text(rng, 9) for _ in range(50)] + [" ".join(rng.choice(WORDS) for _ in range(300)), "...!\n\n a", "x" * 5000]:
        assert "".join(ss.sentences(t)) == t


def test_against_brute_force(spark):
    rng = random.Random(2)
    passages = [" ".join(sentence(rng, 9) for _ in range(6)) for _ in range(4)] + [" ".join(rng.choice(WORDS) for _ in range(70))]
    texts = []
    for _ in range(60):
        parts = [sentence(rng, rng.randint(1, 10)) for _ in range(rng.randint(0, 8))]
        for _ in range(rng.randint(0, 2)):
            parts.insert(rng.randint(0, len(parts)), rng.choice(passages))
        texts.append(rng.choice([" ", "\n"]).join(parts))
    got = {r["doc_id"]: (r["text"], r["n_removed"]) for r in ss.without_repeated_spans(frame(spark, texts)).collect()}
    assert got == dict(enumerate(brute(texts, ss.RUN, ss.MIN_WORDS)))


def test_passage_without_sentence_ends_is_found(spark):
    rng = random.Random(4)
    passage = " ".join(f"{rng.choice(WORDS)}{rng.randint(0, 99)}" for _ in range(60))
    texts = [f"{sentence(rng)} lead {i} in {passage} and out {i}" for i in range(3)]
    got = sorted(tuple(r) for r in ss.without_repeated_spans(frame(spark, texts)).select("doc_id", "n_words_removed").collect())
    assert got[0][1] == 0 and got[1][1] > 25 and got[2][1] > 25


def test_any_passage_over_50_words_shares_a_span():
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 8)))
    prose = lambda n, stops: " ".join(word() + "." * (stops and rng.random() < 0.06) for _ in range(n))
    for k in range(1500):
        passage = prose(51, k % 2)
        texts = [f"{prose(rng.randint(0, 40), k % 2)} {passage} {prose(rng.randint(0, 40), k % 2)}" for _ in range(2)]
        owner, _, _, h, _ = ss.spans_of(texts, ss.RUN, ss.MIN_WORDS)
        assert set(h[owner == 0].tolist()) & set(h[owner == 1].tolist()), texts


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    got = ss.without_repeated_spans(docs).collect()
    assert len(got) == docs.count() and sum(r["n_removed"] > 0 for r in got) == 2
    assert ss.without_repeated_spans(docs.union(docs)).filter("n_removed > 0").count() == 4
    assert ss.without_repeated_spans(spark.createDataFrame([], SCHEMA)).count() == 0


def test_pieces_keep_blanks_and_end_at_the_least_words():
    import xxhash

    rng = random.Random(8)
    for k in range(400):
        gap = [" "] if k % 2 else [" ", "  ", "\t", "\xa0", "\x1c"]
        t = rng.choice(["", "", " "]) + "".join(rng.choice(WORDS) + rng.choice(gap) for _ in range(rng.randint(1, 40))) + rng.choice(["", "end", "end. "])
        own = ss.PIECE.findall(t)
        h = [xxhash.xxh32_intdigest(w.strip()) for w in own]
        cut = {max(range(i, i + ss.REACH), key=lambda j: (-h[j], j)) for i in range(len(own) - ss.REACH + 1) if len(own) > ss.REACH} | {len(own) - 1}
        want, last = [], 0
        for j in sorted(cut):
            want.append("".join(own[last : j + 1]))
            last = j + 1
        assert ss.sentences(t) == want
