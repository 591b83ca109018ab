import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = [a + b for a in ("ba", "de", "Ki", "lo", "mü", "né", "po", "ru") for b in ("n", "st", "ra", "x1", "ß")]


def sentence(rng, n=8):
    return " ".join(rng.choice(WORDS) for _ in range(n)).capitalize() + "."


def text(rng, sentences=6):
    return " ".join(sentence(rng, rng.randint(3, 12)) + rng.choice(["", "\n"]) for _ in range(sentences))


def frame(spark, texts, first=0):
    rows = [(first + i, t, "en", f"s{i % 3}", None if t is None else len(t)) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


def odd_texts():
    rng = random.Random(5)
    long = " ".join(sentence(rng, 11) for _ in range(400))
    return [None, "", " ", "\n\n", "one", "one", "x" * 3000, long, long, long + " tail word", "two words"] + [text(rng) for _ in range(15)]


def odd_frame(spark):
    """Odd texts, a null doc_id, and extra columns whose names an operator may want to use."""
    from pyspark.sql import functions as F

    df = frame(spark, odd_texts()).unionByName(spark.createDataFrame([(None, "no id here", None, None, None)], SCHEMA))
    return df.withColumns({c: F.lit(1) for c in ("score", "shard", "n", "k", "h", "count", "start", "spans")})
