"""Personal data by weak supervision, in DataFrame and SQL functions alone.

Regular expressions propose spans. Labelers of three kinds vote on each: shape checks
(checksums, ranges, lengths), gazetteers (address endings, reserved networks, card
issuers, calling codes) and context (cue words and signs around it). Expectation
maximisation estimates each labeler's reliability from the counts of vote patterns, and a
logistic classifier over span features is trained on the resulting probabilities. Spans
that meet the base rules always stay; the classifier decides on the others.

Only the counts of distinct (kind, votes, features) patterns come to the driver; their
number is bounded by the number of kinds, votes and feature values, whatever the data.

Nulls: a null text is empty and has no spans. Repeated rows each give a row. An empty
table gives no rows, and a classifier that is fitted to nothing. Further columns are
ignored. Patterns take time in proportion to a text's length.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.llm.common import stored

#: Kinds in the order of the output, base kinds first.
KINDS = ["email", "ip", "card", "phone", "secret"]
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
LOCAL_PHONE = r"(?<![0-9+])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9])"
HIDDEN_EMAIL = r"(?:(?<![A-Za-z0-9._-])|\G)[A-Za-z0-9._-]++\x20?[\[(]at[\])]\x20?[A-Za-z0-9-]++(?:\x20?[\[(]dot[\])]\x20?[A-Za-z0-9-]++)++"
SECRET = r"(?i)(?:token|secret|password|passwd|api[_-]?key)\x20?[=:]\x20?\x22?[A-Za-z0-9+/_-]{16,}+"
#: Gazetteers.
ENDINGS = r"(?i)\.(com|org|net|edu|gov|info|io|de|fr|es|uk|eu|it|nl|us)$"
RESERVED = r"^(0|10|127|169\.254|172\.(1[6-9]|2[0-9]|3[01])|192\.168|22[4-9]|23[0-9]|24[0-9]|25[0-5])\."
ISSUERS = r"^(4|5[1-5]|2[2-7]|3[47]|6011|65|35|30|36|38)"
CALLING = r"^\+(1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|[235-9][0-9]{2})"
CUES = r"(?i)\b(e-?mail|mail|contact|ip|server|host|address|card|visa|credit|pay|tel|phone|call|mobile|fax|token|key|secret|password)\b"
AROUND = 24


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, which is worked out once."""
    return F.transform(F.array(value), body)[0]


def sums_before(sizes: Column, block: int = 64) -> Column:
    """For an array of numbers, the sum of those before each: by blocks, so long arrays stay cheap."""

    def add(xs: Column) -> Column:
        return F.aggregate(xs, F.lit(0), lambda a, x: a + x)

    def body(xs: Column) -> Column:
        n = F.ceil(F.size(xs) / block).cast("int")
        totals = F.transform(F.sequence(F.lit(0), n - 1), lambda b: add(F.slice(xs, b * block + 1, F.lit(block))))
        starts = bound(totals, lambda t: F.transform(t, lambda _, b: add(F.slice(t, F.lit(1), b))))
        return bound(starts, lambda s: F.transform(xs, lambda _, i: s[F.floor(i / block).cast("int")] + add(F.slice(xs, F.floor(i / block).cast("int") * block + 1, i % block))))

    return F.when(F.size(sizes) > 0, bound(sizes, body)).otherwise(F.array().cast("array<int>"))


def matches(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches as (start, end, found), in code points."""

    def body(found: Column) -> Column:
        gaps = F.split(text, pattern, -1)
        both = bound(gaps, lambda g: F.transform(found, lambda m, i: F.length(g[i]) + F.length(m)))
        return F.zip_with(sums_before(both), F.zip_with(found, both, lambda m, w: F.struct(m.alias("m"), w.alias("w"))), lambda s, x: F.struct((s + x["w"] - F.length(x["m"])).alias("start"), (s + x["w"]).alias("end"), x["m"].alias("found")))

    return bound(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), body)


def digits_of(found: Column) -> Column:
    return F.regexp_replace(found, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    def value(c: Column, i: Column) -> Column:
        d = c.cast("int") * F.when(i % 2 == 1, 2).otherwise(1)
        return F.when(d > 9, d - 9).otherwise(d)

    return F.aggregate(F.transform(F.split(F.reverse(digits), ""), value), F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0


def short(part: Column) -> Column:
    """Whether a run of digits is a number up to 255, however many zeros lead."""
    own = F.regexp_replace(part, "^0+", "")
    return (F.length(own) <= 3) & (F.coalesce(F.when(F.length(own) <= 3, own.cast("int")), F.lit(0)) <= 255)


def ip_ok(found: Column) -> Column:
    return F.forall(F.split(found, r"\."), short)


def card_sized(found: Column) -> Column:
    return F.length(digits_of(found)).between(13, 19)


def phone_ok(found: Column) -> Column:
    return F.length(digits_of(found)).between(9, 15)


def sign(positive: Column, negative: Column | None = None) -> Column:
    """A vote: 1, -1, or 0 to abstain."""
    out = F.when(F.coalesce(positive, F.lit(False)), 1)
    return (out.when(F.coalesce(negative, F.lit(False)), -1) if negative is not None else out).otherwise(0).cast("int")


def proposals(text: Column) -> Column:
    """All proposed spans of a text: kind, start, end, base, votes, features."""

    def of(kind: int, pattern: str, guard: Column, keep, base, shape, names) -> Column:
        def one(m: Column) -> Column:
            left = F.substring(text, F.greatest(F.lit(1), m["start"] - AROUND + 1), F.least(F.lit(AROUND), m["start"]))
            right = F.substring(text, m["end"] + 1, F.lit(AROUND))
            size = m["end"] - m["start"]
            votes = F.array(
                shape(m["found"]),
                names(m["found"]),
                sign(left.rlike(CUES) | right.rlike(CUES)),
                sign(left.rlike(r"(^|[\s\x22'(<:=,])$") & right.rlike(r"^($|[\s\x22')>.,;!?])"), left.rlike(r"[\w+.@/-]$") | right.rlike(r"^[\w@/]")),
                sign(F.length(digits_of(m["found"])) >= 9, F.size(F.array_distinct(F.split(m["found"], ""))) <= 3),
            )
            features = F.array(F.least(F.lit(4), F.floor(size / 8)).cast("int"), left.rlike(r"[=:]\s*\x22?$").cast("int"), right.rlike(r"^\s*($|\n)").cast("int"), (F.length(digits_of(m["found"])) * 2 > size).cast("int"))
            return F.struct(F.lit(kind).alias("kind"), m["start"].cast("int").alias("start"), m["end"].cast("int").alias("end"), base(m["found"]).alias("base"), votes.alias("votes"), features.alias("features"))

        found = F.transform(F.filter(matches(text, pattern), lambda m: keep(m["found"])), one)
        return F.when(guard, found).otherwise(F.array().cast("array<struct<kind:int,start:int,end:int,base:boolean,votes:array<int>,features:array<int>>>"))

    yes, no = (lambda _: F.lit(True)), (lambda _: F.lit(False))
    return F.concat(
        of(0, EMAIL, F.contains(text, F.lit("@")), yes, yes, lambda m: sign(F.length(m) <= 254, F.length(m) > 254), lambda m: sign(m.rlike(ENDINGS))),
        of(0, HIDDEN_EMAIL, text.rlike(r"[\[(]at[\])]"), yes, no, lambda m: sign(F.length(m) <= 80), lambda m: sign(m.rlike(r"(?i)[\[(]dot[\])]\x20?(com|org|net|de|fr|es|uk|eu)$"))),
        of(1, IP, text.rlike(r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]"), yes, ip_ok, lambda m: sign(ip_ok(m), ~ip_ok(m)), lambda m: sign(F.lit(False), m.rlike(RESERVED))),
        of(2, CARD, text.rlike(r"[0-9](?:[\x20-]?[0-9]){12}"), card_sized, lambda m: luhn(digits_of(m)), lambda m: sign(luhn(digits_of(m)), ~luhn(digits_of(m))), lambda m: sign(digits_of(m).rlike(ISSUERS), ~digits_of(m).rlike(ISSUERS))),
        of(3, PHONE, text.rlike(r"\+[0-9]"), yes, phone_ok, lambda m: sign(phone_ok(m), ~phone_ok(m)), lambda m: sign(m.rlike(CALLING), ~m.rlike(CALLING))),
        of(3, LOCAL_PHONE, text.rlike(r"[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}"), yes, no, lambda m: sign(F.length(digits_of(m)) == 10), lambda m: sign(m.rlike(r"^\(?[2-9]"), m.rlike(r"^\(?[01]"))),
        of(4, SECRET, text.rlike(r"(?i)(?:token|secret|passw(?:or)?d|api[_-]?key)\x20?[=:]"), yes, no, lambda m: sign(m.rlike(r"[0-9]") & m.rlike(r"[A-Za-z]{2}")), lambda m: sign(m.rlike(r"(?i)[0-9a-f]{32,}"), m.rlike(r"(?i)(example|changeme|xxxx)"))),
    )


def sigmoid(x: float) -> float:
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, x))))


def reliabilities(counts: list[tuple[int, tuple, int]], rounds: int = 30) -> dict[tuple[int, tuple], float]:
    """P(personal) of each (kind, votes), by expectation maximisation over vote pattern counts; kinds apart."""
    out: dict[tuple[int, tuple], float] = {}
    for kind in sorted({k for k, _, _ in counts}):
        own: dict[tuple, int] = {}
        for k, votes, n in counts:
            if k == kind:
                own[votes] = own.get(votes, 0) + n
        width = len(next(iter(own)))
        post = {v: sigmoid(1.5 * sum(v)) for v in own}
        for _ in range(rounds):
            total = sum(own.values())
            good = sum(n * post[v] for v, n in own.items())
            prior = (good + 1) / (total + 2)
            # Each labeler is taken to be right rather than wrong: a prior of 4 votes to 1.
            rate = {}
            for j in range(width):
                for x in (-1, 0, 1):
                    a = sum(n * post[v] for v, n in own.items() if v[j] == x)
                    b = sum(n * (1 - post[v]) for v, n in own.items() if v[j] == x)
                    rate[j, x] = ((a + (4, 2, 1)[1 - x]) / (good + 7), (b + (1, 2, 4)[1 - x]) / (total - good + 7))
            for v in own:
                post[v] = sigmoid(math.log(prior / (1 - prior)) + sum(math.log(rate[j, x][0] / rate[j, x][1]) for j, x in enumerate(v)))
        out |= {(kind, v): p for v, p in post.items()}
    return out


def inputs(kind: int, votes: tuple, features: tuple) -> list[float]:
    """The classifier's features of a span."""
    return [float(kind == k) for k in range(len(KINDS))] + [float(x) for x in votes] + [features[0] / 4, *map(float, features[1:])]


def train_classifier(patterns: list[tuple[int, tuple, tuple, int]], steps: int = 300) -> list[float]:
    """Weights of a logistic classifier fitted to the labelers' joint probabilities."""
    post = reliabilities([(k, v, n) for k, v, _, n in patterns])
    rows = [(inputs(k, v, f), post[k, v], n) for k, v, f, n in patterns]
    width = len(inputs(0, (0,) * 5, (0,) * 4))
    weights, speed = [0.0] * width, [0.0] * width
    total = sum(n for _, _, n in rows) or 1
    for _ in range(steps):
        slope = [-0.001 * w for w in weights]
        for x, y, n in rows:
            miss = (y - sigmoid(sum(a * b for a, b in zip(weights, x, strict=True)))) * n / total
            for i, a in enumerate(x):
                slope[i] += miss * a
        for i in range(width):
            speed[i] = 0.9 * speed[i] + slope[i]
            weights[i] += 0.5 * speed[i]
    return weights


def odds(span: Column, weights: list[float]) -> Column:
    """The classifier's log odds as an expression."""
    n = len(KINDS)
    out = F.element_at(F.array(*map(F.lit, weights[:n])), span["kind"] + 1)
    for j in range(5):
        out = out + span["votes"][j] * F.lit(weights[n + j])
    for j, scale in enumerate((4, 1, 1, 1)):
        out = out + span["features"][j] / F.lit(scale) * F.lit(weights[n + 5 + j])
    return out


def listed(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def private_spans(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added of each row of ``docs(doc_id, text)``."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = stored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).select("doc_id", proposals(F.col("text")).alias("spans")), "private-spans")
    seen = rows.select(F.explode("spans").alias("s")).groupBy("s.kind", "s.votes", "s.features").agg(F.count("*").alias("n"))
    weights = train_classifier(sorted((r["kind"], tuple(r["votes"]), tuple(r["features"]), r["n"]) for r in seen.collect()))
    key = lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"))
    base = F.array_sort(F.transform(F.filter("spans", lambda s: s["base"]), key))
    clear = lambda s: F.forall(F.filter("spans", lambda b: b["base"]), lambda b: (b["end"] <= s["start"]) | (b["start"] >= s["end"]))
    more = F.transform(F.filter("spans", lambda s: ~s["base"] & (odds(s, weights) > 0) & clear(s)), key)
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return (
        rows.select("doc_id", base.alias("base"), more.alias("more"))
        .select("doc_id", *map(count, range(4)), F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.array_sort(F.concat("base", "more"))).alias("spans"), F.size("more").cast("long").alias("n_added"))
    )


def redacted(docs: DataFrame, found: DataFrame, mark: str = "#") -> DataFrame:
    """doc_id and text, each span of ``found(doc_id, spans)`` overwritten by ``mark``; ids must be unique."""
    cuts = F.array_sort(F.transform(F.filter(F.split("spans", ","), lambda s: s != ""), lambda s: F.struct(F.split(s, ":")[1].cast("int").alias("a"), F.split(s, ":")[2].cast("int").alias("b"))))
    joined = docs.select("doc_id", "text").join(found.select("doc_id", cuts.alias("_cuts")), "doc_id", "left")
    text = F.aggregate(F.coalesce("_cuts", F.array().cast("array<struct<a:int,b:int>>")), F.col("text"), lambda t, c: F.overlay(t, F.repeat(F.lit(mark), c["b"] - c["a"]), c["a"] + 1, c["b"] - c["a"]))
    return joined.select("doc_id", text.alias("text"))
