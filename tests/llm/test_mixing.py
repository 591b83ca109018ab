import pytest

from chroma_rounds.llm import mixing as mx
from tests.llm.helpers import SCHEMA, odd_frame


def brute(blocks, weights, frame):
    """Slot by slot: the released block that is due first."""
    left, done, t, out = dict(blocks), dict.fromkeys(blocks, 0), 0, []
    while any(left.values()):
        slots = mx.quantised({s: weights[s] for s in left if left[s]}, frame)
        start, served, size = t, dict.fromkeys(slots, 0), sum(slots.values())
        while True:
            ready = [(-(-(served[s] + 1) * size // slots[s]), s) for s in slots if served[s] * size // slots[s] <= t - start]
            frames = (t - start) // size
            ready = [(d, s) for d, s in ready if served[s] < (frames + 1) * slots[s]]
            s = min(ready, key=lambda x: (x[0], x[1]))[1]
            if not left[s]:
                break
            out.append((s, done[s]))
            served[s] += 1
            done[s] += 1
            left[s] -= 1
            t += 1
    return out


@pytest.mark.parametrize("frame", [7, 20, 64])
def test_lag_is_below_one_block(frame):
    slots = mx.quantised({"a": 5, "b": 2.5, "c": 1, "d": 0.3}, frame)
    served = dict.fromkeys(slots, 0)
    for t, s in enumerate(mx.frame_schedule(slots) * 3, 1):
        served[s] += 1
        assert all(abs(served[x] - n * t / sum(slots.values())) < 1 for x, n in slots.items())


def test_positions_against_brute_force(spark):
    sizes, weights = {"x": 61, "y": 23, "z": 9, None: 4}, {"x": 1, "y": 3, "z": 2, None: 0.5}
    rows = [(i, s) for i, s in enumerate(s for s, n in sizes.items() for _ in range(n))]
    out = mx.mixed(spark.createDataFrame(rows, "doc_id long, source string"), weights, block_docs=4, frame=13).collect()
    want = brute({"-" if s is None else "+" + s: -(-n // 4) for s, n in sizes.items()}, {"-" if s is None else "+" + s: w for s, w in weights.items()}, 13)
    got = {(r["source"], r["block"]): r["slot"] for r in out}
    assert got == {((None if s == "-" else s[1:]), j): t for t, (s, j) in enumerate(want)}
    assert sorted(r["position"] for r in out) == list(range(len(rows)))
    by = sorted(out, key=lambda r: r["position"])
    assert [r["slot"] for r in by] == sorted(r["slot"] for r in by)
    assert all(r["release"] <= r["slot"] < r["deadline"] for r in out)


def test_long_run_keeps_to_the_target_weights(spark):
    sizes = {"a": 40_000, **{f"s{i:02}": 1_500 + 37 * i for i in range(20)}, "tiny": 3}
    rows = spark.createDataFrame([(s, n) for s, n in sizes.items()], "source string, n int").selectExpr("explode(sequence(1, n)) as doc_id", "source")
    weights = {s: n**0.5 for s, n in sizes.items()} | {"tiny": 0.01}
    out = mx.mixed(rows, weights, block_docs=1).filter("phase = 0").collect()
    served, total = dict.fromkeys(sizes, 0), sum(weights.values())
    assert len(out) > 20_000
    for t, r in enumerate(sorted(out, key=lambda r: r["slot"]), 1):
        served[r["source"]] += 1
        assert r["slot"] == t - 1 and all(abs(served[s] - w * t / total) < 1 + 1e-6 for s, w in weights.items())


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    assert sorted(r["position"] for r in mx.mixed(docs).collect()) == list(range(docs.count()))
    assert mx.mixed(spark.createDataFrame([], SCHEMA)).count() == 0
    with pytest.raises(ValueError):
        mx.mixed(docs, {"s1": 0})
