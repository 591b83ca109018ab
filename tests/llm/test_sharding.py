import random
import zlib

from chroma_rounds.llm import sharding as sh
from tests.llm.helpers import SCHEMA, frame, odd_frame, text


def test_sizes_slots_and_groups(spark):
    rng = random.Random(1)
    texts = [text(rng) for _ in range(200)] + ["same text"] * 90 + [text(rng)] * 6
    rng.shuffle(texts)
    rows = sh.assign_shards(frame(spark, texts), n_shards=8).collect()
    assert sorted(r["doc_id"] for r in rows) == list(range(len(texts)))
    by = {}
    for r in rows:
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(texts[r["doc_id"]].encode()) + 16, zlib.crc32(texts[r["doc_id"]].encode()), "rows", None)
        by.setdefault(r["shard"], []).append(r)
    assert sorted(by) == list(range(8)) and {len(v) for v in by.values()} == {37}
    for v in by.values():
        v.sort(key=lambda r: r["slot"])
        assert [r["slot"] for r in v] == list(range(37)) and [r["doc_id"] for r in v] == sorted(r["doc_id"] for r in v)
    cut = sh.cut_links(sh.assign_shards(frame(spark, texts), n_shards=8)).head()
    assert cut["linked"] == 96 and cut["cut"] <= 70
    small = sh.assign_shards(frame(spark, [f"pair {i // 3}" for i in range(60)]), n_shards=5)
    assert sh.cut_links(small).head()["cut"] <= 12


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    out = sh.assign_shards(docs).collect()
    assert len(out) == docs.count() and {r["slot"] for r in out} == {0}
    assert sh.assign_shards(spark.createDataFrame([], SCHEMA)).count() == 0
