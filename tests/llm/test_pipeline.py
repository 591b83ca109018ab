import random
import zlib

import numpy as np
from chroma_rounds import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline as cp
from chroma_rounds.llm import line_quality as lq
from chroma_rounds.llm import mixing as mx
from chroma_rounds.llm import ngram_join as nj
from tests.llm.helpers import WORDS, frame, odd_frame, text
from tests.llm.test_decontaminate import brute as contaminated
from tests.llm.test_line_quality import corpus
from tests.llm.test_ngram_join import brute as grouped


def test_stages_against_plain_code(spark, tmp_path):
    rng = random.Random(9)
    texts, labels = corpus(120)
    item = " ".join(rng.choice(WORDS) for _ in range(20))
    texts += [texts[3] + " end", text(rng) + " " + item, text(rng), None, texts[4]]
    for name, df in (("documents", frame(spark, texts)), ("labels", spark.createDataFrame(labels, "doc_id long, quality int, toxic int")), ("benchmark", spark.createDataFrame([(1, item)], "item_id long, text string"))):
        df.write.parquet(f"{tmp_path}/{name}.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns, rows = docs.columns, dict(enumerate(texts))

    field = lq.train_field(docs, spark.read.parquet(f"{tmp_path}/labels.parquet"))
    want = {k: t for k, t in rows.items() if field.scores([t])[0][0] >= 0.7}
    outs = []
    for k, (_, stage) in enumerate(cp.STAGES):
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        outs.append(docs)
    assert all(o.columns == columns for o in outs[:-1])
    got = lambda o: {r["doc_id"]: r["text"] for r in o.collect()}
    assert got(outs[0]) == want and len(want) < len(rows)
    order = sorted(want)
    groups = grouped([want[k] for k in order])
    want = {k: want[k] for i, k in enumerate(order) if groups[i][1] == i}
    assert got(outs[1]) == want
    want = {k: t for k, t in want.items() if not contaminated(t, [(1, item)])[4]}
    assert got(outs[2]) == want and len(want) < len(got(outs[1]))
    assert got(outs[3]) == want
    place = {r["doc_id"]: r["position"] for r in mx.mixed(outs[2]).collect()}
    t, start = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), 0
    final = {r["doc_id"]: r for r in outs[4].collect()}
    for k in sorted(want, key=place.get):
        ids = np.array([*t.encode(want[k] or "", add_special_tokens=False).ids, 1], "<u4")
        assert (final[k]["start"], final[k]["n_tokens"], final[k]["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert len(final) == len(want)
    assert sorted(map(tuple, cp.run(spark, str(tmp_path)).collect())) == sorted(map(tuple, outs[4].collect()))


def test_stages_on_odd_tables(spark, tmp_path):
    odd_frame(spark).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, "nothing of this")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for k, (_, stage) in enumerate(cp.STAGES):
        out = stage(spark, docs, str(tmp_path))
        assert 0 < out.count() <= docs.count()
        if k < 4:
            assert out.columns == docs.columns
    assert nj.one_of_each(docs).count() == docs.count() - 3
    assert cp.quality(spark, docs, str(tmp_path)).count() == docs.count()  # no labels: nothing to reject by
    assert cp.run(spark, str(tmp_path)).count() == docs.count() - 3


def test_stages_on_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (2, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for k, (_, stage) in enumerate(cp.STAGES):
        out = stage(spark, docs, str(tmp_path))
        assert out.count() == 0 and (k == 4 or out.columns == docs.columns)
    assert cp.run(spark, str(tmp_path)).count() == 0
