import zlib

import numpy as np
from chroma_rounds import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from chroma_rounds.llm import token_planes as tp
from tests.llm.helpers import SCHEMA, frame, odd_frame, odd_texts

PATH = _tokenizer_assets.path("word_bpe_49k.json")


@pytest.mark.parametrize("planes", ["bit", "byte"])
@pytest.mark.parametrize("n", [0, 1, 9, 64, 1000])
def test_planes_round_trip(planes, n):
    ids = np.random.default_rng(n).integers(0, 2**32, n, dtype=np.uint32)
    sizes, body = tp.pack(ids, planes, 64)
    assert (tp.unpack(n, sizes, body, planes, 64) == ids).all()


def test_digest_equals_direct_encoding(spark):
    texts = odd_texts()
    got = {r["doc_id"]: r for r in tp.token_digest(tp.write_token_segments(frame(spark, texts), PATH, segment_ids=500)).collect()}
    start, t = 0, Tokenizer.from_file(PATH)
    for i, text in enumerate(texts):
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert len(got) == len(texts)


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_every_text_of_a_table_and_other_tokenizers(spark, name):
    path = _tokenizer_assets.path(name)
    texts = [r["text"] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").orderBy("doc_id").collect()]
    t = Tokenizer.from_file(path)
    added = [x.content for x in t.get_added_tokens_decoder().values()]
    texts += [f"a {x}b {x.upper()} C {x}" for x in added] + ["I don't, I'LL.x", "İstanbul ǅ ﬁ ẞ e\u0301 x\u00a0y\u2003z \u0301 a", "tab\tnew\nline\r\x0b\x0c.", "x" * 5000, "1234.5,6"]
    got = {r["doc_id"]: r for r in tp.token_digest(tp.write_token_segments(frame(spark, texts), path)).collect()}
    want = [np.array([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4") for x in texts]
    assert [got[i]["ids_crc32"] for i in range(len(texts))] == [zlib.crc32(w.tobytes()) for w in want]


def test_short_cuts_are_taken_where_the_file_allows_them():
    import json

    spec = json.load(open(PATH))
    assert tp.parted_by_blanks(spec)
    assert not tp.parted_by_blanks(json.load(open(_tokenizer_assets.path("byte_bpe_50k.json"))))
    assert not tp.parted_by_blanks({**spec, "normalizer": None}) and not tp.parted_by_blanks({**spec, "pre_tokenizer": {"type": "ByteLevel"}})


def test_odd_and_empty_tables(spark):
    docs = odd_frame(spark)
    assert tp.token_digest(tp.write_token_segments(docs, PATH)).count() == docs.count()
    assert tp.token_digest(tp.write_token_segments(spark.createDataFrame([], SCHEMA), PATH)).count() == 0
