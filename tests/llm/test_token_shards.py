import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from noisyrank.llm import token_shards as T


def brute(rows):
    library, start, out = Tokenizer.from_file(T.default_tokenizer()), 0, []
    for doc, text in sorted(rows, key=lambda r: r[0]):
        ids = library.encode(text or "", add_special_tokens=False).ids + [0]
        out.append((doc, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


def test_query_on_documents_equals_brute_force(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    assert sorted(tuple(r) for r in T.op3_token_shards(spark, sf).collect()) == brute(rows)


def test_edges(spark, monkeypatch):
    rows = [(-5, None), (3, ""), (8, "a  b\t c \n"), (9, "x<|endoftext|> y"), (9, "x<|endoftext|> y"), (1 << 40, "word " * 60000), (12, "日本 語 ​x\x1c y")]
    docs = spark.createDataFrame([(i, t, "extra") for i, t in rows], "doc_id long, text string, path string")
    manifest = T.write_shards(docs, T.default_tokenizer())
    assert sorted(tuple(r) for r in T.read_shards(manifest).collect()) == brute(rows)
    assert T.read_shards(T.write_shards(docs.limit(0), T.default_tokenizer())).count() == 0
    with pytest.raises(Exception, match="without an id"):
        T.write_shards(spark.createDataFrame([(None, "x")], "doc_id long, text string"), T.default_tokenizer())


def test_keyed_access():
    ids = np.array([-4, 7, 7, 7, 90], dtype=np.int64)
    lengths = np.array([2, 1, 3, 0, 1])
    shard = T.TokenShard(T.shard_bytes(ids, lengths, np.arange(7, dtype="<u2").tobytes(), 2))
    assert shard.get(-4).tolist() == [0, 1] and shard.get(7, 1).tolist() == [3, 4, 5] and shard.get(90).tolist() == [6]
    assert shard.get(8) is None and shard.get(7, 3) is None


@settings(max_examples=40, deadline=None)
@given(st.sets(st.integers(-(2**63), 2**63 - 1), max_size=300))
def test_perfect_hash_is_minimal(keys):
    keys = np.array(sorted(keys), dtype=np.int64).view(np.uint64)
    assert sorted(T.PerfectHash.of(keys).find(keys).tolist()) == list(range(len(keys)))


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet=" \n\t\x1c\x85\xa0 ab1'sé.<|>日²_\u0301", max_size=30))
def test_pieces_between_spaces_are_encoded_apart(text):
    tokens = T.Tokens(T.default_tokenizer(), 0)
    assert tokens.apart
    assert np.frombuffer(tokens.encode([text])[0], tokens.kind).tolist() == tokens.library.encode(text, add_special_tokens=False).ids + [0]
