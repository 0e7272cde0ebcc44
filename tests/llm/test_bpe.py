import hashlib

from relrank import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from relrank.llm import bpe

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
TEXTS = [
    None, "", " ", "\n\n a", "don't we'll I'M", "naïve  façade x　y", "tab\x1cfs\x1f x", "a" * 3000, "ab" * 700 + " z", "日本語 текст 🙂🙃",
    "<|endoftext|>", "x<|endoftext|> y<|endoftext|><|endoftext|>", "1234 ½ ² Ⅷ", "__init__(self):\r\n\treturn  0   ", "\x00\x85​﻿", "don''s 've've",
]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def test_same_as_library(library):
    v = bpe.vocabulary(PATH)
    for text in TEXTS:
        expected = library.encode(text or "", add_special_tokens=False).ids
        packed = v.encode(text)
        assert [int.from_bytes(packed[i : i + 4], "little") for i in range(0, len(packed), 4)] == expected, text
        assert v.decode(packed) == library.decode(expected, skip_special_tokens=False)


def test_scan_and_heap_agree():
    v = bpe.vocabulary(PATH)
    for word in ("thereupon" * 5, "aaaaab" * 12, "xyzzy"):
        ids = [v.byte_id[b] for b in word.encode()]
        assert v._by_scan(list(ids)) == v._by_heap(list(ids))


def test_invalid_ids_and_bytes():
    v = bpe.vocabulary(PATH)
    assert v.decode((70000).to_bytes(4, "little")) == ""
    assert v.decode(v.encode("é")[:4] + v.byte_id[255].to_bytes(4, "little")).endswith("�")


def test_frames(spark, library):
    rows = [(i, t, "clash", b"x") for i, t in enumerate(TEXTS)] + [(1, "", "again", b"x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, decoded string, ids binary")
    out = bpe.decode(bpe.encode(df, PATH), PATH).collect()
    assert len(out) == len(rows) and all(r.decoded == (r.text or "") for r in out)
    for r in bpe.round_trip(df, PATH, keep_ids=True).collect():
        ids = library.encode(TEXTS[r.doc_id] or "", add_special_tokens=False).ids
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(b"".join(i.to_bytes(4, "little") for i in ids)).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256((TEXTS[r.doc_id] or "").encode()).hexdigest()
    assert bpe.round_trip(df.limit(0), PATH).count() == 0
