import hashlib
import random
import struct

from countgrove import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from countgrove.llm.bpe import Codec, encode_decode

PATH = _tokenizer_assets.path("word_bpe_49k.json")


@pytest.fixture(scope="module")
def both():
    with open(PATH, encoding="utf-8") as f:
        return Codec(f.read()), Tokenizer.from_file(PATH)


def ids(codec, text):
    raw = codec.encode(text)
    return list(struct.unpack(f"<{len(raw) // 4}I", raw))


def test_as_the_library(both, spark, data):
    codec, library = both
    texts = [r[0] for r in spark.read.parquet(f"{data}/documents.parquet").select("text").collect()]
    texts += ["", " ", "<|endoftext|> a<|startoftext|>", "ΑΣ ΣΑΣ.", "don't I'LL 'Sx", "É é ﬁ ß", "日本語 123 ４５", "😀😀a", "x" * 3000, "ab" * 2000 + "é" * 500, "a\u0085b\x1cc", "½ ² ٣"]
    rng = random.Random(2)
    texts += ["".join(rng.choice("abcé'.! 12ßñ\n") for _ in range(80)) for _ in range(200)]
    for t in texts:
        e = library.encode(t, add_special_tokens=False)
        assert ids(codec, t) == e.ids, t[:80]
        assert codec.decode(codec.encode(t)) == library.decode(e.ids, skip_special_tokens=False)


def test_no_token_spans_a_cut(both):
    codec, _ = both
    parts = codec.cuts("strange'wörd😀x".encode())
    assert b"".join(parts) == "strange'wörd😀x".encode() and len(parts) > 1
    inside = {t.removesuffix("</w>") for t in codec.ids}
    for a, b in zip(parts, parts[1:]):
        pair = codec.symbols[a[-1]] + codec.symbols[b[0]]
        assert not any(pair in t for t in inside)


def test_long_and_short_rows_merge_alike(both):
    codec, _ = both
    for w in ("international", "thththththth", "aaaaaaaaaa", "zqzqzq"):
        row = [codec.ids[c] for c in w[:-1]] + [codec.ids[w[-1] + "</w>"]]
        assert codec._few(list(row)) == codec._many(list(row))


def test_rows(spark):
    df = spark.createDataFrame([(1, "Hello you", 5), (2, None, 6), (None, "", 7), (1, "Hello you", 5)], "doc_id bigint, text string, ids int")
    out = encode_decode(df, PATH, columns=("n_tokens", "ids", "ids_sha256", "decoded", "decoded_sha256")).collect()
    assert [r["n_tokens"] for r in out] == [2, 0, 0, 2] and out[0]["decoded"] == "hello</w> you</w>"
    assert out[1]["ids_sha256"] == hashlib.sha256(b"").hexdigest() and out[2]["doc_id"] is None
    assert out[0]["ids_sha256"] == hashlib.sha256(struct.pack("<2I", *out[0]["ids"])).hexdigest()
    assert encode_decode(df.limit(0), PATH).count() == 0
