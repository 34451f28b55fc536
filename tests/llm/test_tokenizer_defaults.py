"""op6's ids are those of the tokenizer at its defaults, also of texts with added tokens or very long white space."""

import zlib

from tokenizers import Tokenizer

from twotier.llm import packing


def test_defaults(spark, tmp_path):
    texts = ["end <|endoftext|> next", "plain text", "<|endoftext|><|endoftext|>", "a" + " " * 1_100_000 + "b", "a" + " " * 90_000 + "b" + "\n" * 50_000, None]
    path = str(tmp_path)
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{path}/documents.parquet")
    model = Tokenizer.from_file(packing.default_tokenizer())
    found = packing.op6_pack_sequences(spark, path).collect()
    for doc, text in enumerate(texts):
        ids = model.encode(text or "", add_special_tokens=False).ids + [0]
        own = sorted((r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in found if r["doc_id"] == doc)
        want = [ids[i : i + 1024] for i in range(0, len(ids), 1024)]
        assert own == [(1024 * i, len(x), zlib.crc32(b"".join(t.to_bytes(4, "little") for t in x)), len(ids)) for i, x in enumerate(want)]
    assert next(r["doc_tokens"] for r in found if r["doc_id"] == 0) == 5
