"""Token ids against a tokenizer of the library that nothing here has touched."""

import random
import zlib

from pyspark.sql import functions as F

from lockgraph.llm import packing, token_files
from lockgraph.llm.tokens import default_vocabulary, encoder

TEXTS = [
    "<|endoftext|>", "a <|endoftext|> b", "x<|endoftext|><|endoftext|>\n", "<|endoftext|", "<|END|>", " <|endoftext|>", "plain words, no more.",
    "", None, "é日本 \t\n mixed\x85white", "word " * 120_000, "no_space" * 20_000,
]


def plain():
    from tokenizers import Tokenizer

    fresh = Tokenizer.from_file(default_vocabulary())
    return lambda text: fresh.encode(text or "", add_special_tokens=False).ids


def as_bytes(ids):
    return b"".join(i.to_bytes(4, "little") for i in ids)


def test_ids_are_those_of_a_plain_call():
    ids, e = plain(), encoder(default_vocabulary())
    for text in TEXTS:
        assert e.encode(text or "") == as_bytes(ids(text))
    assert ids("<|endoftext|>") == [50256]
    apart = encoder(default_vocabulary(), special_as_text=True)
    assert len(apart.encode("<|endoftext|>")) > 4 and apart.encode("a b") == e.encode("a b")
    rng = random.Random(3)
    bits = ["<|endoftext|>", "<|", "|>", " ", "\n", "a", "Ab", "1", ",", "é", "  "]
    for _ in range(400):
        text = "".join(rng.choices(bits, k=rng.randrange(1, 12)))
        assert e.encode(text) == as_bytes(ids(text))


def test_files_and_packing_hold_special_and_very_long_texts(spark):
    ids = plain()
    rows = [(i, t, "clash", 0, 0) for i, t in enumerate(TEXTS)]
    df = spark.createDataFrame(rows, "doc_id long, text string, ids string, length long, start long").repartition(3)
    start, want = 0, []
    for i, t in enumerate(TEXTS):
        own = as_bytes([*ids(t), 2])
        want.append((i, start, len(own) // 4, zlib.crc32(own)))
        start += len(own) // 4
    got = token_files.round_trip(df).select("doc_id", "start", "n_tokens", "ids_crc32")
    assert sorted(map(tuple, got.collect())) == want
    packed = packing.pack(df).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset").collect()
    cut = {i: as_bytes([*ids(t), 0]) for i, t in enumerate(TEXTS)}
    for r in packed:
        piece = cut[r["doc_id"]][4 * r["start"] : 4 * (r["start"] + r["length"])]
        assert zlib.crc32(piece) == r["ids_crc32"] and 0 < r["length"] <= 2048
    assert {i: sum(r["length"] for r in packed if r["doc_id"] == i) for i in cut} == {i: len(b) // 4 for i, b in cut.items()}
    empty = df.filter(F.lit(False))
    assert token_files.round_trip(empty).count() == 0 and packing.pack(empty).count() == 0
