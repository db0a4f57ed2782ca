"""Syncmer fingerprints against a brute-force reading of the method, hash for hash."""

import hashlib
import random
import re
import struct

import pytest
import xxhash
from pyspark.sql import functions as F

from lockgraph.llm import syncmers

K, S = syncmers.K, syncmers.S


def chained(values):
    seed = 42
    for v in values:
        seed = xxhash.xxh64_intdigest(v if isinstance(v, bytes) else struct.pack("<Q", v & (1 << 64) - 1), seed=seed)
    return seed


def signed(h, bits=64):
    h &= (1 << bits) - 1
    return h - (1 << bits) if h >> (bits - 1) else h


def letters(text):
    out = []
    for word in re.findall(r"[^\x20\x09-\x0D]+", text):
        out += list(word) if len(word) > syncmers.LONGEST_WORD else [word]
    return out


def anchors(text):
    """[(hash, place)] of the runs of K letters with a smallest inner run first or last."""
    hashed = [chained([w.encode()]) for w in letters(text)]
    if len(hashed) < K:
        return [(chained(hashed) & 0xFFFFFFFF, 0)] if hashed else []
    out = []
    for i in range(len(hashed) - K + 1):
        inner = [chained(hashed[i + j : i + j + S]) for j in range(K - S + 1)]
        if min(map(signed, inner)) in (signed(inner[0]), signed(inner[-1])):
            out.append((chained(inner) & 0xFFFFFFFF, i))
    return out


def steps(found):
    if len(found) < 2:
        return {("alone", h) for h, _ in found}
    return {(h, after, j - i) for (h, i), (after, j) in zip(found, found[1:], strict=False)}


def alike(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def expected(rows):
    """All columns of every row; rows in ascending (doc_id, hash of the text)."""
    low = -(1 << 63)
    rows = sorted(((low if i is None else i, signed(xxhash.xxh64_intdigest((t or "").encode(), seed=42)), t or "") for i, t in rows), key=lambda r: r[:2])
    out = []
    for k, (i, _, t) in enumerate(rows):
        after = rows[(k + 1) % len(rows)][2]
        m = len(t) // 4
        edited = t[: len(t) - m] + after[:m]
        own, new, following = anchors(t), anchors(edited), anchors(after)
        text = lambda found: "".join(f"{h:08x}{at:08x}" for h, at in found)
        out.append((str(None if i == low else i), len(t), hashlib.sha256(edited.encode()).hexdigest(), text(own), text(new),
                    round(alike(steps(own), steps(new)), 9), round(alike(steps(own), steps(following)), 9)))
    return sorted(out)


def found(df):
    return sorted((str(r["doc_id"]), *r[1:5], round(r["near_edited"], 9), round(r["near_next"], 9)) for r in syncmers.edited_fingerprints(df).collect())


WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa".split()


def test_every_column_against_brute_force(spark):
    rng = random.Random(4)
    texts = [" ".join(f"w{rng.randrange(5000)}" for _ in range(n)) for n in (900, 700, 3, 1200, 40, 41)]
    texts.insert(2, texts[0][: len(texts[0]) // 2] + texts[1])
    texts += [" ".join(rng.choice(WORDS) + rng.choice(["", ",", "\n"]) for _ in range(rng.randrange(1, 60))) for _ in range(20)]
    texts += [None, "", "   ", "\t x\n", texts[0], "é" * 50, "日本語" * 400, "a" * 31, "a" * 32, "a" * 33, "🙂é" * 30, "one two three four five"]
    rows = list(enumerate(texts)) + [(3, texts[3])] * 2 + [(3, "other text of the same id")] + [(None, "no id")] * 2 + [(None, None)]
    df = spark.createDataFrame([(*r, "clash", 0) for r in rows], "doc_id long, text string, pos string, id long").repartition(3)
    assert found(df) == expected(rows)


def test_one_row_no_row_and_a_very_long_text(spark):
    assert found(spark.createDataFrame([(5, "a b c d e f g h")], "doc_id long, text string")) == expected([(5, "a b c d e f g h")])
    assert syncmers.edited_fingerprints(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    rng = random.Random(1)
    rows = [(0, " ".join(rng.choice(WORDS) for _ in range(60_000))), (1, "x" * 50_000 + "".join(rng.choice("ab") for _ in range(50_000)))]
    assert found(spark.createDataFrame(rows, "doc_id long, text string")) == expected(rows)


def test_anchors_are_context_free_and_matched_by_place(spark):
    rng = random.Random(6)
    passage = [f"w{i}" for i in range(200)]
    around = ["x", "y", "z", *passage, "and", "more"]
    shuffled = [w for i in rng.sample(range(20), 20) for w in passage[10 * i : 10 * i + 10]]
    cut = passage[:100] + passage[120:]
    df = spark.createDataFrame([(" ".join(t),) for t in (passage, around, shuffled, cut)], "t string")
    prints = df.select(syncmers.fingerprint(F.col("t")).alias("p"))
    hashes = [{v >> 32 for v in r[0]} for r in prints.collect()]
    assert hashes[0] <= hashes[1] and 0.3 < len(hashes[0]) / 196 < 0.8
    sets = [set(r[0]) for r in prints.select(syncmers.step_set(F.col("p"))).collect()]
    assert sets[0] <= sets[1]  # moved as a whole: every step is found again
    by_hash, by_place = alike(hashes[0], hashes[2]), alike(sets[0], sets[2])
    assert by_place < by_hash  # the same anchors in another order match less by place
    assert alike(sets[0], sets[3]) > 0.8 and alike(sets[0], {1}) == 0


def test_a_text_without_spaces_has_anchors_all_along(spark):
    rng = random.Random(9)
    text = "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(800))
    rows = [(0, text), (1, "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(800)))]
    got = syncmers.edited_fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).orderBy("doc_id").collect()
    assert len(got[0]["fingerprint"]) > 16 * 200 and got[0]["near_edited"] == pytest.approx(0.6, abs=0.1) and got[0]["near_next"] == 0
