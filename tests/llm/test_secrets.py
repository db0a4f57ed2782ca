"""Secret scans: hostile runs, fixed patterns against a plain reading of them, planted random strings."""

import hashlib
import random
import re
import string
import time

import pytest

from lockgraph.llm import secrets

RANKS = None


def spans(text):
    base = secrets.base_spans(text)
    return base, secrets.random_spans(text, base, RANKS or secrets.default_ranks())


HOSTILE = [
    "1" * 34 + "_", "1" * 30 + "a_", "a" * 60 + "_", "abcdefghij" * 5 + "-", "A" * 400 + "==", "1" * 1_000_000 + "_",
    "a" * 1_000_000 + "_", "ab" * 500_000 + "-", "-a" * 500_000, "abc-" * 250_000, "0" * 999_999 + "x", "x/" * 500_000,
    ("abcdefab" * 3 + " ") * 40_000, "password" * 125_000, "secret    " * 100_000, "Ab" * 500_000, "AKIA" * 250_000,
    "123e4567-e89b-12d3-a456-426614174000" * 25_000,
]


@pytest.mark.parametrize("text", HOSTILE, ids=lambda t: f"{t[:8]}x{len(t)}")
def test_hostile_runs_take_linear_time(text):
    spans("warm up " + "x1" * 20)
    began = time.process_time()
    spans(text)
    assert time.process_time() - began < 4  # about half a second each; the old pattern never came back


def plain_base(text):
    """The contract read literally, a character at a time where that is possible."""
    out = []
    for m in re.finditer(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.ASCII):
        if len(m[2]) >= 6:
            out.append((m.start(), m.end(), "assign"))
    for kind, word, least in (("access", r"AKIA[A-Z0-9]+", 20), ("hex", r"[0-9a-f]+", 24)):
        out += [(m.start(), m.end(), kind) for m in re.finditer(word, text) if len(m[0]) >= least]
    return out


def test_base_spans_against_a_plain_reading():
    rng = random.Random(8)
    bits = ["password", "PassWd", "secret", "token", "api_key", "APIKEY", "=", ":", " = ", '": "', "' ", "AKIA", "A1" * 8, "AKIA" + "Z9" * 9,
            "0af1" * 6, "0af1" * 5, "deadbeef", "é", "\n", " ", "x.y-z/", "hunter2", "K", "ſecret=abcdefg", "a" * 24]
    some = 0
    for _ in range(3000):
        text = "".join(rng.choice(bits) for _ in range(rng.randrange(1, 25)))
        got = sorted(secrets.base_spans(text))
        assert got == sorted(plain_base(text))
        some += bool(got)
    assert some > 1000


def draw(rng, letters, n):
    return "".join(rng.choice(letters) for _ in range(n))


def test_planted_random_strings_are_found_and_plain_text_is_not():
    rng = random.Random(11)
    words = "the quick brown fox jumps over user_account_settings internationalization documents/projects/customers 2024-01-15".split()
    kinds = {
        "lower": (string.ascii_lowercase, 0.9), "letters": (string.ascii_letters, 0.99), "alnum": (string.ascii_letters + string.digits, 0.99),
        "base64": (string.ascii_letters + string.digits + "+/", 0.99), "upper": (string.ascii_uppercase + string.digits, 0.99),
    }
    for name, (letters, least) in kinds.items():
        hits = 0
        for i in range(150):
            key = draw(rng, letters, 24 + i % 17)
            text = " ".join([*rng.choices(words, k=8), key, *rng.choices(words, k=8)])
            hits += any(text[s:e] == key for s, e, _ in spans(text)[1])
        assert hits >= least * 150, (name, hits)
    plain = " ".join(rng.choices(words, k=5000))
    assert spans(plain)[1] == []
    digests = " ".join(draw(rng, "0123456789ABCDEF", n) for n in secrets.DIGEST_LENGTHS)
    ids = "123E4567-E89B-12D3-A456-426614174000 order_number_2024-01-15_page_0012"
    assert spans(digests)[1] == [] and spans(ids)[1] == []


def test_words_the_vocabulary_does_not_know_are_no_name():
    assert spans("qzxkvbnm-wrtplkjh-gfdszxcvq")[1] and not spans("settings-account-documents")[1]
    key = "aB3dE5fG7hJ9kL1mN2pQ"
    text = f"123e4567-e89b-12d3-a456-426614174000{key}"
    assert any(key in text[s:e] for s, e, _ in spans(text)[1])


def test_scan_of_a_table_equals_the_spans_of_its_texts(spark):
    rng = random.Random(2)
    rows = []
    for i in range(60):
        key = draw(rng, string.ascii_letters + string.digits, 22)
        rows.append((i // 2, f"é 日 {key} password: {key[:8]} {'0af1' * 7} AKIA{'Q7' * 9}" if i % 3 else None, "clash"))
    rows.append((None, "", "clash"))
    rows.append((7, "long " * 300_000 + "token=abcdef", "clash"))
    df = spark.createDataFrame(rows, "doc_id long, text string, spans string").repartition(4)
    got = sorted(tuple(map(str, r)) for r in secrets.scan(df).collect())
    want = []
    for i, t, _ in rows:
        base, more = spans(t or "")
        n = [sum(k == kind for _, _, k in base) for kind in ("assign", "access", "hex")]
        want.append((i, *n, hashlib.sha256(secrets.joined(base).encode()).hexdigest(), secrets.joined(base + more), len(more)))
    assert got == sorted(tuple(map(str, w)) for w in want)
