"""Secret scans: fixed patterns, and strings that a tokenizer finds costly.

A byte-pair vocabulary spends few tokens on text it was made for and many on
random characters.  A run of key-like characters, or a part or window of it, with
few characters per token is therefore a likely secret, unless it is a digest of a
usual length, a UUID, or a name made of words that the vocabulary knows; runs of
letters or of digits alone are judged as any other.  Patterns with fixed shapes are
found besides, and stay whatever the test says.  Time is linear in the text.

Defined cases: a null text is empty and has no spans; spans count code points,
ends exclusive; repeated rows are scanned alike; very long texts are scanned in
full; other columns are passed over.
"""

from __future__ import annotations

import itertools
import re
from functools import cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.llm.common import text_or_empty

#: The kinds in their order, and their patterns.
KINDS = ("assign", "access", "hex", "random")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")

#: A run is judged from this length on, and is random below this many characters per token.
SHORTEST = 20
RUN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
#: What lies between marks; a window with more marks than a random one is likely to have is a date, a path or a list.
PART, MARKS, MOST_MARKS = re.compile(r"[A-Za-z0-9]{20,}"), "+/_=-", 3
MOST_CHARS_PER_TOKEN = 2.0
DIGEST_LENGTHS = (32, 40, 56, 64, 96, 128)
UUID = re.compile(r"[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}")
HEX_RUN = re.compile(r"[0-9a-fA-F]+")
#: A name's pieces: words in one case, numbers, marks.  The pieces of a run are told apart in one way only.
PIECE = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+|[-_/+=]")
SHORTEST_WORD, LONGEST_NUMBER = 3, 4


def default_ranks() -> str:
    from lockgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@cache
def _encoding(path: str):
    import base64

    from lockgraph import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("plain", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns, leftmost and not overlapping within a kind."""
    found = []
    low = text.lower()
    if any(k in low for k in ("passw", "secret", "token", "api")):
        found += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text)]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return found


def token_ends(run: str, ranks: str) -> list[int]:
    """Where the tokens of a run end; a run is ASCII, so bytes are characters."""
    encoding = _encoding(ranks)
    return list(itertools.accumulate(map(len, encoding.decode_tokens_bytes(encoding.encode_ordinary(run)))))


def is_digest_or_id(run: str) -> bool:
    """A digest of a usual length, or a UUID, from end to end."""
    return bool(len(run) in DIGEST_LENGTHS and HEX_RUN.fullmatch(run) or UUID.fullmatch(run))


def is_name(run: str, ends: list[int]) -> bool:
    """Words that the vocabulary knows, short numbers, and single marks between them.

    One pass: each piece is looked at once, and so is each token.
    """
    at, marked = 0, True
    for m in PIECE.finditer(run):
        first, last = run[m.start()], m.end()
        if first in MARKS:
            if marked:
                return False
            marked = True
            continue
        marked = False
        if first.isdigit():
            if last - m.start() > LONGEST_NUMBER:
                return False
            continue
        while ends[at] <= m.start():
            at += 1
        stop = at
        while ends[stop] < last:
            stop += 1
        if last - m.start() < max(SHORTEST_WORD, MOST_CHARS_PER_TOKEN * (stop - at + 1)):
            return False
        at = stop
    return not marked


def is_costly(chars: int, tokens: int) -> bool:
    return chars < MOST_CHARS_PER_TOKEN * tokens


def random_windows(run: str, lo: int, hi: int, ends: list[int]) -> list[tuple[int, int]]:
    """Ranges of run[lo:hi] that windows of SHORTEST characters with few marks and many tokens cover."""
    if hi - lo < SHORTEST:
        return []
    import numpy as np

    starts = np.arange(lo, hi - SHORTEST + 1)
    # Tokens that begin before a place; those that a window touches follow from both its ends.
    begun = np.searchsorted(np.array([0, *ends[:-1]]), np.arange(lo, hi + 1), side="left")
    inside = np.array([0, *ends[:-1]])
    cut = np.isin(starts, inside, assume_unique=True)
    tokens = begun[SHORTEST:] - begun[: len(starts)] + ~cut
    marks = np.concatenate([[0], np.cumsum(np.isin(np.frombuffer(run[lo:hi].encode(), np.uint8), np.frombuffer(MARKS.encode(), np.uint8)))])
    hits = starts[(tokens * MOST_CHARS_PER_TOKEN > SHORTEST) & (marks[SHORTEST:] - marks[:-SHORTEST] <= MOST_MARKS)]
    if not len(hits):
        return []
    gaps = np.flatnonzero(np.diff(hits) > SHORTEST)
    return list(zip(hits[np.r_[0, gaps + 1]].tolist(), (hits[np.r_[gaps, len(hits) - 1]] + SHORTEST).tolist(), strict=True))


def random_parts(run: str, ranks: str) -> list[tuple[int, int]]:
    """(start, end) of what is random in a run: all of it, else parts between marks, else windows.

    What stands beside a key in its run, as a path does, would hide it in the
    ratio of the whole.
    """
    if is_digest_or_id(run):
        return []
    ends = token_ends(run, ranks)
    if is_name(run, ends):
        return []
    if is_costly(len(run), len(ends)):
        return [(0, len(run))]
    found, at = [], 0
    for m in PART.finditer(run):
        known = is_digest_or_id(m[0])
        if known or is_costly(len(m[0]), len(token_ends(m[0], ranks))):
            found += [] if known else [m.span()]
            found += random_windows(run, at, m.start(), ends)
            at = m.end()
    return sorted(found + random_windows(run, at, len(run), ends))


def random_spans(text: str, taken: list[tuple[int, int, str]], ranks: str) -> list[tuple[int, int, str]]:
    """Random strings in runs, where no other span and no UUID lies."""
    found = []
    others = sorted((s, e) for s, e, _ in taken)
    reach = list(itertools.accumulate((e for _, e in others), max))
    first = 0  # of the other spans, those before it end before the run
    for m in RUN.finditer(text):
        lo, hi = m.span()
        while first < len(others) and reach[first] <= lo:
            first += 1
        cut = [u.span() for u in UUID.finditer(text, lo, hi)]
        k = first
        while k < len(others) and others[k][0] < hi:
            cut.append(others[k])
            k += 1
        at = lo
        for s, e in [*sorted(cut), (hi, hi)]:
            if s - at >= SHORTEST:
                found += [(at + a, at + b, "random") for a, b in random_parts(text[at:s], ranks)]
            at = max(at, e)
    return found


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in sorted(spans, key=lambda x: (x[0], KINDS.index(x[2]))))


def scan(docs: DataFrame, ranks: str | None = None) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random for every document; moves no row."""
    ranks = ranks or default_ranks()
    names = ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random"]

    def run(batches):
        import hashlib

        import pyarrow as pa

        for batch in batches:
            out = []
            for text in batch.column(1).to_pylist():
                base = base_spans(text)
                more = random_spans(text, base, ranks)
                count = [sum(k == kind for _, _, k in base) for kind in KINDS[:3]]
                out.append((*count, hashlib.sha256(joined(base).encode()).hexdigest(), joined(base + more), len(more)))
            columns = list(zip(*out, strict=True)) if out else [()] * 6
            types = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, columns, types)], names)

    texts = docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text"))
    return texts.mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long")


def mask(text: str, ranks: str | None = None, fill: str = "[secret:{}]") -> str:
    """``text`` with each span replaced by the name of its kind."""
    base = base_spans(text)
    out, at = [], 0
    for s, e, k in sorted(base + random_spans(text, base, ranks or default_ranks())):
        if s >= at:
            out += [text[at:s], fill.format(k)]
        at = max(at, e)
    return "".join(out) + text[at:]
