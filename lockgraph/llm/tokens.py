"""Token ids by a public byte-level BPE, with a cache of pieces.

The pre-tokenizer of these vocabularies always starts a new piece at a space
that a non-space follows, so a text may be cut there and the cuts encoded by
themselves.  Words repeat, so nearly all cuts come from a cache.
"""

from __future__ import annotations

import os
from functools import cache

#: Cuts longer than this, and cuts beyond this many, are encoded each time.
CACHED_CHARS, CACHED_CUTS = 48, 400_000
#: Slots of the filter that keeps out cuts seen only once so far.
SEEN_SLOTS = 1 << 22


def default_vocabulary() -> str:
    from lockgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[int, int]:
    """The byte-level alphabet: printable bytes are themselves, the others follow from U+0100 on."""
    kept = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in set(kept)]
    return {b: 0x100 + i for i, b in enumerate(others)}


class _SpaceThenWhite(Exception):
    """A space is followed by white space or ends the text: no cut is certain there."""


class _Cuts(dict):
    """Ids by cut; ``lead`` is what stood before it in the text ("" or a space)."""

    def __init__(self, encode, word, lead: str, after: "_Cuts | None" = None):
        self.encode, self.word, self.lead, self.after = encode, word, lead, self if after is None else after
        self.seen = bytearray(SEEN_SLOTS) if after is None else after.seen

    def __missing__(self, cut: str) -> bytes:
        if self.lead and (not cut or cut[0].isspace()):
            raise _SpaceThenWhite
        if "\n" in cut:
            ids = self._lines(cut)
        elif cut.isalpha() and max(cut) < "\u0250":
            ids = self.word(self.lead + cut)
        elif len(cut) > 1 and cut[-1] in ".," and cut[-2] < "\u0250" and cut[:-1].isalpha():
            # A letter run ends where punctuation starts.
            ids = self[cut[:-1]] + self.after[cut[-1]]
        else:
            ids = self.encode(self.lead + cut)
        if len(cut) <= CACHED_CHARS and len(self) < CACHED_CUTS:
            slot = hash(cut) & (SEEN_SLOTS - 1)
            if self.seen[slot]:
                self[cut] = ids
            self.seen[slot] = 1
        return ids

    def _lines(self, cut: str) -> bytes:
        """One line end between two non-spaces is a piece of its own; a loop, since there may be any number."""
        own, at, found = self, 0, []
        end = cut.find("\n")
        while at < end < len(cut) - 1 and not (cut[end - 1].isspace() or cut[end + 1].isspace()):
            found += own[cut[at:end]], self.after["\n"]
            own, at = self.after, end + 1
            end = cut.find("\n", at)
        if end < 0:
            found.append(own[cut[at:]])
        else:  # the line end found last stands next to white space
            found.append(self.encode((self.lead if not at else "") + cut[at:]))
        return b"".join(found)


class PieceEncoder:
    """Ids of a text as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str, special_as_text: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import numpy as np
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        tokenizer.encode_special_tokens = special_as_text
        # The library looks for added tokens before it makes pieces, so a text with one is not cut here.
        self.added = () if special_as_text else tuple(t.content for t in tokenizer.get_added_tokens_decoder().values())

        def whole(text: str) -> bytes:
            return np.array(tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

        letters, model = _byte_letters(), tokenizer.model

        def word(piece: str) -> bytes:
            """For what is one piece to the pre-tokenizer: the merges alone."""
            spelt = piece.encode().decode("latin-1").translate(letters)
            return np.array([t.id for t in model.tokenize(spelt)], dtype="<u4").tobytes()

        self.size = tokenizer.get_vocab_size()
        self.whole, self.first = whole, _Cuts(whole, word, "")
        self.rest = _Cuts(whole, word, " ", after=self.first)

    def encode(self, text: str) -> bytes:
        if any(a in text for a in self.added):
            return self.whole(text)
        first, *rest = text.split(" ")
        try:
            return self.first[first] + b"".join(map(self.rest.__getitem__, rest))
        except _SpaceThenWhite:
            return self.whole(text)


@cache
def encoder(path: str, special_as_text: bool = False) -> PieceEncoder:
    """One per Python worker; workers are reused across tasks.

    ``special_as_text``: the strings of special tokens in a text are ordinary
    text; otherwise they get their own ids, as in a plain call of the library.
    """
    return PieceEncoder(path, special_as_text)
