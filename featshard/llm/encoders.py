"""Exact, cached use of the public tokenizers.

Both vocabularies split a text into pre-tokens before any merge and never merge across
them, so the ids of a text are the ids of its pre-tokens in a row.  A worker therefore asks
the library once per distinct pre-token and keeps the answer (bounded; emptied when full).
Texts with characters outside a plain range, or with a string the library treats as a
special token, are passed to the library whole."""

from __future__ import annotations

import os
import re
from array import array

import numpy as np

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Characters whose class, case and normal form Python and the library agree on.
_PLAIN = (
    "\t\n\r\x20-\x7e\xa1-\xb1\xb4-\xb8\xba\xbb\xbf-įı-ſ"
    "‐-‧‰-⁞€"
)
_ODD = re.compile(f"[^{_PLAIN}]|<\\|")
# The pre-token patterns of the two vocabularies, for plain characters.
_SPLITS = {
    "byte": re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+"),
    "word": re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+"),
}
#: Byte-level vocabularies write each byte as one character: printable ones as themselves, the
#: others as the characters from U+0100 on.
_SELF = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
_BYTE_CHARS = {b: 0x100 + i for i, b in enumerate(b for b in range(256) if b not in _SELF)}
_SPACE = chr(_BYTE_CHARS[0x20])
_KEPT = 600_000
_encoders: dict[str, "Encoder"] = {}


def is_plain(text: str) -> bool:
    return not _ODD.search(text)


def vocabulary(name: str) -> str:
    from featshard import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encoder(path: str) -> "Encoder":
    """The worker's encoder for the vocabulary file at ``path``."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


class Known(dict):
    """Answers by piece; a new piece is worked out once and kept while there is room. What comes
    first holds the frequent pieces, so a full table stays; only after as many misses as would fill
    it three times over (other kinds of text, by then) does it start again."""

    def __init__(self, work, room: int = _KEPT):
        super().__init__()
        self.work, self.room, self.missed = work, room, 0

    def __missing__(self, piece):
        found = self.work(piece)
        if len(self) < self.room:
            if len(piece) <= 64:
                self[piece] = found
        else:
            self.missed += 1
            if self.missed > 3 * self.room:
                self.clear()
                self.missed = 0
        return found


class Encoder:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.path = path
        self.library = Tokenizer.from_file(path)
        self.merge = self.library.model.tokenize
        self.lower = self.library.normalizer is not None
        self.split = _SPLITS["word" if self.lower else "byte"].findall
        self.packed_of = Known(lambda piece: array("i", self.piece_ids(piece)).tobytes())
        self.whole: frozenset[str] | None = None
        self.count_of: Known | None = None

    def pieces(self, text: str | None) -> list[str] | None:
        """Pre-tokens of a plain text; None for one that the library must see whole."""
        if not text:
            return []
        return None if _ODD.search(text) else self.split(text.lower() if self.lower else text)

    def piece_ids(self, piece: str) -> list[int]:
        """Ids of one pre-token, straight from the library's merge model."""
        if piece.isascii() and piece.isprintable():  # of these only the space is written otherwise
            return [x.id for x in self.merge(piece.replace(" ", _SPACE))]
        return [x.id for x in self.merge(piece.encode().decode("latin-1").translate(_BYTE_CHARS))]

    def packed(self, text: str | None) -> bytes:
        """Ids of a whole text (none for null) as little-endian 32-bit integers."""
        p = self.pieces(text)
        if p is None:
            return np.array(self.library.encode(text, add_special_tokens=False).ids, dtype="<i4").tobytes()
        return b"".join(map(self.packed_of.__getitem__, p))

    def ids(self, text: str | None) -> list[int]:
        return np.frombuffer(self.packed(text), dtype="<i4").tolist()

    def prove_whole_tokens(self) -> frozenset[str]:
        """Vocabulary strings that are one pre-token and that the library, given them alone,
        encodes as exactly one token: a pre-token equal to one of them counts as one."""
        if self.whole is None:
            decode = self.library.decode
            texts = [s for s in (decode([i]) for i in range(self.library.get_vocab_size())) if s and "\ufffd" not in s]
            single = [s for s in texts if self.pieces(s) == [s]]
            coded = self.library.encode_batch(single, add_special_tokens=False)
            self.whole = frozenset(s for s, e in zip(single, coded) if len(e.ids) == 1)
        return self.whole

    def count(self, text: str | None) -> int:
        """Tokens of a whole text: proven whole tokens count one, only the rest is merged."""
        p = self.pieces(text)
        if p is None:
            return len(self.library.encode(text, add_special_tokens=False).ids)
        if self.count_of is None:
            whole = self.prove_whole_tokens()
            self.count_of = Known(lambda piece: 1 if piece in whole else len(self.piece_ids(piece)))
            self.count_of.update(dict.fromkeys(whole, 1))
        return sum(map(self.count_of.__getitem__, p))
