"""Byte-level BPE encoding with a per-process memory of pre-tokens.

Byte-level BPE never merges across pre-token borders, so a text's ids are the ids of its
pre-tokens one after another. Every distinct pre-token is encoded by the ``tokenizers`` library
once per worker and its ids are kept as little-endian unsigned 32-bit bytes; a text then costs one
regular-expression split, one dictionary look-up a pre-token and one join. The vocabulary's added tokens,
such as an end-of-text mark, are matched before the pre-token split; a text that holds one is encoded whole by the library.
"""

from __future__ import annotations

import ctypes
import re
from array import array

DEFAULT_VOCABULARY = "byte_bpe_50k.json"
MEMORY_ENTRIES = 400_000

# The usual pre-token split in terms of the standard library's faster engine; the two classes differ
# only on numbers that are no decimal digits and on four separators, which WIDE finds.
FAST = re.compile(r" ?[^\W\d_]+|'(?:[stmd]|re|ve|ll)| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+").findall
WIDE = re.compile(r"[^\W\d_a-zA-ZÀ-ɏ]|[\x1c-\x1f]").search
WIDE_ASCII = re.compile(r"[\x1c-\x1f]").search


def vocabulary_path(name: str = DEFAULT_VOCABULARY) -> str:
    """Where a public vocabulary file lies; the same package is installed on every worker."""
    from offerloom import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> dict[int, str]:
    """Byte-level BPE writes printable Latin-1 bytes as themselves and the others from code point 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(256 + i) for i, b in enumerate(rest)}


class Memory(dict):
    """Ids by pre-token; ``make`` gives those of an unknown one, which is remembered while there is room."""

    def __init__(self, make, room: int):
        super().__init__()
        self.make, self.room = make, room

    def __missing__(self, piece: str) -> bytes:
        ids = self.make(piece)
        if len(self) < self.room:
            self[piece] = ids
        return ids


class PieceEncoder:
    """Encodes whole texts to id bytes; ``memory`` bounds the number of remembered pre-tokens."""

    def __init__(self, path: str | None = None, memory: int = MEMORY_ENTRIES):
        from offerloom import _tokenizer_assets
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path or vocabulary_path())
        self.tokenize = self.tokenizer.model.tokenize
        self.wide_split = regex.compile(_tokenizer_assets.PATTERN).findall
        self.letters = byte_letters()
        self.space = self.letters[32]
        self.known = Memory(self.piece, memory)
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]

    def piece(self, piece: str) -> bytes:
        if piece.isascii() and piece.isprintable():
            mapped = piece.replace(" ", self.space)
        else:
            mapped = piece.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.letters)
        tokens = self.tokenize(mapped)
        if len(tokens) == 1:
            return tokens[0].id.to_bytes(4, "little")
        return array("I", [t.id for t in tokens]).tobytes()

    def encode(self, text: str | None) -> bytes:
        """Ids of a whole text as little-endian unsigned 32-bit bytes; nothing for null or empty."""
        if not text:
            return b""
        for token in self.added:
            if token in text:
                return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()
        wide = WIDE_ASCII(text) if text.isascii() else WIDE(text)
        return b"".join(map(self.known.__getitem__, self.wide_split(text) if wide else FAST(text)))


_encoders: dict = {}


def encoder(path: str | None = None) -> PieceEncoder:
    """The worker's one encoder for a vocabulary file."""
    if path not in _encoders:
        _encoders[path] = PieceEncoder(path)
    return _encoders[path]


def trim() -> None:
    """Hands freed memory back to the system, where the C library can."""
    give = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if give:
        give(0)


def release() -> None:
    """Forgets all encoders: workers outlive stages, and other stages need the room."""
    if _encoders:
        _encoders.clear()
        trim()
