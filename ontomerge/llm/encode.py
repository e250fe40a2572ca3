"""Exact token ids at several times the library's speed.

A text is cut at places that are token boundaries for the tokenizer whatever stands around them; each distinct
piece goes through the `tokenizers` library once per worker and is then looked up. Texts that hold a special
token's string go to the library whole, since such a string changes how the white space before it is cut.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable
from functools import lru_cache

import numpy as np

from ontomerge.llm.common import holding

#: The code points with the Unicode property White_Space.
WHITE = "\t-\r \x85\xa0  -     　"
#: Latin letters in which a run of letters may be recognised, and marks that always end such a run.
LATIN = "A-Za-z\xc0-\xd6\xd8-\xf6\xf8-\xff"
STOPS = ".,;:!?"
#: Pieces in each of two generations that a worker keeps; when the newer is full, it becomes the older. About 0.2 kB each.
CACHE_ENTRIES = 600_000
#: Pieces longer than this are encoded each time.
CACHE_CHARS = 48

KEEPS_SPACE = re.compile(f" ?[{LATIN}]+(?=[{STOPS}{WHITE}]|\\Z)|[{STOPS}]+(?=[{WHITE}]|\\Z)| ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")
DROPS_SPACE = re.compile(f"[{LATIN}]+(?=[{STOPS}{WHITE}]|\\Z)|[{STOPS}]+(?=[{WHITE}]|\\Z)|[^{WHITE}]+")


#: Pieces that are one run of Latin letters: one token run for either kind of tokenizer, so they can skip its cutting.
LETTERS = re.compile(f" ?[{LATIN}]+")


def vocabulary_path(name: str) -> str:
    from ontomerge import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> dict[int, str]:
    """The byte-level alphabet: printable Latin-1 characters stand for their bytes, the others move to 256 and on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    moved = [b for b in range(256) if b not in set(shown)]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(moved)}


class Pieces(dict):
    """Piece -> its ids as bytes, filled by the library when a piece is first seen."""

    def __init__(self, library, lowers: bool) -> None:
        super().__init__()
        self.library, self.model, self.lowers, self.letters = library, library.model, lowers, byte_letters()
        self.older: dict[str, bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def __missing__(self, piece: str) -> bytes:
        ids = self.older.get(piece)
        if ids is None:
            if LETTERS.fullmatch(piece):
                seen = (piece.lower() if self.lowers else piece).encode().decode("latin-1").translate(self.letters)
                ids = np.array([t.id for t in self.model.tokenize(seen)], dtype="<u4").tobytes()
            else:
                ids = self.whole(piece)
        if len(piece) <= CACHE_CHARS:
            if len(self) >= CACHE_ENTRIES:
                self.older = dict(self)
                self.clear()
            self[piece] = ids
        return ids


def encoder(path: str) -> Callable[[str | None], np.ndarray]:
    """As `_encoder`, for the operator that uses this process now; its pieces stay from task to task."""
    holding("pieces", _encoder.cache_clear)
    return _encoder(path)


@lru_cache(maxsize=2)
def _encoder(path: str) -> Callable[[str | None], np.ndarray]:
    """text -> ids as little-endian unsigned 32-bit integers, without begin or end tokens.

    `path`: a tokenizers .json file of a byte-level model whose pre-tokenizer either has the usual pattern or drops
    white space and folds case. Null gives no ids.
    """
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    specials = [t["content"] for t in spec["added_tokens"]]
    keeps = spec["pre_tokenizer"]["type"] == "ByteLevel"
    cut = (KEEPS_SPACE if keeps else DROPS_SPACE).findall
    pieces = Pieces(Tokenizer.from_file(path), lowers=not keeps)
    ids_of = pieces.__getitem__

    def encode(text: str | None) -> np.ndarray:
        if text and any(s in text for s in specials):
            return np.frombuffer(pieces.whole(text), dtype="<u4")
        return np.frombuffer(b"".join(map(ids_of, cut(text))) if text else b"", dtype="<u4")

    return encode
