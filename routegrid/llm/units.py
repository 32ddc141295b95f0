"""Exact encoding with a byte-level BPE of the tokenizers library, one distinct unit at a time.

The pre-tokenizer of byte-level BPE starts a new piece at every single space that stands between two non-space characters, and at
and after every newline that stands between two non-space characters. Text cut there encodes piecewise to the same ids, so long
texts are split at such boundaries and every distinct unit is given to the library once, then remembered in a bounded cache.

Of a text whose characters are all of known kinds, the units are the pre-tokenizer's own pieces; those go to the library's model itself,
past the pre-tokenizer and the records that the library makes of every text.
"""

from __future__ import annotations

import os
import re
import sys
from array import array

from .common import by_bytes

#: Where white space is never doubled, these are the units; elsewhere only single spaces between other characters cut. A run of Latin
#: letters also ends a piece before any mark but an apostrophe, so words are remembered without the marks that follow them.
LATIN = "A-Za-zÀ-ÖØ-öø-ɏ"
MARKS = r'.,;:!?#$%&*|"()\[\]{}<>/=+@~^-'
PLAIN_UNITS = re.compile(rf"\n| ?[{LATIN}]++(?=[ \n{MARKS}]|\Z)| ?[^ \n]+| ")
DOUBLED = re.compile(r"\s\s")
LONE_SPACE = re.compile(r"(?<=\S) (?=\S)")
#: White space, marks beyond ASCII, and any character of which the kind is not told here.
SPACE = r" \t\n\r\x0b\x0c"
FAR_MARKS = "×÷‐-‧‰-⁞₠-⃀←-⋿"
UNKNOWN_KIND = re.compile(rf"[^\x00-\x7f{LATIN}{FAR_MARKS}]")
#: The pieces of the byte-level pre-tokenizer, for texts of known kinds.
PIECES = re.compile(rf"'(?:[stmd]|re|ve|ll)| ?[{LATIN}]+| ?[0-9]+| ?[^{SPACE}{LATIN}0-9]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
#: Units longer than this are encoded but not remembered.
REMEMBERED_CHARS = 64


def split_units(text: str) -> list[str]:
    if DOUBLED.search(text) is None:
        return PLAIN_UNITS.findall(text)
    first, *rest = LONE_SPACE.split(text)
    return [first, *(" " + x for x in rest)]


class UnitEncoder:
    """ids=True keeps each unit's ids as little-endian unsigned 32-bit bytes, else only their number."""

    def __init__(self, path: str, ids: bool, capacity: int = 300_000, batch_bytes: int = 1 << 20):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.ids, self.capacity, self.batch_bytes = ids, capacity, batch_bytes
        self.young: dict = {}
        self.old: dict = {}
        if array("I").itemsize != 4 or sys.byteorder != "little":
            raise RuntimeError("a little-endian machine with 32-bit integers is expected")
        from .token_counts import is_byte_level

        self.added = [a.content for a in self.tokenizer.get_added_tokens_decoder().values()]
        self.model = self.tokenizer.model if is_byte_level(path) else None
        if self.model is not None:
            self.model._resize_cache(0)  # each unit comes once
            self.letters = byte_letters()

    def _library(self, units: list[str]) -> list:
        out: list = []
        for a, b in by_bytes([len(u) for u in units], self.batch_bytes):
            found = self.tokenizer.encode_batch_fast(units[a:b], add_special_tokens=False)
            out += [array("I", e.ids).tobytes() for e in found] if self.ids else [len(e) for e in found]
        return out

    def _model(self, pieces: list[str]) -> list:
        """Of pieces of the pre-tokenizer."""
        lettered = lambda text: text.encode().decode("latin-1").translate(self.letters)
        all_ = lettered("\n".join(pieces)).split(self.letters[10]) if pieces else []
        if len(all_) != len(pieces):  # some hold line ends
            all_ = map(lettered, pieces)
        found = map(self.model.tokenize, all_)
        return [array("I", [t.id for t in f]).tobytes() for f in found] if self.ids else [len(f) for f in found]

    def in_pieces(self, text: str) -> bool:
        return self.model is not None and UNKNOWN_KIND.search(text) is None and not any(a in text for a in self.added)

    def encode(self, texts: list[str]) -> list:
        """Per text: the bytes of all its ids, or how many there are."""
        out: list = []
        for a, b in by_bytes([len(t) for t in texts], self.batch_bytes):
            ways = [self.in_pieces(t) for t in texts[a:b]]
            parts = [PIECES.findall(t) if way else split_units(t) for t, way in zip(texts[a:b], ways)]
            if len(self.young) > self.capacity:
                self.old, self.young = self.young, {}
            young, old, passing = self.young, self.old, []
            for way, encoded in ((True, self._model), (False, self._library)):
                fresh = [u for u in set().union(*(p for p, w in zip(parts, ways) if w == way)) if u not in young]
                need = [u for u in fresh if u not in old]
                young.update((u, old[u]) for u in fresh if u in old)
                young.update(zip(need, encoded(need)))
                passing += [u for u in need if len(u) > REMEMBERED_CHARS]
            known = young.__getitem__
            out += [b"".join(map(known, p)) for p in parts] if self.ids else [sum(map(known, p)) for p in parts]
            for u in passing:
                del young[u]
        return out


def byte_letters() -> str:
    """The letter by which a byte-level vocabulary writes each byte: its own where that is seen in print, else the next from 256 on."""
    seen = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = [b for b in range(256) if b not in seen]
    return "".join(chr(b) if b in seen else chr(256 + rest.index(b)) for b in range(256))


_encoders: dict = {}


def encoder(path: str, ids: bool) -> UnitEncoder:
    """One for each worker process, so that its cache outlives a task."""
    return _encoders.setdefault((path, ids), None) or _encoders.__setitem__((path, ids), UnitEncoder(path, ids)) or _encoders[path, ids]
