"""Token ids of whole texts by a public tokenizer file, with a bounded word cache.

The ids are those of ``tokenizers``' own ``encode``. Splitting a text at single
blanks and line ends gives pieces that the two known pre-tokenizer kinds never
join, so each distinct piece is encoded once per worker and looked up after.
A text for which that is not certain, or that holds a special token's string,
goes to the library whole. With ``plain`` such strings are ordinary text, so that
no text can forge an id that files use as a mark.
"""

from __future__ import annotations

import ctypes
import json
import os
import sys
from array import array
from itertools import chain

import numpy as np
import pyarrow as pa

#: Distinct pieces a worker keeps for good, and newer ones it keeps until it has so many.
CACHE_PIECES, RECENT_PIECES = 400_000, 150_000
#: Missing pieces encoded by one call of the library.
CALL_PIECES = 1_000
#: Marks that may follow a word; they are a token group of their own in both kinds.
MARKS = ".,;:!?"


def _byte_letters() -> dict[int, str]:
    """Return the byte-level alphabet: printable bytes stand for themselves, the rest for letters from 256 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in printable]
    return {b: chr(b) for b in printable} | {b: chr(256 + k) for k, b in enumerate(rest)}


_LETTERS = _byte_letters()
_BLANK = _LETTERS[32]


def _kind(path: str) -> str:
    """Tell which way of splitting at blanks is exact for a tokenizer file."""
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    before, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer")
    if norm is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space"):
        return "byte"
    parts = [p.get("type") for p in before.get("pretokenizers", [])]
    rules = [n.get("type") for n in (norm or {}).get("normalizers", [])]
    if parts == ["Split", "ByteLevel"] and rules == ["NFC", "Replace", "Lowercase"]:
        return "word"
    return "whole"


class Seen(dict):
    """Ids by piece: what two runs of texts had stays, what one had lives in ``recent`` for a while."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.recent = most, {}

    def __missing__(self, piece):
        return self.recent[piece]

    def unknown(self, pieces: set[str]) -> set[str]:
        """Return the pieces without ids; keep those met before."""
        if len(self.recent) > RECENT_PIECES:
            self.recent = {}
        fresh = pieces.difference(self)
        again = fresh.intersection(self.recent)
        if len(self) < self.most:
            self.update((p, self.recent.pop(p)) for p in again)
        return fresh.difference(again)


class Encoder:
    """Encodes texts to packed little-endian ids of ``width`` bytes each."""

    def __init__(self, path: str, plain: bool = False, cache: int = CACHE_PIECES):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = plain
        added = self.library.get_added_tokens_decoder().values()
        self.special = [] if plain else [t.content for t in added]
        self.width = 2 if self.library.get_vocab_size() <= 1 << 16 else 4
        self.dtype = np.dtype(f"<u{self.width}")
        self.model, self.marks = self.library.model, {"": b""}
        self.kind, self.seen = _kind(path), Seen(cache)
        if any(t.normalized or t.single_word for t in added):
            self.kind = "whole"  # found in changed texts, or only between other letters
        self.newline, self.bar = self._plain("\n"), self._plain("|")
        self.line = self.newline.tobytes()
        if self.kind == "byte" and len(self.newline) != 1 or self.kind == "word" and len(self.bar) != 1:
            self.kind = "whole"

    def _plain(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, self.dtype)

    def encode(self, texts: list[str]) -> list[bytes]:
        """Return the packed ids of each text."""
        if self.kind == "whole":
            return [self._plain(t).tobytes() for t in texts]
        if self.special and (marked := {i for i, t in enumerate(texts) if any(s in t for s in self.special)}):
            rest = iter(self.encode([t for i, t in enumerate(texts) if i not in marked]))
            return [self._plain(t).tobytes() if i in marked else next(rest) for i, t in enumerate(texts)]
        # a line's first piece keeps its line end; any other stands for blank + piece
        split = [("\n" + t).replace("\n", " \n").split(" ")[1:] for t in texts] if self.kind == "byte" else [t.replace("\n", " ").split(" ") for t in texts]
        missing = self.seen.unknown(set(chain.from_iterable(split)))
        (self._learn_byte if self.kind == "byte" else self._learn_word)(missing)
        look, out = self.seen.__getitem__, []
        for text, pieces in zip(texts, split):
            try:
                ids = b"".join(map(look, pieces))
                out.append(ids[self.width :] if self.kind == "byte" else ids)
            except TypeError:  # a piece of doubtful edges
                out.append(self._plain(text).tobytes())
        return out

    def _word(self, piece: str) -> bytes | None:
        """Encode a word of Latin letters and marks after it by the library's model alone, else return None."""
        first = piece[:1] == "\n"
        core = piece.rstrip(MARKS)
        body = core[1:] if first else core
        if not body.isalpha() or not body.isascii() and max(body) > "\xff":
            return None
        ids = self.seen.get(core) or self.seen.recent.get(core)
        if ids is None:
            word = body.lower() if self.kind == "word" else body
            if not word.isascii():
                word = word.encode().decode("latin-1").translate(_LETTERS)
            if self.kind == "byte" and not first:
                word = _BLANK + word
            packed = array("H" if self.width == 2 else "I", [t.id for t in self.model.tokenize(word)])
            if sys.byteorder == "big":
                packed.byteswap()
            self.seen.recent[core] = ids = self.line + packed.tobytes() if first else packed.tobytes()
        tail = piece[len(core) :]
        if tail not in self.marks:
            self.marks[tail] = self._plain(tail).tobytes()
        return ids + self.marks[tail]

    def _words(self, missing: set[str]) -> list[str]:
        """Learn the plain words among pieces and return the others."""
        rest, recent = [], self.seen.recent
        for p in missing:
            ids = self._word(p)
            if ids is None:
                rest.append(p)
            else:
                recent[p] = ids
        return rest

    def _learn(self, keys: list[str], pieces: list[str], joint: str, mark: int, before: bytes) -> None:
        for at in range(0, len(keys), CALL_PIECES):
            some, texts = keys[at : at + CALL_PIECES], pieces[at : at + CALL_PIECES]
            ids = self._plain(joint.join(texts))
            cuts = np.flatnonzero(ids == mark)
            if len(cuts) == len(some) - 1:
                lo, hi, flat, w = [0, *(cuts + 1).tolist()], [*cuts.tolist(), len(ids)], ids.tobytes(), self.width
                self.seen.recent.update((k, before + flat[a * w : b * w]) for k, a, b in zip(some, lo, hi))
            else:
                self.seen.recent.update((k, before + self._plain(t).tobytes()) for k, t in zip(some, texts))

    def _learn_byte(self, missing: set[str]) -> None:
        inner, first = [], []
        for p in self._words(missing):
            body = p[1:] if p[:1] == "\n" else p
            if not body or body.split() != [body]:
                self.seen.recent.update({p: None})
            else:
                (inner if body is p else first).append(p)
        self._learn(inner, [" " + p for p in inner], "\n", int(self.newline[0]), b"")
        self._learn(first, [p[1:] for p in first], "\n", int(self.newline[0]), self.newline.tobytes())

    def _learn_word(self, missing: set[str]) -> None:
        missing = self._words(missing)
        joined = [p for p in missing if p and "|" not in p]
        self._learn(joined, joined, " | ", int(self.bar[0]), b"")
        self.seen.recent.update((p, self._plain(p).tobytes()) for p in missing if not p or "|" in p)


_ENCODERS: dict[tuple[str, bool], Encoder] = {}


def encoder(path: str, plain: bool = False) -> Encoder:
    """The encoder of a file, one for each worker process."""
    if (path, plain) not in _ENCODERS:
        _ENCODERS[path, plain] = Encoder(path, plain)
    return _ENCODERS[path, plain]


def release() -> None:
    """Give memory that Arrow and the allocator hold free back to the system, before a worker idles."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not this C library
        return


def in_batches(texts: list[str], size: int = 3 << 20):
    """Yield ``(first, texts)`` runs of about ``size`` characters."""
    first, chars = 0, 0
    for i, t in enumerate(texts):
        chars += len(t)
        if chars >= size:
            yield first, texts[first : i + 1]
            first, chars = i + 1, 0
    if first < len(texts):
        yield first, texts[first:]
