"""Cutting a text where byte-level BPE surely cuts too, so that each piece is encoded once and remembered.

The pre-tokenizer of byte-level BPE always begins a piece at a single space or line feed that
stands between two other characters. A text whose white space is all of that kind is cut with
``str.split``; any other text, and one that holds an added token, takes the caller's exact path.
"""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Entries of one generation that a Python worker remembers. When it is full it becomes the old one, which
#: is asked before a piece is made anew, and the one before it is forgotten; this bounds memory, not the result.
REMEMBERED = 300_000
#: Begins the key of a word that has no space before it. Not printable, so no plain text has it.
BARE = "\x00"


def plain(text: str) -> bool:
    """True only if every white-space character is a lone space or line feed between two others."""
    if not text or text[0] in " \n" or text[-1] in " \n" or "  " in text or "\n\n" in text or " \n" in text or "\n " in text:
        return False
    return text.replace("\n", "").isprintable()  # a space is the only printable white space


def keys(text: str) -> list[str]:
    """Keys of the pieces of a ``plain`` text: words after a space, BARE and word, line feeds."""
    return text.replace("\n", f" \n {BARE}").split(" ")


def piece(key: str) -> str:
    return key[1:] if key[0] == BARE else key if key == "\n" else " " + key


@contextmanager
def uncollected() -> Iterator[None]:
    """Without the cycle collector: millions of small lists are made here, and no cycles."""
    on = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if on:
            gc.enable()


class Remembered(dict):
    """key -> value, made by ``make`` from the piece on first sight."""

    def __init__(self, make: Callable[[str], object]) -> None:
        super().__init__()
        self.make = make
        self.old: dict = {}

    def __missing__(self, key: str) -> object:
        if len(self) >= REMEMBERED:
            self.old = dict(self)
            self.clear()
        value = self.old.get(key)
        if value is None:
            value = self.make(piece(key))
        if len(key) <= 64:
            self[key] = value
        return value


class Memo:
    """Encoded pieces of plain texts. New ones of a batch are encoded together by ``learn``.

    Words of a batch are cut and numbered by Arrow, so that the memo is asked once for each distinct word;
    the ids of the texts are then gathered by these numbers. ``kind`` is the NumPy type of an id.
    """

    def __init__(self, learn: Callable[[list[str]], list[bytes]], added: list[str], kind: str) -> None:
        self.learn, self.added, self.kind = learn, added, np.dtype(kind)
        self.now: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def encode(self, texts: list[str], exact: Callable[[str], bytes]) -> list[bytes]:
        """Each text's ids as bytes; ``exact`` encodes those that can't be cut safely."""
        with uncollected():
            cut = [k for k, t in enumerate(texts) if plain(t) and not any(s in t for s in self.added)]
            out = dict(zip(cut, self._gathered([texts[k] for k in cut]), strict=True)) if cut else {}
            return [out[k] if k in out else exact(t) if t else b"" for k, t in enumerate(texts)]

    def _gathered(self, texts: list[str]) -> Iterator[bytes]:
        words = pc.split_pattern(pc.replace_substring(pa.array([BARE + t for t in texts], pa.large_string()), "\n", f" \n {BARE}"), " ")
        numbered = words.flatten().dictionary_encode()
        codes, known = numbered.indices.to_numpy(), self._known(numbered.dictionary.to_pylist())
        sizes = np.fromiter(map(len, known), np.int64, len(known)) // self.kind.itemsize
        ids = np.frombuffer(b"".join(known), self.kind)
        of_word = sizes[codes]
        ends = np.cumsum(of_word)
        # Where a word's ids stand in ``ids``, less where they go.
        shift = (np.cumsum(sizes) - sizes)[codes] - (ends - of_word)
        flat = ids[np.repeat(shift, of_word) + np.arange(int(ends[-1]))]
        bounds = np.concatenate(([0], ends))[words.offsets.to_numpy()].tolist()
        return (flat[lo:hi].tobytes() for lo, hi in zip(bounds, bounds[1:], strict=False))

    def _known(self, keys: list[str]) -> list[bytes]:
        """Ids of distinct words, in their order."""
        if len(self.now) > REMEMBERED:
            self.now, self.old = {}, self.now
        now, old = self.now, self.old
        found = list(map(now.get, keys))
        unmet = [k for k, v in zip(keys, found, strict=True) if v is None]
        again = list(map(old.get, unmet))
        now.update((k, v) for k, v in zip(unmet, again, strict=True) if v is not None)
        new = [k for k, v in zip(unmet, again, strict=True) if v is None]
        now.update(zip(new, self.learn([piece(k) for k in new]), strict=True))
        return [now[k] if v is None else v for k, v in zip(keys, found, strict=True)]
