"""BPE encoding and decoding by speculation and verification.

A piece of text is first cut greedily into the longest vocabulary tokens. A sequence of tokens is
what merging in rank order gives exactly if every adjacent pair of it is: so all adjacent pairs of
all new pieces of a batch are checked at once with arrays, and only pieces with a failing pair are
merged step by step. Both halves are pure functions of the tokenizer file.

Results for odd rows: a null text is read as empty and gives no ids; empty and very long texts,
repeated rows, repeated or null ids are encoded row by row without a join, so each row stays.
"""

from __future__ import annotations

import hashlib
import json
import sys
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import pretokens
from .slices import mapped

FAR = np.int64(1 << 40)
#: Verified pairs of tokens that a worker remembers.
PAIRS_KNOWN = 1_000_000
#: The pre-tokenizer pattern of the tokenizer files, with Unicode's white space spelled out.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+")


def packed(ids: list[int]) -> bytes:
    """Little-endian unsigned 32-bit integers."""
    out = array("I", ids)
    if sys.byteorder == "big":
        out.byteswap()
    return out.tobytes()


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in the vocabulary, as letter -> byte."""
    shown = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + n): b for n, b in enumerate(hidden)}


def supported(spec: dict) -> bool:
    """Whether a tokenizer file cuts and merges as this codec does: its parts that change ids are those of byte-level BPE."""
    cut, model = spec.get("pre_tokenizer") or {}, spec.get("model") or {}
    return (
        spec.get("normalizer") is None
        and cut.get("type") == "ByteLevel"
        and not cut.get("add_prefix_space")
        and cut.get("use_regex", True)
        and model.get("type", "BPE") == "BPE"
        and not any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges"))
        and (spec.get("decoder") or {}).get("type") == "ByteLevel"
    )


class Codec:
    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        if not supported(spec):
            raise ValueError(f"{path}: not a byte-level BPE whose words are cut as PIECES does")
        letters = byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        vocab: dict[str, int] = spec["model"]["vocab"]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = max([*vocab.values(), *self.added.values()]) + 1
        self.bytes_of: list[bytes] = [b""] * size
        for s, i in vocab.items():
            self.bytes_of[i] = raw(s)
        for s, i in self.added.items():
            self.bytes_of[i] = s.encode()
        self.text_of = [str(i) for i in range(size)]
        self.id_of_byte = [0] * 256
        for s, i in vocab.items():
            if len(s) == 1:
                self.id_of_byte[letters[s]] = i
        self.rank = np.full(size, -1, np.int64)
        self.left, self.right = np.arange(size), np.arange(size)
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for r, pair in enumerate(spec["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            x, y, z = vocab[a], vocab[b], vocab[a + b]
            self.merge.setdefault((x, y), (r, z))
            if self.rank[z] < 0:
                self.rank[z], self.left[z], self.right[z] = r, x, y
        codes = np.array([x * size + y for x, y in self.merge], np.int64)
        order = np.argsort(codes)
        self.codes, self.code_ranks = codes[order], np.array([r for r, _ in self.merge.values()], np.int64)[order]
        self.size = size
        # A token that merging never yields from its own bytes can't be proposed.
        self.whole = {self.bytes_of[i]: i for i in vocab.values() if len(self.bytes_of[i]) == 1 or self.rank[i] >= 0 and self.merged(self.bytes_of[i]) == [i]}
        # The longest token for each two bytes it may begin with.
        self.longest: dict[bytes, int] = {}
        for t in self.whole:
            self.longest[t[:2]] = max(self.longest.get(t[:2], 1), len(t))
        self.known = np.empty(0, np.int64)
        self.known_good = np.empty(0, bool)
        self.split_added = regex.compile("(" + "|".join(map(regex.escape, self.added)) + ")") if self.added else None
        self.memo = pretokens.Memo(self.learn, list(self.added), "<u4")
        self.failed = self.proposed = 0

    def merged(self, piece: bytes) -> list[int]:
        """Exact merging: while a known pair is left, join the leftmost one of least rank."""
        ids = [self.id_of_byte[b] for b in piece]
        if len(ids) > 200:
            return self._merged_long(ids)
        none = (1 << 60, 0)
        get = self.merge.get
        ranks = [get(p, none) for p in zip(ids, ids[1:], strict=False)]
        while ranks:
            best = min(ranks)
            if best[0] == none[0]:
                break
            k = ranks.index(best)
            ids[k : k + 2] = [best[1]]
            del ranks[k]
            if k < len(ranks):
                ranks[k] = get((ids[k], ids[k + 1]), none)
            if k:
                ranks[k - 1] = get((ids[k - 1], ids[k]), none)
        return ids

    def _merged_long(self, ids: list[int]) -> list[int]:
        """The same with a heap and links, for pieces of hundreds of bytes and more."""
        import heapq

        after, before = [*range(1, len(ids)), -1], [-1, *range(len(ids) - 1)]
        heap = [(*self.merge[p], k, *p) for k, p in enumerate(zip(ids, ids[1:], strict=False)) if p in self.merge]
        heap = [(r, k, z, x, y) for r, z, k, x, y in heap]
        heapq.heapify(heap)
        alive = [True] * len(ids)

        def push(k: int) -> None:
            if k >= 0 and (n := after[k]) >= 0 and (m := self.merge.get((ids[k], ids[n]))):
                heapq.heappush(heap, (m[0], k, m[1], ids[k], ids[n]))

        while heap:
            _, k, z, x, y = heapq.heappop(heap)
            n = after[k]
            if not alive[k] or n < 0 or ids[k] != x or ids[n] != y:
                continue
            ids[k], alive[n], after[k] = z, False, after[n]
            if after[n] >= 0:
                before[after[n]] = k
            push(k)
            push(before[k])
        return [i for i, on in zip(ids, alive, strict=True) if on]

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For pairs of tokens: would merging leave them as they are, side by side?

        The last steps that made the two are undone one by one, the later of the two first. In each
        state met on the way, a merge across the border must not come before the next step inside.
        """
        a, b = a.copy(), b.copy()
        until_a, until_b = np.full(len(a), FAR), np.full(len(a), FAR)
        good, live = np.ones(len(a), bool), np.arange(len(a))
        while len(live):
            x, y = a[live], b[live]
            code = x * self.size + y
            at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
            m = np.where(self.codes[at] == code, self.code_ranks[at], FAR)
            bad = (m < until_a[live]) & (m <= until_b[live]) & (m < FAR)
            good[live[bad]] = False
            ra, rb = self.rank[x], self.rank[y]
            undo_b = rb >= ra
            on = ~bad & ((ra >= 0) | (rb >= 0))
            i = live[on & undo_b]
            until_b[i], b[i] = self.rank[b[i]], self.left[b[i]]
            i = live[on & ~undo_b]
            until_a[i], a[i] = self.rank[a[i]], self.right[a[i]]
            live = live[on]
        return good

    def pairs_good(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        codes, back = np.unique(a * self.size + b, return_inverse=True)
        at = np.minimum(np.searchsorted(self.known, codes), max(len(self.known) - 1, 0))
        old = self.known[at] == codes if len(self.known) else np.zeros(len(codes), bool)
        good = np.empty(len(codes), bool)
        good[old] = self.known_good[at[old]]
        fresh = codes[~old]
        good[~old] = found = self.compatible(fresh // self.size, fresh % self.size)
        if len(fresh):
            if len(self.known) > PAIRS_KNOWN:
                self.known, self.known_good = np.empty(0, np.int64), np.empty(0, bool)
            place = np.searchsorted(self.known, fresh)
            self.known, self.known_good = np.insert(self.known, place, fresh), np.insert(self.known_good, place, found)
        return good[back]

    def speculate(self, piece: bytes) -> list[int]:
        """Greedy longest match."""
        out, at, n, whole, longest = [], 0, len(piece), self.whole.get, self.longest.get
        while at < n:
            end = at + longest(piece[at : at + 2], 1)
            while (i := whole(piece[at:end])) is None:
                end -= 1
            out.append(i)
            at = min(end, n)
        return out

    def encode_pieces(self, pieces: list[bytes]) -> list[list[int]]:
        """Ids of pieces that the pre-tokenizer cut: proposed, verified together, merged where that fails."""
        got = [self.speculate(p) for p in pieces]
        sizes = np.fromiter(map(len, got), np.int64, len(got))
        flat = np.fromiter((i for x in got for i in x), np.int64, int(sizes.sum()))
        if len(flat) > 1:
            owner = np.repeat(np.arange(len(got)), sizes)
            inside = owner[1:] == owner[:-1]
            a, b, own = flat[:-1][inside], flat[1:][inside], owner[1:][inside]
            wrong = np.unique(own[~self.pairs_good(a, b)])
            for k in wrong.tolist():
                got[k] = self.merged(pieces[k])
            self.failed += len(wrong)
        self.proposed += len(got)
        return got

    def learn(self, stretches: list[str]) -> list[bytes]:
        """Ids of stretches of text that hold no added token, as little-endian unsigned 32-bit integers."""
        cut = [PIECES.findall(s) for s in stretches]
        parts = list({p for x in cut for p in x})
        ids = dict(zip(parts, self.encode_pieces([p.encode() for p in parts]), strict=True))
        return [packed(ids[x[0]] if len(x) == 1 else [i for p in x for i in ids[p]]) for x in cut]

    def exact(self, text: str) -> bytes:
        """A text with added tokens or unusual white space: cut by the pattern as a whole."""
        out = []
        for part in self.split_added.split(text) if self.split_added is not None else [text]:
            if part in self.added:
                out.append(np.array([self.added[part]], "<u4").tobytes())
            elif part:
                out.extend(self.learn([part]))
        return b"".join(out)

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        return self.memo.encode(texts, self.exact)

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


@lru_cache(maxsize=2)
def codec(path: str) -> Codec:
    return Codec(path)


def _groups(texts: list[str], chars: int = 1_500_000) -> Iterator[list[str]]:
    """Runs of texts of about so many characters, so that no batch needs more memory than its longest text."""
    part, held = [], 0
    for t in texts:
        part.append(t)
        held += len(t)
        if held >= chars:
            yield part
            part, held = [], 0
    if part:
        yield part


def encode_documents(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = True) -> DataFrame:
    """Every whole text encoded, then decoded again from its ids; a row for each row.

    Columns: the id, n_tokens, ids_sha256 (decimal ids joined by commas), decoded_sha256 (decoded
    text in UTF-8), same (the decoded text is the text) and, with ``keep_ids``, ids as little-endian
    unsigned 32-bit integers.
    """

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c = codec(tokenizer)
        for pdf in batches:
            texts = ["" if t is None else t for t in pdf["text"].tolist()]
            n, sha, back, same, kept = [], [], [], [], []
            for part in _groups(texts):
                for text, raw in zip(part, c.encode_batch(part), strict=True):
                    ids = np.frombuffer(raw, "<u4").tolist()
                    text_back = c.decode(ids)
                    n.append(len(ids))
                    sha.append(hashlib.sha256(",".join(map(c.text_of.__getitem__, ids)).encode()).hexdigest())
                    back.append(hashlib.sha256(text_back.encode()).hexdigest())
                    same.append(text_back == text)
                    kept.append(raw if keep_ids else None)
            out = pd.DataFrame({"doc_id": pdf["doc_id"], "n_tokens": np.array(n, np.int64), "ids_sha256": sha, "decoded_sha256": back, "same": np.array(same, bool)})
            yield out.assign(ids=kept) if keep_ids else out

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string, same boolean" + ", ids binary" * keep_ids
    return mapped(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")), rows, schema)
