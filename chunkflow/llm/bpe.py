"""Byte-level BPE by longest match and backtracking.

A piece's encoding is the only token sequence whose adjacent tokens are all compatible (merging the two alone gives them back). So the
encoder walks from the left with the longest token, keeps a token only if it is compatible with the one before, tries shorter ones
otherwise and steps back where none fits; every position is refused at most once, so the time is linear in the piece. Longest matches come
from an Aho-Corasick automaton over the Latin-1 image of the bytes; compatibility of a pair of tokens is memoised.
"""

from __future__ import annotations

import base64
from functools import lru_cache

import ahocorasick
import numpy as np
import regex

from .common import hold

CACHE_PIECES = 200_000  # memory bound of a worker's piece cache; beyond it the cache starts anew
MEMO_PAIRS = 500_000
PIECES_AT_ONCE = 200_000


class Codec:
    def __init__(self, ranks_path: str, pattern: str):
        with open(ranks_path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.pattern = regex.compile(pattern)
        self.tokens: list[bytes] = [b""] * (max(self.ranks.values()) + 1)
        self.automaton = ahocorasick.Automaton()
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
            self.automaton.add_word(token.decode("latin-1"), rank)
        self.automaton.make_automaton()
        self._halves: dict[int, tuple[int, int] | None] = {}
        self._shorter: dict[int, int] = {}
        self._fits: dict[tuple[int, int], bool] = {}
        self.cache = _Cache(self)

    def halves(self, rank: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one (itself twice for a byte); None if no merge order reaches it."""
        if rank not in self._halves:
            token = self.tokens[rank]
            parts = [token[i : i + 1] for i in range(len(token))]
            while len(parts) > 2:
                found = min(((self.ranks.get(a + b, rank), i) for i, (a, b) in enumerate(zip(parts, parts[1:]))), default=(rank, 0))
                if found[0] >= rank:
                    break
                parts[found[1] : found[1] + 2] = [parts[found[1]] + parts[found[1] + 1]]
            self._halves[rank] = (rank, rank) if len(token) == 1 else (self.ranks[parts[0]], self.ranks[parts[1]]) if len(parts) == 2 else None
        return self._halves[rank]

    def shorter(self, rank: int) -> int:
        """The longest token that is a proper prefix of this one, or -1."""
        if rank not in self._shorter:
            token = self.tokens[rank]
            self._shorter[rank] = next((self.ranks[token[:n]] for n in range(len(token) - 1, 0, -1) if token[:n] in self.ranks), -1)
        return self._shorter[rank]

    def fits(self, left: int, right: int) -> bool:
        """Whether the two tokens stay apart when their bytes are encoded together."""
        known = self._fits.get((left, right))
        if known is None:
            if len(self._fits) > MEMO_PAIRS:
                self._fits.clear()
            known = self._fits[left, right] = self._apart(left, right)
        return known

    def _apart(self, a: int, b: int) -> bool:
        # undo merges from the latest to the earliest; at each state the border pair must not merge before the next undone merge
        bound = len(self.tokens)
        while True:
            joined = self.ranks.get(self.tokens[a] + self.tokens[b])
            if joined is not None and joined < bound:
                return False
            if len(self.tokens[a]) == 1 and len(self.tokens[b]) == 1:
                return True
            undo_left = len(self.tokens[b]) == 1 or (len(self.tokens[a]) > 1 and a > b)
            if undo_left:
                bound, a = a, self.halves(a)[1]
            else:
                bound, b = b + 1, self.halves(b)[0]

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        longest = [0] * (len(piece) + 1)
        for end, rank in self.automaton.iter(piece.decode("latin-1")):
            longest[end + 1 - len(self.tokens[rank])] = rank  # ends ascend, so the last one written is the longest
        out: list[int] = []
        open_ = bytearray(b"\x01") * (len(piece) + 1)
        at, token = 0, longest[0]
        while at < len(piece):
            end = at + len(self.tokens[token])
            if open_[end] and self.halves(token) is not None and (not out or self.fits(out[-1], token)):
                out.append(token)
                at, token = end, longest[end]
                continue
            nxt = self.shorter(token)
            if nxt >= 0:
                token = nxt
                continue
            open_[at] = 0
            token = out.pop()
            at -= len(self.tokens[token])
        return out

    def encode(self, text: str) -> bytes:
        """Token ids as little-endian unsigned 32-bit integers."""
        if len(self.cache) > CACHE_PIECES:
            self.cache.clear()
        if len(text) < PIECES_AT_ONCE:
            return b"".join(map(self.cache.__getitem__, self.pattern.findall(text)))
        out, held = [], []
        for m in self.pattern.finditer(text):
            held.append(self.cache[m[0]])
            if len(held) >= PIECES_AT_ONCE:
                out.append(b"".join(held))
                held = []
                if len(self.cache) > CACHE_PIECES:
                    self.cache.clear()
        return b"".join([*out, *held])

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))


class _Cache(dict):
    """Piece -> packed ids, encoded when first asked for."""

    def __init__(self, codec: Codec):
        super().__init__()
        self.codec = codec

    def __missing__(self, piece: str) -> bytes:
        packed = np.array(self.codec.encode_piece(piece.encode("utf-8")), "<u4").tobytes()
        if len(piece) <= 64:
            self[piece] = packed
        return packed


@lru_cache(maxsize=2)
def codec(ranks_path: str, pattern: str) -> Codec:
    """One codec per worker process and vocabulary, until another operator's task starts in the worker."""
    hold("bpe", codec.cache_clear)
    return Codec(ranks_path, pattern)
