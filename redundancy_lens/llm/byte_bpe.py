"""Byte-level BPE encoding and decoding by automaton and backtracking.

Token byte strings are mapped to Latin-1 text and put into a pyahocorasick automaton.  A piece is
scanned once for the longest token at each position; the encoder then walks forward with the longest
match, steps back to shorter ones where two neighbours could not stand side by side under the merge
order (a memoised test of the pair), and marks dead positions, so each position fails at most
once for a token and the time is linear in the piece.

Defined results: a null or empty text has no ids; any text round-trips exactly.
"""

from __future__ import annotations

import base64
import re
import struct
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex

from redundancy_lens.shipping import ship

#: Blanks that end a coarse piece: the characters that the split pattern's \s stands for.
SPACE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"

# Fixed value: the split pattern that the coarse cut below is right for. Texts are cut by any other pattern itself.
COARSE_FOR = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

#: Pieces remembered in each of two generations of the memo; the older is dropped when the newer is full.
MEMO = 400_000


def coarse_pattern() -> re.Pattern:
    """Pieces cut only where the fine pattern always cuts: runs of non-blanks with one space before, and runs of blanks."""
    return re.compile(f" ?[^{SPACE}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


class ByteBpe:
    """Encoder and decoder for one rank file."""

    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        self.ranks = {token.decode("latin-1"): rank for token, rank in ranks.items()}
        self.token = {rank: token for token, rank in self.ranks.items()}
        self.top = max(self.token, default=0) + 2
        self.fine = regex.compile(pattern)
        self.coarse = coarse_pattern() if pattern == COARSE_FOR else None
        self.fits: dict[tuple[int, int], bool] = {}
        self.parts: dict[int, tuple[int, int]] = {}
        self.whole: dict[tuple[int, int], int] = {}
        self.shorter: dict[int, int] = {}
        self._derive()
        self.new: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def _derive(self) -> None:
        """How merges build each token (``parts``), and its longest shorter prefix that is a reachable token (``shorter``)."""
        reach: dict[str, int] = {}
        for rank, token in sorted(self.token.items()):
            if len(token) == 1:
                reach[token] = rank
        for rank, token in sorted(self.token.items()):
            if len(token) == 1:
                continue
            cut = next((n for n in range(len(token) - 1, 0, -1) if token[:n] in reach and token[n:] in reach and self._pair(reach[token[:n]], reach[token[n:]])), 0)
            if cut:
                pair = (reach[token[:cut]], reach[token[cut:]])
                self.parts[rank], self.whole[pair] = pair, rank
                reach[token] = rank
        self.automaton = ahocorasick.Automaton()
        for token, rank in reach.items():
            self.automaton.add_word(token, (len(token), rank))
            self.shorter[rank] = next((reach[token[:n]] for n in range(len(token) - 1, 0, -1) if token[:n] in reach), -1)
        self.automaton.make_automaton()

    def _pair(self, left: int, right: int) -> bool:
        """Whether merging would leave ``left`` and ``right`` side by side.

        Time runs backwards: the younger of the two facing tokens is undone again and again.  If at some
        moment the two facing tokens could have merged before the younger was made, the pair cannot stand;
        of merges of equal rank the one further left comes first.
        """
        parts, whole = self.parts, self.whole
        before = self.top
        while True:
            made = whole.get((left, right))
            if made is not None and made < before:
                return False
            in_left, in_right = parts.get(left), parts.get(right)
            if in_left is not None and (in_right is None or left > right):
                before, left = left, in_left[1]
            elif in_right is not None:
                before, right = right + 1, in_right[0]
            else:
                return True

    def _stands(self, left: int, right: int) -> bool:
        key = (left, right)
        known = self.fits.get(key)
        if known is None:
            if len(self.fits) > 400_000:
                self.fits.clear()
            known = self.fits[key] = self._pair(left, right)
        return known

    def piece(self, text: str) -> list[int]:
        """Ids of one piece given as Latin-1 text of its bytes."""
        rank = self.ranks.get(text)
        if rank is not None:
            return [rank]
        n = len(text)
        longest = [-1] * n
        for end, (size, rank) in self.automaton.iter(text):
            longest[end - size + 1] = rank  # ends ascend, so a longer match from the same start comes later
        dead = bytearray(n + 1)
        out: list[int] = []
        ends: list[int] = []
        at, token = 0, longest[0]
        tokens, shorter, stands = self.token, self.shorter, self._stands
        while token >= 0:
            end = at + len(tokens[token])
            if not dead[end] and (not out or stands(out[-1], token)):
                out.append(token)
                ends.append(end)
                if end == n:
                    return out
                at, token = end, longest[end]
                continue
            token = shorter[token]
            while token < 0 and out:
                dead[at] = 1
                token = shorter[out.pop()]
                ends.pop()
                at = ends[-1] if ends else 0
        raise ValueError("a byte of the piece is no token")

    def encode_bytes(self, text: str) -> bytes:
        """Ids of a text as little-endian unsigned 32-bit integers; pieces are remembered in a memo of bounded size."""
        new, old = self.new, self.old
        out = []
        pieces = self.coarse.findall(text) if self.coarse else [m[0] for m in self.fine.finditer(text)]
        for piece in pieces:
            ids = new.get(piece)
            if ids is None:
                ids = old.get(piece)
                if ids is None:
                    found = []
                    for part in [m[0] for m in self.fine.finditer(piece)] if self.coarse else [piece]:
                        found += self.piece(part.encode("utf-8", "surrogatepass").decode("latin-1"))
                    ids = struct.pack(f"<{len(found)}I", *found)
                if len(piece) <= 64:
                    if len(new) >= MEMO:
                        self.old, self.new = new, {}
                        new, old = self.new, self.old
                    new[piece] = ids
            out.append(ids)
        return b"".join(out)

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_bytes(text), dtype="<u4").tolist()

    def decode_bytes(self, ids) -> bytes:
        token = self.token
        return "".join([token[i] for i in ids]).encode("latin-1")


_LOADED: dict[tuple[str, str], ByteBpe] = {}


def loaded(path: str, pattern: str) -> ByteBpe:
    """One encoder a worker process and file."""
    if (path, pattern) not in _LOADED:
        _LOADED[path, pattern] = ByteBpe(load_ranks(path), pattern)
    return _LOADED[path, pattern]


def encode_batches(batches: Iterator[pa.RecordBatch], path: str, pattern: str) -> Iterator[pa.RecordBatch]:
    """(id, text) to (id, ids, decoded): ids as little-endian 32-bit bytes and the bytes decoded from them."""
    bpe = loaded(path, pattern)
    for batch in batches:
        names, texts = batch.column(0), batch.column(1)
        lo = 0
        while lo < len(texts):
            ids, back, size, hi = [], [], 0, lo
            while hi < len(texts) and size < 8 << 20:
                coded = bpe.encode_bytes(texts[hi].as_py() or "")
                ids.append(coded)
                back.append(bpe.decode_bytes(np.frombuffer(coded, dtype="<u4").tolist()))
                size += len(coded)
                hi += 1
            yield pa.RecordBatch.from_arrays([names.slice(lo, hi - lo), pa.array(ids, pa.binary()), pa.array(back, pa.binary())], names=["id", "ids", "decoded"])
            lo = hi


def encode_documents(docs, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text"):
    """DataFrame (id, ids, decoded) of every row of ``docs``: no shuffle, one pass."""
    from pyspark.sql import functions as F

    ship(docs.sparkSession)
    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    kind = source.schema["id"].dataType.simpleString()
    return source.mapInArrow(lambda it: encode_batches(it, path, pattern), f"id {kind}, ids binary, decoded binary")
