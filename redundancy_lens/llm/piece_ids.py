"""Ids of whole texts by the tokenizers library, one call for each distinct piece instead of each text.

A text is cut only where the vocabulary's own splitter always cuts, so the ids of the pieces joined are the ids of
the text.  Cutting, hashing and joining are done on arrays for a slice of texts; the library sees each piece that is not in
a memo of two generations of bounded size.  The memo is keyed by the bytes of a piece; within a slice equal pieces are found
by hashes and compared by their bytes.

With ``added`` the library keeps its defaults: a text that holds an added token of the vocabulary is encoded by it whole.
Without, such a token is read as any other text.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from redundancy_lens.llm import words
from redundancy_lens.llm.byte_bpe import SPACE, coarse_pattern
from redundancy_lens.llm.shared import os  # noqa: F401  the thread settings must precede the library

#: Pieces in a generation of the memo, the longest piece (bytes) that is remembered, and bytes of text in a slice.
MEMO, LONGEST, SLICE = 250_000, 128, 2 << 20

#: Blanks beyond ASCII as UTF-8: a slice row that holds one takes the plain path.
WIDE_BLANK = re.compile("[\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")
_LEADS = np.zeros(256, dtype=bool)
_LEADS[[0xC2, 0xE1, 0xE2, 0xE3]] = True
_SECONDS = np.zeros(256, dtype=bool)
_SECONDS[[0x85, 0xA0, 0x9A, 0x80, 0x81]] = True


class PieceEncoder:
    """Encoder for one vocabulary file of the tokenizers library."""

    def __init__(self, path: str, memo: int = MEMO, added: bool = False) -> None:
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = not added
        tokens = self.library.get_added_tokens_decoder().values() if added else ()
        #: A token that is sought in the normalised text can't be told from the text itself: every text goes whole.
        self.added = [""] if any(t.normalized for t in tokens) else [t.content for t in tokens]
        with open(path, encoding="utf-8") as f:
            self.blanks_go = json.load(f)["pre_tokenizer"]["type"] == "Sequence"
        self.cut = re.compile(f"[^{SPACE}]+") if self.blanks_go else coarse_pattern()
        self.mark = "\ue000" if self.blanks_go else "\n"
        self.glue = f" {self.mark} " if self.blanks_go else self.mark
        self.mark_ids = self.library.encode(self.mark, add_special_tokens=False).ids
        self.dtype = np.dtype("<u2" if self.library.get_vocab_size() <= 1 << 16 else "<u4")
        self.memo = memo
        self.new: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}

    def _each(self, pieces: list[str]) -> list[bytes]:
        return [np.array(x.ids, dtype=self.dtype).tobytes() for x in self.library.encode_batch_fast(pieces, add_special_tokens=False)]

    def _glued(self, pieces: list[str]) -> list[bytes]:
        """One call for many pieces with a mark between them that the splitter always sets apart; each on its own if the marks don't add up."""
        ids = np.array(self.library.encode_batch_fast([self.glue.join(pieces)], add_special_tokens=False)[0].ids, dtype=self.dtype)
        size = len(self.mark_ids)
        hit = np.ones(max(0, len(ids) - size + 1), dtype=bool)
        for i, x in enumerate(self.mark_ids):
            hit &= ids[i : i + len(hit)] == x
        at = np.flatnonzero(hit)
        if len(at) != len(pieces) - 1:
            return self._each(pieces)
        raw, width = ids.tobytes(), self.dtype.itemsize
        starts, ends = [0, *((at + size) * width).tolist()], [*(at * width).tolist(), len(raw)]
        return [raw[a:b] for a, b in zip(starts, ends, strict=True)]

    def _coded(self, pieces: list[str]) -> list[bytes]:
        plain = [i for i, p in enumerate(pieces) if self.mark not in p and not p.isspace()]
        rest = [i for i, p in enumerate(pieces) if self.mark in p or p.isspace()]
        out: list[bytes] = [b""] * len(pieces)
        for where, step, code in ((plain, 512, self._glued), (rest, 4096, self._each)):
            for lo in range(0, len(where), step):
                part = where[lo : lo + step]
                for i, ids in zip(part, code([pieces[i] for i in part]), strict=True):
                    out[i] = ids
        return out

    def _bounds(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and ends of the pieces of texts whose only blanks are ASCII."""
        if self.blanks_go:
            table = words.word_table(data, offsets)
            return table.starts, table.ends
        blank = words.BLANK[data]
        head = np.zeros(len(data) + 1, dtype=bool)
        head[offsets] = True
        first, last = head[:-1], head[1:]
        before, space_before = np.empty_like(blank), np.empty_like(blank)
        before[0] = space_before[0] = False
        before[1:], space_before[1:] = blank[:-1], data[:-1] == 0x20
        solid_next = np.zeros_like(blank)
        solid_next[:-1] = ~blank[1:]
        solid_next &= ~last
        starts = np.flatnonzero(first | (blank & (~before | solid_next)) | (~blank & before & ~space_before))
        return starts, np.append(starts[1:], len(data))

    def _values(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> list[bytes]:
        """Ids of distinct pieces, from the memo or the library."""
        if len(self.new) >= self.memo:
            self.old, self.new = self.new, {}
        raw = data.tobytes()
        new, old, keys = self.new, self.old, [raw[a:b] for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
        values = list(map(new.get, keys))
        todo = []
        for i, v in enumerate(values):
            if v is None:
                known = values[i] = old.get(keys[i])
                if known is None:
                    todo.append(i)
                else:
                    new[keys[i]] = known
        for i, ids in zip(todo, self._coded([keys[i].decode("utf-8") for i in todo]), strict=True):
            values[i] = ids
            if len(keys[i]) <= LONGEST:
                new[keys[i]] = ids
        return values

    def _narrow(self, data: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        rows = len(offsets) - 1
        if not len(data):
            return [b""] * rows
        starts, ends = self._bounds(data, offsets)
        at, same = words.distinct(data, starts, ends)
        values = self._values(data, starts[at], ends[at])
        width = self.dtype.itemsize
        size = np.fromiter(map(len, values), dtype=np.int64, count=len(values)) // width
        begin = np.cumsum(size) - size
        flat = np.frombuffer(b"".join(values), dtype=self.dtype)
        each = size[same]
        end = np.cumsum(each)
        ids = flat[np.repeat(begin[same] - (end - each), each) + np.arange(end[-1] if len(end) else 0)].tobytes()
        bound = (np.concatenate([np.zeros(1, np.int64), end])[np.searchsorted(starts, offsets)] * width).tolist()
        return [ids[x:y] for x, y in zip(bound[:-1], bound[1:], strict=True)]

    def _plain(self, text: str) -> bytes:
        """A text with other blanks than ASCII: cut by the pattern itself."""
        pieces = self.cut.findall(text)
        names = list(dict.fromkeys(pieces))
        known = dict(zip(names, self._coded(names), strict=True))
        return b"".join([known[p] for p in pieces])

    def _holders(self, column: pa.Array) -> np.ndarray:
        """Whether each text holds an added token."""
        out = np.zeros(len(column), dtype=bool)
        for token in self.added:
            out |= pc.fill_null(pc.match_substring(column, token), False).to_numpy(zero_copy_only=False)
        return out

    def encode_column(self, column: pa.Array) -> Iterator[tuple[int, list[bytes]]]:
        """(first row, ids of successive texts as little-endian integers of ``dtype``); null is the empty text."""
        data, offsets = words.utf8(column)
        n, lo = len(offsets) - 1, 0
        holders = self._holders(column)
        while lo < n:
            hi = min(n, max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + SLICE, side="right")) - 1))
            part, cuts = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
            suspect = np.flatnonzero(_LEADS[part[:-1]] & _SECONDS[part[1:]]) if len(part) else part
            wide = [r for r in np.unique(np.searchsorted(cuts, suspect, side="right") - 1).tolist() if WIDE_BLANK.search(column[lo + r].as_py())] if len(suspect) else []
            whole = np.flatnonzero(holders[lo:hi]).tolist()
            if wide or whole:
                keep = np.ones(hi - lo, dtype=bool)
                keep[wide + whole] = False
                size = np.diff(cuts)
                out = self._narrow(part[np.repeat(keep, size)], np.concatenate([np.zeros(1, np.int64), np.cumsum(size * keep)]))
                for r in wide:
                    out[r] = self._plain(column[lo + r].as_py())
                for r in whole:
                    out[r] = self._each([column[lo + r].as_py()])[0]
            else:
                out = self._narrow(part, cuts)
            yield lo, out
            lo = hi

    def encode_many(self, texts: list[str]) -> list[bytes]:
        return [x for _, part in self.encode_column(pa.array(texts, pa.string())) for x in part]


_LOADED: dict[tuple[str, bool], PieceEncoder] = {}


def loaded(path: str, memo: int = MEMO, added: bool = False) -> PieceEncoder:
    """One encoder a worker process, file and reading of added tokens; the first call sets its memo's size."""
    if (path, added) not in _LOADED:
        _LOADED[path, added] = PieceEncoder(path, memo, added)
    return _LOADED[path, added]
