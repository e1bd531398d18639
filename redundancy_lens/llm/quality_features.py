"""Counts that quality rules use, computed for slices of documents at a time with numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from redundancy_lens.llm import words
from redundancy_lens.llm.shared import lighten

SYMBOL = np.zeros(256, dtype=bool)
SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True

COUNTS = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")


def counts_of(s: words.Slice, window: int = 5) -> dict[str, np.ndarray]:
    """One array a count, an entry a document of the slice."""
    data, offsets = s.data, s.offsets

    def by_doc(flags: np.ndarray) -> np.ndarray:
        total = np.concatenate([np.zeros(1, np.int64), np.cumsum(flags, dtype=np.int64)])
        return total[offsets[1:]] - total[offsets[:-1]]

    solid = ~words.BLANK[data]
    out = {"n_words": np.diff(s.first), "word_chars": by_doc(solid & ((data & 0xC0) != 0x80)), "n_symbols": by_doc(SYMBOL[data])}
    breaks = np.flatnonzero(data == 0x0A)
    starts = np.sort(np.concatenate([offsets[:-1], breaks + 1]), kind="stable")
    ends = np.sort(np.concatenate([breaks, offsets[1:]]), kind="stable")
    doc = np.repeat(np.arange(s.rows), np.diff(np.searchsorted(breaks, offsets)) + 1)
    held = np.searchsorted(s.starts, ends) > np.searchsorted(s.starts, starts)
    out["n_lines"] = np.bincount(doc[held], minlength=s.rows)
    later = words.repeated_in_doc(doc[held], words.hash_ranges(data, starts[held], ends[held]))[1]
    out["n_dup_lines"] = np.bincount(doc[held][later], minlength=s.rows)
    n = len(s.starts)
    repeat = np.zeros(n, dtype=bool)
    if n >= window:
        whole = s.whole(window)
        grams = words.ngram(s.hashes(), window)
        twice = np.zeros(len(grams), dtype=bool)
        at = np.flatnonzero(whole)
        twice[at] = words.repeated_in_doc(s.doc[at], grams[at])[0]
        repeat = words.cover(twice, window, n)
    out["n_repeat_words"] = np.bincount(s.doc[repeat], minlength=s.rows)
    return out


def count_column(texts: pa.Array) -> list[pa.Array]:
    """The counts of every text, in the order of ``COUNTS``; a null text is empty."""
    parts = [counts_of(s) for s in words.slices(texts)]
    return [pa.array(np.concatenate([p[c] for p in parts]) if parts else np.zeros(0, np.int64), pa.int64()) for c in COUNTS]


def with_counts(batches: Iterator[pa.RecordBatch], text_at: int, keep_text: bool = False) -> Iterator[pa.RecordBatch]:
    """The columns before ``text_at``, the text column where it is kept, then its counts."""
    lighten()
    held = text_at + keep_text
    for batch in batches:
        yield pa.RecordBatch.from_arrays([*batch.columns[:held], *count_column(batch.column(text_at))], names=[*batch.schema.names[:held], *COUNTS])
