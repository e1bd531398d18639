"""Removal of recurring passages: every window of words that also starts earlier in the corpus.

Documents are dealt into blocks of bounded size.  A window is represented by its smallest short phrase (its
anchor), so equal windows have equal anchors.

1. Each block sends its anchors, as sequences of 16-bit word codes, to shards; a shard confirms those that recur and
   sends each block its part of the confirmed phrases.
2. Each block compiles the phrases that it was sent into an Aho-Corasick automaton over word codes and streams
   all its documents through it.  The hits alone say where recurring phrases stand; the windows whose anchor is
   hit are candidates, and the first in the block of each is sent, as hashes, to the shard of its anchor.
   Codes are short, so a hit may be of another phrase: that makes one more candidate, never a wrong result.
3. A shard finds the earliest document of each window and answers one bit a window: seen earlier elsewhere. Windows are told
   apart by two independent 64-bit hashes, of the anchor and of all words.
4. Each block takes its hits back, reads the answers in the order of its questions and drops the covered words.

Only texts (once), anchor codes, candidate hashes and bits are shuffled.  A hot passage costs a shard one entry a
block, whatever the number of documents that hold it.

Defined results: a null or empty text has no words; a null id is smaller than any other; rows of one id
are ordered by their text's hash, wholly equal rows in any order; an empty table gives an empty table.
Ids must be integers.
"""

from __future__ import annotations

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm import words
from redundancy_lens.llm.shared import text_bytes
from redundancy_lens.shipping import ship

WINDOW, PHRASE = 20, 8

#: Characters in a block grow with the corpus between these bounds; anchors of so many characters make a shard.
BLOCK_CHARS, SHARD_CHARS = (4 << 20, 16 << 20), 16 << 20

_NO_ID = np.iinfo(np.int64).min
_BLOCK = pa.schema([("block", pa.int64()), ("kind", pa.int32()), ("shard", pa.int64()), ("payload", pa.binary())])
_BLOCK_DDL = "block long, kind int, shard long, payload binary"
_ASK = pa.schema([("shard", pa.int64()), ("block", pa.int64()), ("anchors", pa.binary()), ("sizes", pa.binary()), ("wins", pa.binary()), ("docs", pa.binary()), ("ties", pa.binary()), ("hits", pa.binary())])
_ASK_DDL = "shard long, block long, anchors binary, sizes binary, wins binary, docs binary, ties binary, hits binary"

#: Bits of a word code, and how they are dealt to the three symbols of a word: no node of an automaton has more than 64 children.
CODE_BITS, SYMBOL_BITS = 16, (6, 5, 5)


class Block:
    """The documents of a block in corpus order, their word table, phrase and window hashes, and each window's anchor."""

    def __init__(self, table: pa.Table, window: int, phrase: int) -> None:
        ids = table.column("id").combine_chunks()
        if isinstance(ids, pa.ChunkedArray):
            ids = pa.concat_arrays(ids.chunks) if ids.num_chunks else pa.array([], pa.int64())
        key = ids.cast(pa.int64()).fill_null(_NO_ID).to_numpy(zero_copy_only=False)
        tie = table.column("tie").to_numpy()
        order = np.lexsort((tie, key))
        self.window, self.phrase = window, phrase
        self.ids, self.key, self.tie = ids.take(pa.array(order)), key[order], tie[order]
        data, offsets = words.utf8(table.column("text").take(pa.array(order)))
        self.words = s = words.word_table(data, offsets)
        self.codes = s.hashes(0)
        self.grams = words.ngram(self.codes, phrase)
        self.wins = words.ngram(s.hashes(1), window, seed=2)
        self.at = np.flatnonzero(s.whole(window))
        span = window - phrase + 1
        view = np.lib.stride_tricks.sliding_window_view(self.grams, span) if len(self.at) else None
        step = 1 << 15
        self.anchor = np.concatenate([np.zeros(0, np.int64), *(self.at[i : i + step] + view[self.at[i : i + step]].argmin(axis=1) for i in range(0, len(self.at), step))])

    def anchors(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Hashes of the distinct anchors, the word codes of each, and whether it stands in several places."""
        places = np.unique(self.anchor)
        hashes, first, count = np.unique(self.grams[places], return_index=True, return_counts=True)
        return hashes, self.short[places[first][:, None] + np.arange(self.phrase)], count > 1

    @property
    def short(self) -> np.ndarray:
        return (self.codes >> np.uint64(64 - CODE_BITS)).astype(np.uint16)

    def stream(self, short: np.ndarray) -> str:
        """Words as three symbols each, a place with an alphabet of its own, so that matches start at words."""
        symbols, shift = [], CODE_BITS
        for i, bits in enumerate(SYMBOL_BITS):
            shift -= bits
            symbols.append((short.astype("<u4").ravel() >> shift & (1 << bits) - 1) + 1 + 128 * i)
        return np.stack(symbols, axis=1).astype("<u4").tobytes().decode("utf-32-le")

    def located(self, phrases: np.ndarray) -> np.ndarray:
        """A flag for each phrase position: the automaton of the given phrases (rows of word codes) hits there, within one document."""
        found = np.zeros(len(self.grams), dtype=bool)
        if not len(phrases) or not len(found):
            return found
        automaton = ahocorasick.Automaton(ahocorasick.STORE_LENGTH)
        text, width = self.stream(phrases), len(SYMBOL_BITS) * self.phrase
        for at in range(0, len(text), width):
            automaton.add_word(text[at : at + width])
        automaton.make_automaton()
        ends = np.fromiter((end for end, _ in automaton.iter(self.stream(self.short))), dtype=np.int64)
        start = (ends + 1) // len(SYMBOL_BITS) - self.phrase
        found[start[self.words.whole(self.phrase)[start]]] = True
        return found

    def candidates(self, found: np.ndarray) -> None:
        """Windows whose anchor is hit, and for each the first of its kind in the block."""
        use = found[self.anchor] if len(self.anchor) else np.zeros(0, bool)
        self.c_at, self.c_anchor = self.at[use], self.anchor[use]
        mixed = words.mix(self.grams[self.c_anchor] ^ (self.wins[self.c_at] * np.uint64(0x9E3779B97F4A7C15)))
        _, first, self.same = np.unique(mixed, return_index=True, return_inverse=True)
        self.first = first

    def questions(self, shards: int) -> tuple[np.ndarray, np.ndarray]:
        """Order of the first windows in what is sent, and the shard of each: by shard, then place."""
        shard = (self.grams[self.c_anchor[self.first]] % np.uint64(shards)).astype(np.int64)
        order = np.lexsort((self.first, shard))
        return order, shard[order]


def _joined(column: pa.ChunkedArray, dtype) -> np.ndarray:
    return np.frombuffer(b"".join(x.as_py() for x in column), dtype=dtype)


def _anchors(shards: int, window: int, phrase: int):
    def run(table: pa.Table) -> pa.Table:
        block = table.column("block")[0].as_py()
        hashes, codes, often = Block(table, window, phrase).anchors()
        shard = (hashes % np.uint64(shards)).astype(np.int64)
        order = np.argsort(shard, kind="stable")
        codes, often, shard = codes[order], often[order], shard[order]
        names, lo = np.unique(shard, return_index=True)
        hi = np.append(lo[1:], len(shard))
        rows = [(int(n), block, codes[a:b].tobytes(), np.packbits(often[a:b]).tobytes()) for n, a, b in zip(names, lo, hi, strict=True)]
        return pa.Table.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.binary(), pa.binary()))], names=["shard", "block", "phrases", "often"])

    return run


def _phrase_keys(codes: np.ndarray) -> np.ndarray:
    key = np.zeros(len(codes), dtype=np.uint64)
    for i in range(codes.shape[1]):
        key = words.mix(key ^ codes[:, i] + np.uint64(i << CODE_BITS))
    return key


def _confirm(phrase: int):
    def run(table: pa.Table) -> pa.Table:
        """Of one shard: the phrases that stand in several blocks, or in several places of one, for each block that has them."""
        shard = table.column("shard")[0].as_py()
        sent = [np.frombuffer(x.as_py(), dtype=np.uint16).reshape(-1, phrase) for x in table.column("phrases")]
        often = np.concatenate([np.unpackbits(np.frombuffer(x.as_py(), np.uint8), count=len(s)) for x, s in zip(table.column("often"), sent, strict=True)]).astype(bool)
        keys = _phrase_keys(np.concatenate(sent))
        _, kind, count = np.unique(keys, return_inverse=True, return_counts=True)
        recurring = count > 1
        recurring[kind[often]] = True
        keep, at, out = recurring[kind], 0, []
        for block, own in zip(table.column("block").to_pylist(), sent, strict=True):
            kept = own[keep[at : at + len(own)]]
            at += len(own)
            if len(kept):
                out.append((block, 0, shard, kept.tobytes()))
        return pa.Table.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(_BLOCK)], schema=_BLOCK)

    return run


def _payloads(messages: pa.Table, kind: int) -> list[bytes]:
    rows = sorted((r["shard"], r["payload"]) for r in messages.to_pylist() if r["kind"] == kind)
    return [p for _, p in rows]


def _ask(shards: int, window: int, phrase: int):
    def run(table: pa.Table, messages: pa.Table) -> pa.Table:
        rows = []
        phrases = np.frombuffer(b"".join(_payloads(messages, 0)), dtype=np.uint16).reshape(-1, phrase)
        if len(phrases) and len(table):
            b = Block(table, window, phrase)
            found = b.located(phrases)
            b.candidates(found)
            order, shard = b.questions(shards)
            pick = b.first[order]
            place, win = b.c_anchor[pick], b.wins[b.c_at[pick]]
            doc = b.words.doc[place]
            names, lo = np.unique(shard, return_index=True)
            hits = np.packbits(found).tobytes()  # goes back to the block with the first shard's answers
            for n, a, z in zip(names.tolist(), lo.tolist(), [*lo[1:].tolist(), len(shard)], strict=True):
                head = np.flatnonzero(np.append(True, place[a + 1 : z] != place[a : z - 1]))
                size = np.diff(np.append(head, z - a)).astype("<u4")
                d = doc[a:z][head]
                rows.append((n, table.column("block")[0].as_py(), b.grams[place[a:z][head]].tobytes(), size.tobytes(), win[a:z].tobytes(), b.key[d].tobytes(), b.tie[d].tobytes(), None if rows else hits))
        return pa.Table.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_ASK)], schema=_ASK)

    return run


def _answer(table: pa.Table) -> pa.Table:
    """Of one shard: for each window that was asked for, whether an earlier document has it."""
    shard = table.column("shard")[0].as_py()
    size = _joined(table.column("sizes"), "<u4")
    anchor, doc, tie = (np.repeat(_joined(table.column(c), t), size) for c, t in (("anchors", np.uint64), ("docs", np.int64), ("ties", np.int64)))
    win = _joined(table.column("wins"), np.uint64)
    order = np.lexsort((tie, doc, win, anchor))
    new = np.ones(len(order), dtype=bool)
    a, w = anchor[order], win[order]
    new[1:] = (a[1:] != a[:-1]) | (w[1:] != w[:-1])
    head = order[np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))]
    earlier = np.zeros(len(order), dtype=bool)
    earlier[order] = (doc[order] != doc[head]) | (tie[order] != tie[head])
    out, at = [], 0
    for block, own, hits in zip(table.column("block").to_pylist(), table.column("wins"), table.column("hits").to_pylist(), strict=True):
        n = len(own.as_py()) // 8
        out.append((block, 1, shard, n.to_bytes(8, "little") + np.packbits(earlier[at : at + n]).tobytes()))
        if hits is not None:
            out.append((block, 2, shard, hits))
        at += n
    return pa.Table.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(_BLOCK)], schema=_BLOCK)


def _kept_texts(s: words.Slice, keep: np.ndarray) -> list[bytes]:
    """The kept words of each document joined by one space."""
    out = []
    lo = 0
    while lo < s.rows:
        hi = min(max(lo + 1, int(np.searchsorted(s.offsets, s.offsets[lo] + words.SLICE, side="right")) - 1), s.rows)
        chosen = np.flatnonzero(keep[s.first[lo] : s.first[hi]]) + s.first[lo]
        starts, size = s.starts[chosen], s.ends[chosen] - s.starts[chosen] + 1
        end = np.cumsum(size)
        source = np.repeat(starts - (end - size), size) + np.arange(end[-1] if len(end) else 0)
        data = s.data[np.minimum(source, len(s.data) - 1)] if len(source) else np.zeros(0, np.uint8)
        data[end - 1] = 0x20
        bound = np.concatenate([np.zeros(1, np.int64), end])[np.searchsorted(chosen, s.first[lo : hi + 1])]
        raw = data.tobytes()
        out += [raw[a : max(a, b - 1)] for a, b in zip(bound[:-1].tolist(), bound[1:].tolist(), strict=True)]
        lo = hi
    return out


def _drop(shards: int, window: int, phrase: int, kind: pa.DataType):
    names = ["id", "n_words", "n_removed", "kept"]

    def run(table: pa.Table, messages: pa.Table) -> pa.Table:
        if not len(table):
            return pa.Table.from_arrays([pa.array([], t) for t in (kind, pa.int64(), pa.int64(), pa.string())], names=names)
        b = Block(table, window, phrase)
        n = len(b.words.starts)
        marks = np.zeros(n, dtype=bool)
        hits = _payloads(messages, 2)
        if hits:
            b.candidates(np.unpackbits(np.frombuffer(hits[0], np.uint8), count=len(b.grams)).astype(bool))
            order, _ = b.questions(shards)
            bits = [np.unpackbits(np.frombuffer(p, np.uint8, offset=8), count=int.from_bytes(p[:8], "little")) for p in _payloads(messages, 1)]
            earlier = np.zeros(len(order), dtype=bool)
            earlier[order] = np.concatenate([np.zeros(0, np.uint8), *bits]).astype(bool)
            later = np.ones(len(b.c_at), dtype=bool)
            later[b.first] = False
            marks[b.c_at[later | earlier[b.same]]] = True
        gone = words.cover(marks, window, n)
        removed = np.bincount(b.words.doc[gone], minlength=b.words.rows)
        return pa.Table.from_arrays(
            [b.ids.cast(kind), pa.array(np.diff(b.words.first), pa.int64()), pa.array(removed, pa.int64()), pa.array(_kept_texts(b.words, ~gone), pa.binary()).cast(pa.string())],
            names=names,
        )

    return run


def remove_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, phrase: int = PHRASE) -> DataFrame:
    """(id, n_words, n_removed, kept): one row for each input row."""
    ship(docs.sparkSession)
    chars = text_bytes(docs, text_col)
    size = min(max(chars // 20_000, BLOCK_CHARS[0]), BLOCK_CHARS[1])
    blocks, shards = max(1, chars // size), max(1, chars // SHARD_CHARS)
    text = F.coalesce(F.col(text_col), F.lit(""))
    dealt = docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("tie"), text.alias("text")).withColumn("block", F.pmod(F.xxhash64("id", "tie"), F.lit(blocks)))
    from pyspark.sql.pandas.types import to_arrow_type

    kind = dealt.schema["id"].dataType
    by_block = dealt.groupBy("block")
    sent = by_block.applyInArrow(_anchors(shards, window, phrase), "shard long, block long, phrases binary, often binary")
    confirmed = sent.groupBy("shard").applyInArrow(_confirm(phrase), _BLOCK_DDL)
    asked = by_block.cogroup(confirmed.groupBy("block")).applyInArrow(_ask(shards, window, phrase), _ASK_DDL)
    answered = asked.groupBy("shard").applyInArrow(_answer, _BLOCK_DDL)
    return by_block.cogroup(answered.groupBy("block")).applyInArrow(
        _drop(shards, window, phrase, to_arrow_type(kind)), f"id {kind.simpleString()}, n_words long, n_removed long, kept string"
    )
