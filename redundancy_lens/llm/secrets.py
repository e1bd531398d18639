"""Secret scanning with a recursive decoding worklist.

A text is scanned for secrets, then for encoded regions: the whole text and each token with its URL or Unicode escapes
decoded (a secret may hold blanks), runs of
base64, and compressed streams in the bytes of a layer, wherever they start.  Each decoded layer goes on a worklist and is scanned in turn until
nothing new comes out; layers already seen for the same region end the recursion.  Bytes that are no UTF-8 stay in a
layer as lone surrogates, so that a compressed stream within it is found whole.  Spans found in
a layer are mapped back to code points of the original text.

Defined results: a null or empty text has no spans; every layer is scanned whole; base spans always
stay, decoded ones are added.  A run of base64 has 16 characters at least: fewer decode to fewer than the twelve that the shortest
secret has.  An escape sign escaped five times over or more is read at once, with all its levels but one taken off.
"""

from __future__ import annotations

import base64
import bz2
import hashlib
import io
import lzma
import re
import zlib
from bisect import bisect_right
from collections import deque
from collections.abc import Iterator

import zstandard

from redundancy_lens.llm.shared import lighten
from redundancy_lens.llm.spans import masked, scan_documents
from redundancy_lens.shipping import ship

KINDS = ("assign", "access", "hex")

# What counts as a secret.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST_VALUE, LEAST_ACCESS = 6, 20

TOKEN = re.compile(r"\S+")
PERCENT = re.compile(r"(?:%[0-9A-Fa-f]{2})+")
SLASHED = re.compile(r"\\u([0-9A-Fa-f]{4})|\\x([0-9A-Fa-f]{2})|\\U([0-9A-Fa-f]{8})")
#: Base64 in one line or wrapped; the last line of it may be short.
RUN = re.compile(r"[A-Za-z0-9+/_-]{16,}(?:[\x20\t]*\r?\n[\x20\t]*[A-Za-z0-9+/_-]{16,})*(?:[\x20\t]*\r?\n[\x20\t]*[A-Za-z0-9+/_-]+)?={0,2}")
LINE = re.compile(r"[A-Za-z0-9+/=_-]+")
#: How a zlib stream starts in base64, and how gzip, bzip2, xz and zstandard streams start in bytes.
PACKED = re.compile(r"(?=eA[E-H]|eF[4-7]|eJ[w-z]|eN[o-r])")
MAGIC = re.compile(rb"(?=\x1f\x8b\x08|BZh[1-9](?:1AY&SY|\x17rE8P\x90)|\xfd7zXZ\x00|\x28\xb5\x2f\xfd)")
#: Bytes that are no UTF-8, as they stand in a layer.
RAW = re.compile("[\udc80-\udcff]")
#: An escape sign that is itself escaped, again and again.
NESTED = re.compile(r"%(?:25){4,}|\\(?:u005[cC]){4,}|\\(?:x5[cC]){4,}")
UNBROKEN = b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-= \t\r\n"


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """The three patterns, leftmost and not overlapping within a kind. Runs of hex shorter than the minimum can't match."""
    out = [("assign", *m.span()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST_VALUE]
    if "AKIA" in text:
        out += [("access", *m.span()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    out += [("hex", *m.span()) for m in HEX.finditer(text)]
    return out


class Layer:
    """A decoded text with, for each piece of it, the range of the original it came from."""

    def __init__(self, text: str, cuts: list[int], ranges: list[tuple[int, int]], exact: list[bool]) -> None:
        self.text, self.cuts, self.ranges, self.exact = text, cuts, ranges, exact

    def origin(self, start: int, end: int) -> tuple[int, int]:
        i, j = bisect_right(self.cuts, start) - 1, bisect_right(self.cuts, end - 1) - 1
        a = self.ranges[i][0] + (start - self.cuts[i] if self.exact[i] else 0)
        b = self.ranges[j][0] + (end - self.cuts[j]) if self.exact[j] else self.ranges[j][1]
        return a, b


def _unescaped(token: str, at: int, pattern: re.Pattern, decode) -> Layer | None:
    text, cuts, ranges, exact, size, last = [], [], [], [], 0, 0
    for m in pattern.finditer(token):
        try:
            got = decode(m)
        except (ValueError, OverflowError):
            continue
        for piece, a, b, same in ((token[last : m.start()], last, m.start(), True), (got, m.start(), m.end(), False)):
            if piece:
                text.append(piece)
                cuts.append(size)
                ranges.append((at + a, at + b))
                exact.append(same)
                size += len(piece)
        last = m.end()
    if last == 0:
        return None
    if token[last:]:
        text.append(token[last:])
        cuts.append(size)
        ranges.append((at + last, at + len(token)))
        exact.append(True)
    return Layer("".join(text), cuts, ranges, exact)


def _percent(m: re.Match) -> str:
    return bytes.fromhex(m[0].replace("%", "")).decode("utf-8", "surrogateescape")


def _slashed(m: re.Match) -> str:
    return chr(int(m[1] or m[2] or m[3], 16))


#: Bytes of an inflated layer that are scanned at once; a longer one is scanned in windows that overlap by ``OVERLAP``.
LARGEST_LAYER, OVERLAP, FEED = 64 << 20, 64 << 10, 1 << 16


def _stream(data: bytes):
    """The decompressor for what ``data`` starts with, or None."""
    if data[:4] == b"\x28\xb5\x2f\xfd":
        return zstandard.ZstdDecompressor()
    if data[:2] == b"\x1f\x8b":
        return zlib.decompressobj(31)
    if data[:3] == b"BZh":
        return bz2.BZ2Decompressor()
    if data[:6] == b"\xfd7zXZ\x00":
        return lzma.LZMADecompressor()
    if len(data) > 1 and data[0] == 0x78 and (data[0] << 8 | data[1]) % 31 == 0:
        return zlib.decompressobj()
    return None


_BROKEN = (zlib.error, OSError, EOFError, ValueError, lzma.LZMAError, zstandard.ZstdError)


def inflate(data: bytes, largest: int = LARGEST_LAYER) -> bytes | None:
    """The whole content of a gzip, zlib, bzip2, xz or zstandard layer, or None where it is broken or beyond ``largest``."""
    try:
        stream = _stream(data)
        if stream is None:
            return None
        if isinstance(stream, zstandard.ZstdDecompressor):
            out = stream.stream_reader(data).read(largest + 1)
            return out if len(out) <= largest else None
        out = stream.decompress(data, largest + 1)
        return out if stream.eof and len(out) <= largest else None
    except _BROKEN:
        return None


def _inflated(data: bytes) -> Iterator[tuple[bytes, int]]:
    """(content, bytes of ``data`` used so far) in pieces of bounded size, member after member; what precedes a fault is given too."""
    at = 0
    try:
        while (stream := _stream(data[at : at + 8])) is not None:
            if isinstance(stream, zstandard.ZstdDecompressor):
                reader = stream.stream_reader(io.BytesIO(data[at:]), read_across_frames=True)
                while piece := reader.read(1 << 20):
                    yield piece, len(data)
                return
            start, more = at, b""
            while not stream.eof:
                fed = more
                if not fed and getattr(stream, "needs_input", True):
                    fed = data[at : at + FEED]
                    at += len(fed)
                    if not fed:
                        if hasattr(stream, "flush"):
                            yield stream.flush(), at
                        return
                piece = stream.decompress(fed, 1 << 20)
                more = getattr(stream, "unconsumed_tail", b"")
                if stream.eof:
                    at -= len(stream.unused_data)
                if piece:
                    yield piece, at
            if at == start:
                return
    except _BROKEN:
        return


def _faulty(head: bytes) -> bool:
    """Whether a zlib layer breaks off in its head, as what only looks like one soon does."""
    try:
        if head[:1] == b"x":
            zlib.decompressobj().decompress(head, 1 << 20)
    except zlib.error:
        return True
    return False


def _windows(data: bytes, largest: int) -> Iterator[tuple[str, int]]:
    """(text, bytes of ``data`` used) of a compressed layer: whole up to ``largest`` bytes, else in windows that overlap.

    A window starts again at the blanks and base64 characters that end the one before, so that none is split, and ``OVERLAP`` before them.
    """
    held, size, used, total = [], 0, 0, 0
    for piece, used in _inflated(data):
        held.append(piece)
        size += len(piece)
        if size >= largest:
            total = total or deque(_inflated(data), maxlen=1)[0][1]
            whole = b"".join(held)
            yield whole.decode("utf-8", "surrogateescape"), total
            open_from = len(whole.rstrip(UNBROKEN))
            held = [whole[max(0, open_from - OVERLAP) if open_from > largest // 2 else max(0, len(whole) - OVERLAP) :]]
            size = len(held[0])
    if size:
        yield b"".join(held).decode("utf-8", "surrogateescape"), total or used


class Run:
    """A run of base64, its lines joined. ``body`` is spelled with + and /; ``places`` are (index in ``full``, place in the text) of its lines."""

    def __init__(self, m: re.Match) -> None:
        lines = [(x.start(), x[0]) for x in LINE.finditer(m[0])]
        self.full = "".join(x for _, x in lines).replace("-", "+").replace("_", "/")
        self.body = self.full.rstrip("=")
        self.at, self.places, size = [], [], 0
        for start, x in lines:
            self.at.append(size)
            self.places.append(m.start() + start)
            size += len(x)

    def place(self, i: int) -> int:
        k = bisect_right(self.at, i) - 1
        return self.places[k] + i - self.at[k]

    def decoded(self, start: int, end: int | None = None) -> bytes:
        """What the characters from ``start`` on decode to; a character that is left over is dropped."""
        body = self.body[start:end]
        body = body[: len(body) - (len(body) % 4 == 1)]
        return base64.b64decode(body + "=" * (-len(body) % 4))

    def span(self, first: int, past: int) -> tuple[int, int]:
        """The range of the text that holds the characters, clipped to the run."""
        return self.place(first), self.place(min(past, len(self.full)) - 1) + 1


class Armoured:
    """A layer in base64 read from ``start`` on: groups of four characters map to three bytes."""

    def __init__(self, run: Run, start: int) -> None:
        self.run, self.start, self.text = run, start, run.decoded(start).decode("utf-8", "surrogateescape")

    def origin(self, start: int, end: int) -> tuple[int, int]:
        low = len(self.text[:start].encode("utf-8", "surrogateescape"))
        high = low + len(self.text[start:end].encode("utf-8", "surrogateescape"))
        return self.run.span(self.start + 4 * (low // 3), self.start + 4 * ((high - 1) // 3) + 4)


def _unarmoured(run: Run, largest: int) -> Iterator[Layer | Armoured]:
    """The layers in a run: read at all four alignments, for what precedes the base64 shifts it, and from every head of a zlib layer.

    Bytes that are no UTF-8 become one lone surrogate each; no pattern matches those.
    """
    for start in range(4):  # compressed streams within are found when the layer is decoded in its turn
        yield Armoured(run, start)
    for m in PACKED.finditer(run.body):
        head = run.decoded(m.start(), m.start() + 4096)
        for text, used in _windows(head if _faulty(head) else run.decoded(m.start()), largest):
            end = m.start() + 4 * -(-used // 3)
            yield Layer(text, [0], [run.span(m.start(), end)], [False])


def _streams(text: str, largest: int) -> Iterator[Layer]:
    """The content of compressed streams in the bytes of a layer: anywhere by their signs, of zlib at its start."""
    raw = text.encode("utf-8", "surrogateescape")
    heads = [m.start() for m in MAGIC.finditer(raw)]
    if raw[:1] == b"x" and _stream(raw[:2]) is not None and not _faulty(raw[:4096]):
        heads.insert(0, 0)
    for head in heads:
        first = len(raw[:head].decode("utf-8", "surrogateescape"))
        for content, used in _windows(raw[head:], largest):
            past = first + len(raw[head : head + used].decode("utf-8", "surrogateescape"))
            yield Layer(content, [0], [(first, min(max(past, first + 1), len(text)))], [False])


def _flattened(m: re.Match) -> str:
    return {"%": "%25", "u": "\\u005c", "x": "\\x5c"}[m[0][0] if m[0][0] == "%" else m[0][1]]


def decoded_layers(text: str, largest: int = LARGEST_LAYER) -> Iterator[Layer | Armoured]:
    """Every layer that one step of decoding gives."""
    if ("%" in text or "\\" in text) and NESTED.search(text):
        yield _unescaped(text, 0, NESTED, _flattened)
    elif "%" in text or "\\" in text:
        whole = [x for x in (_unescaped(text, 0, PERCENT, _percent), _unescaped(text, 0, SLASHED, _slashed)) if x]
        yield from whole
        for m in TOKEN.finditer(text) if whole else ():
            token, at = m[0], m.start()
            if "%" in token or "\\" in token:
                yield from (x for x in (_unescaped(token, at, PERCENT, _percent), _unescaped(token, at, SLASHED, _slashed)) if x)
    if RAW.search(text) or text[:1] == "x":
        yield from _streams(text, largest)
    if any(len(w) > 15 for w in text.split()):
        for m in RUN.finditer(text):
            yield from _unarmoured(Run(m), largest)


def scan(text: str, largest: int = LARGEST_LAYER) -> tuple[list, list]:
    """(base spans, all spans) of a text."""
    base = base_spans(text)
    found = set(base)
    work = [(decoded_layers(text, largest), ())]
    seen = set()
    while work:
        layers, above = work[-1]
        layer = next(layers, None)
        if layer is None:
            work.pop()
            continue
        path = (*above, layer)
        span = (0, len(layer.text))
        for up in reversed(path):
            span = up.origin(*span)
        key = (span, hashlib.blake2b(layer.text.encode("utf-8", "surrogatepass"), digest_size=16).digest())
        if key in seen:
            continue
        seen.add(key)
        for kind, a, b in base_spans(layer.text):
            for up in reversed(path):
                a, b = up.origin(a, b)
            found.add((kind, a, b))
        work.append((decoded_layers(layer.text, largest), path))
    return base, list(found)


def scan_secrets(docs, id_col: str = "doc_id", text_col: str = "text"):
    """(id, base, spans, n_assign, n_access, n_hex) of every row; spans spelled ``kind:start:end``."""
    return scan_documents(docs, KINDS, lambda: scan, id_col, text_col)


def redact(docs, text_col: str = "text", mask: str = "[SECRET]"):
    """All rows and columns of ``docs`` with every secret span, decoded ones too, replaced by ``mask``; null texts stay null."""
    import pyarrow as pa

    ship(docs.sparkSession)
    place = docs.columns.index(text_col)

    def run(batches):
        lighten()
        for batch in batches:
            texts = [None if t is None else masked(t, scan(t)[1], mask) for t in batch.column(place).to_pylist()]
            columns = batch.columns
            columns[place] = pa.array(texts, batch.schema.field(place).type)
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema)

    return docs.mapInArrow(run, docs.schema)
