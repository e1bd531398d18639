"""Span lists and their text form, shared by the personal-data and secret scanners."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa

from redundancy_lens.shipping import ship


def spelled(spans, kinds: tuple[str, ...]) -> str:
    """``kind:start:end`` by start, then by the order of ``kinds``, then by end; comma-joined."""
    place = {k: i for i, k in enumerate(kinds)}
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(set(spans), key=lambda s: (s[1], place[s[0]], s[2])))


def masked(text: str, spans, mask: str) -> str:
    """The text with each maximal union of overlapping spans replaced by ``mask``."""
    joined: list[list[int]] = []
    for _, a, b in sorted(spans, key=lambda s: (s[1], s[2])):
        if joined and a < joined[-1][1]:
            joined[-1][1] = max(joined[-1][1], b)
        else:
            joined.append([a, b])
    out, at = [], 0
    for a, b in joined:
        out += [text[at:a], mask]
        at = b
    return "".join([*out, text[at:]])


def scan_batches(batches: Iterator[pa.RecordBatch], kinds: tuple[str, ...], scan: Callable) -> Iterator[pa.RecordBatch]:
    """(id, text) to (id, base, spans, counts by kind); ``scan`` gives (base spans, all spans) of a text."""
    for batch in batches:
        base, full, counts = [], [], {k: [] for k in kinds}
        for t in batch.column(1):
            own, every = scan(t.as_py() or "")
            base.append(spelled(own, kinds))
            full.append(spelled(every, kinds))
            for k in kinds:
                counts[k].append(sum(s[0] == k for s in own))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(base, pa.string()), pa.array(full, pa.string()), *(pa.array(counts[k], pa.int64()) for k in kinds)],
            names=["id", "base", "spans", *(f"n_{k}" for k in kinds)],
        )


def scan_documents(docs, kinds: tuple[str, ...], make_scan: Callable[[], Callable], id_col: str, text_col: str):
    """One pass without a shuffle; ``make_scan`` is called once in each task."""
    from pyspark.sql import functions as F

    ship(docs.sparkSession)
    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    schema = f"id {source.schema['id'].dataType.simpleString()}, base string, spans string, " + ", ".join(f"n_{k} long" for k in kinds)
    return source.mapInArrow(lambda it: scan_batches(it, kinds, make_scan()), schema)
