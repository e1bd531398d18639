"""Token ids in flat unsigned integer files with 64-bit document offsets.

A range shuffle orders whole texts by id; each task streams its part's ids to one file and writes an
index of document offsets and ids beside it; a manifest with a row for each file is committed by Spark, so files
of lost attempts are never listed.  Global positions are the offsets in a file plus the prefix sum of the
token counts of the files before it.  Readers map the files into memory where the file system is local.

Defined results: a null text has only the end id; null ids come first; rows of one id are ordered by
their text's hash, then stand in any order when wholly equal; an empty table gives no files.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from redundancy_lens.llm import piece_ids
from redundancy_lens.llm.shared import materialise, shared_path
from redundancy_lens.shipping import ship

#: Pieces in a generation of the encoder's memo: this operator does little else, so it may take more.
MEMO = 500_000

MANIFEST = "part int, file string, width int, n_docs long, n_tokens long"


def _opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def _writer(folder: str, tokenizer: str, end_id: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        coder = piece_ids.loaded(tokenizer, MEMO, added=True)
        system, root = _opened(folder)
        part = TaskContext.get().partitionId()
        name = f"{part:08d}-{uuid.uuid4().hex}"
        end = np.array([end_id], dtype=coder.dtype).tobytes()
        ids, valid, sizes, out = [], [], [], None
        for batch in batches:
            for lo, coded in coder.encode_column(batch.column(1)):
                if out is None:
                    system.create_dir(root, recursive=True)
                    out = system.open_output_stream(f"{root}/{name}.bin")
                names = batch.column(0).slice(lo, len(coded))
                valid.append(np.array(names.is_valid().to_pylist(), dtype=np.uint8))
                ids.append(names.cast(pa.int64()).fill_null(0).to_numpy(zero_copy_only=False).astype("<i8"))
                sizes.append(np.array([len(c) for c in coded], dtype="<u8") // coder.dtype.itemsize + 1)
                out.write(b"".join([x for c in coded for x in (c, end)]))
        if out is not None:
            out.close()
            offsets = np.concatenate([np.zeros(1, "<u8"), np.cumsum(np.concatenate(sizes), dtype="<u8")])
            with system.open_output_stream(f"{root}/{name}.idx") as index:
                for a in (offsets, np.concatenate(ids), np.concatenate(valid)):
                    index.write(a.astype(a.dtype.newbyteorder("<")).tobytes())
            row = {"part": [part], "file": [name], "width": [coder.dtype.itemsize], "n_docs": [len(offsets) - 1], "n_tokens": [int(offsets[-1])]}
            yield pa.RecordBatch.from_pydict(row, schema=pa.schema([("part", pa.int32()), ("file", pa.string()), ("width", pa.int32()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]))

    return write


def write_tokens(docs: DataFrame, tokenizer: str, end_id: int, folder: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write the files under ``folder`` and return the manifest with each file's global base."""
    ship(docs.sparkSession)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).withColumn("tie", F.xxhash64("text"))
    ordered = rows.repartitionByRange(F.col("id").asc_nulls_first(), "tie").sortWithinPartitions(F.col("id").asc_nulls_first(), "tie").select("id", "text")
    manifest = materialise(ordered.mapInArrow(_writer(folder, tokenizer, end_id), MANIFEST), "token-manifest")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).cast("long"))


def _mapped(system: fs.FileSystem, path: str) -> np.ndarray:
    if isinstance(system, fs.LocalFileSystem):
        return np.memmap(path, dtype=np.uint8, mode="r")
    with system.open_input_file(path) as f:
        return np.frombuffer(f.read(), dtype=np.uint8)


def _reader(folder: str):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = _opened(folder)
        for batch in batches:
            for row in batch.to_pylist():
                n, dtype = row["n_docs"], np.dtype(f"<u{row['width']}")
                index = _mapped(system, f"{root}/{row['file']}.idx")
                offsets = np.frombuffer(index[: 8 * (n + 1)].tobytes(), dtype="<u8").astype(np.int64)
                ids = np.frombuffer(index[8 * (n + 1) : 8 * (2 * n + 1)].tobytes(), dtype="<i8")
                valid = np.frombuffer(index[8 * (2 * n + 1) :].tobytes(), dtype=np.uint8).astype(bool)
                tokens = _mapped(system, f"{root}/{row['file']}.bin")
                lo = 0
                while lo < n:
                    hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + (1 << 20), side="right")) - 1)
                    wide = [np.frombuffer(tokens[a * dtype.itemsize : b * dtype.itemsize].tobytes(), dtype=dtype).astype("<u4").tobytes() for a, b in zip(offsets[lo:hi], offsets[lo + 1 : hi + 1], strict=True)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(ids[lo:hi], pa.int64(), mask=~valid[lo:hi]), pa.array(offsets[lo:hi] + row["base"], pa.int64()), pa.array(np.diff(offsets[lo : hi + 1]), pa.int64()), pa.array(wide, pa.binary())],
                        names=["id", "start", "n_tokens", "ids"],
                    )
                    lo = hi

    return read


def read_tokens(manifest: DataFrame, folder: str, tasks: int | None = None) -> DataFrame:
    """(id, start, n_tokens, ids) of every document in the files; ids as little-endian 32-bit bytes."""
    n = tasks or max(1, manifest.count())
    return manifest.repartition(n).mapInArrow(_reader(folder), "id long, start long, n_tokens long, ids binary")


def tokens_on_disk(spark: SparkSession, docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Write and read back in a fresh folder of the shared area."""
    folder = shared_path(spark, "tokens")
    return read_tokens(write_tokens(docs, tokenizer, end_id, folder), folder)
