"""Line deduplication with DataFrame functions only.

Documents are exploded into lines, a line's key (stripped, ASCII lower case) is hashed to 128 bits,
keys are counted by document with map-side partial sums, and keys found too often lose their lines
in every document but the one with the largest id.

Defined results: a null text is one empty line; an empty table gives an empty table; each row counts
as one document, so repeated rows count each and rows that share the largest id all keep the line; a null id is
smaller than any other, and where only null ids hold a key, all of them keep it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm.shared import materialise

BLANKS = " \t\n\x0b\f\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Broadcast the frequent keys up to this many rows (about 48 bytes each); beyond it they are joined by shuffle.
BROADCAST_KEYS = 200_000


def line_key(line: Column) -> Column:
    return F.translate(F.trim(line, F.lit(BLANKS)), UPPER, LOWER)


def line_table(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """One row a line: row identity, the whole input row at position 0, the line, and its key's hashes (null for short keys)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    others = [F.col(f"`{c}`") for c in docs.columns if c != text_col]
    lines = docs.select(
        F.col(id_col).alias("_id"), F.xxhash64(text).alias("_print"), F.struct(*others).alias("_row"), F.posexplode(F.split(text, "\n", -1)).alias("_pos", "_line")
    )
    stripped = F.trim(F.col("_line"), F.lit(BLANKS))
    key = F.when(F.char_length(stripped) >= min_chars, F.translate(stripped, UPPER, LOWER))
    return lines.withColumn("_key", key).select(
        "_id", "_print", F.when(F.col("_pos") == 0, F.col("_row")).alias("_row"), "_pos", "_line",
        F.when(F.col("_key").isNotNull(), F.xxhash64("_key")).alias("_h1"),
        F.when(F.col("_key").isNotNull(), F.xxhash64(F.lit(1), F.col("_key"))).alias("_h2"),
    )


def frequent_keys(docs: DataFrame, id_col: str, text_col: str, min_chars: int, min_docs: int) -> DataFrame:
    """(h1, h2, owner): keys in at least ``min_docs`` documents and the largest id that holds each."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    keys = F.array_distinct(
        F.transform(F.filter(F.split(text, "\n", -1), lambda x: F.char_length(F.trim(x, F.lit(BLANKS))) >= min_chars), line_key)
    )
    each = docs.select(F.col(id_col).alias("_id"), F.explode(keys).alias("_key"))
    return (
        each.select("_id", F.xxhash64("_key").alias("_h1"), F.xxhash64(F.lit(1), F.col("_key")).alias("_h2"))
        .groupBy("_h1", "_h2")
        .agg(F.count(F.lit(1)).alias("_docs"), F.max("_id").alias("_owner"))
        .where(F.col("_docs") >= min_docs)
        .select("_h1", "_h2", "_owner", F.lit(True).alias("_hit"))
    )


def dedup_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 40, min_docs: int = 5, broadcast_keys: int = BROADCAST_KEYS
) -> DataFrame:
    """Columns ``row`` (struct of the input row without its text), n_lines, n_dropped, kept; one row for each input row.

    Lines of one (id, text) pair meet in one group, as large as that text; repeated rows share it and
    are dealt out again from the structs gathered at position 0.
    """
    frequent = materialise(frequent_keys(docs, id_col, text_col, min_chars, min_docs), "line-keys")
    few = frequent.count() <= broadcast_keys
    lines = line_table(docs, id_col, text_col, min_chars)
    marked = lines.join(F.broadcast(frequent) if few else frequent, ["_h1", "_h2"], "left")
    gone = F.col("_h1").isNotNull() & F.col("_hit").isNotNull() & ~F.col("_owner").eqNullSafe(F.col("_id"))
    grouped = (
        marked.select("_id", "_print", "_row", "_pos", F.when(~gone, F.col("_line")).alias("_line"))
        .groupBy("_id", "_print")
        .agg(F.collect_list("_row").alias("_rows"), F.array_sort(F.collect_list(F.struct("_pos", "_line"))).alias("_all"))
    )
    once = grouped.select("_rows", F.filter("_all", lambda x, i: i % F.size("_rows") == 0).alias("_lines"))
    return once.select(
        F.explode("_rows").alias("row"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.size(F.filter("_lines", lambda x: x["_line"].isNull())).cast("long").alias("n_dropped"),
        F.array_join(F.filter(F.transform("_lines", lambda x: x["_line"]), lambda x: x.isNotNull()), "\n").alias("kept"),
    )
