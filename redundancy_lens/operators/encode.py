"""A relation as a long table of cells: one row for each tuple and attribute, with the value's canonical literal.

A value is named by its literal alone (``scope='literal'``: one literal in two columns is one value) or by
attribute and literal (``'qualified'``).  NULL is an ordinary value or is skipped.  Nothing here shuffles.

Two values have one literal only if they are equal: doubles are written in full, not-a-number and the infinities have literals of
their own, and the two control characters that this module uses are escaped in data.  Data columns named ``tid`` or
``weight`` are analysed like any other: they stand aside under a longer name while the bookkeeping columns take theirs.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Separates attribute and literal; starts an escape; and the literal of NULL, which no escaped text equals.
UNIT_SEPARATOR, ESCAPE = "\x1f", "\x1e"
NULL_LITERAL = ESCAPE + "NULL"

BOOKKEEPING = re.compile(r"(tid|weight)_*")


def _aside(name: str) -> str:
    """Where :func:`with_tuple_id` keeps a data column: names that clash with bookkeeping get one more underscore."""
    return f"{name}_" if BOOKKEEPING.fullmatch(name) else name


def _escaped(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit(ESCAPE), F.lit(ESCAPE * 2)), F.lit(UNIT_SEPARATOR), F.lit(f"{ESCAPE}U"))


def literal(df: DataFrame, name: str) -> Column:
    """The canonical literal of a column; equal values have equal literals, NULL stays NULL."""
    c, kind = F.col(f"`{name}`"), df.schema[name].dataType
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return (c + F.lit(0).cast(kind)).cast("string")  # one zero
    if isinstance(kind, T.StringType):
        return _escaped(c)
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.date_format(c, "yyyy-MM-dd HH:mm:ss.SSSSSS")
    if isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
        return F.to_json(c)
    if isinstance(kind, T.BinaryType):
        return F.hex(c)
    return c.cast("string")


def value_id(attr: str, lit: Column, scope: str) -> Column:
    safe = attr.replace(ESCAPE, ESCAPE * 2).replace(UNIT_SEPARATOR, f"{ESCAPE}U")
    return lit if scope == "literal" else F.concat(F.lit(safe + UNIT_SEPARATOR), lit)


def _key_part(df: DataFrame, name: str) -> Column:
    part = literal(df, name)
    if isinstance(df.schema[name].dataType, (T.StringType, T.ArrayType, T.MapType, T.StructType)):
        part = F.replace(F.replace(part, F.lit("\\"), F.lit("\\\\")), F.lit("|"), F.lit("\\|"))
    return F.coalesce(part, F.lit(NULL_LITERAL))


def tuple_key(df: DataFrame, key: Sequence[str]) -> Column:
    """The key columns as one text; different keys have different texts. A key of one column is its literal."""
    return F.coalesce(literal(df, key[0]), F.lit(NULL_LITERAL)) if len(key) == 1 else F.concat_ws("|", *(_key_part(df, k) for k in key))


def with_tuple_id(df: DataFrame, key: Sequence[str] | None = None) -> DataFrame:
    """``tid`` from key columns; without a key, equal rows collapse to one with their count in ``weight``.

    A data column ``tid`` or ``weight`` (with any underscores after it) goes on under its name and one underscore more; :func:`cells` finds it there.
    """
    kept = [F.col(f"`{c}`").alias(_aside(c)) for c in df.columns]
    if key:
        return df.select(*kept, tuple_key(df, key).alias("tid"), F.lit(1).cast("bigint").alias("weight"))
    aside = df.select(*kept)
    names = aside.columns
    lits = [F.coalesce(literal(aside, c), F.lit(NULL_LITERAL)) for c in names]
    grouped = aside.groupBy(*(F.col(f"`{c}`") for c in names)).agg(F.count(F.lit(1)).alias("weight"))
    return grouped.withColumn("tid", F.sha2(F.concat_ws(UNIT_SEPARATOR, *lits), 256))


def cells(
    df: DataFrame,
    key: Sequence[str] | None = None,
    scope: str = "qualified",
    null_policy: str = "value",
    discretize: dict[str, Callable[[Column], Column]] | None = None,
    attrs: Sequence[str] | None = None,
    beside: Sequence[str] = (),
) -> DataFrame:
    """(tid, weight, attr, vid, mass, once): mass is one over the tuple's number of cells, so a tuple's masses add up to 1.

    ``once`` is false where the value stands in an earlier attribute of the same tuple. Without ``key`` a column ``tid`` names the tuples
    (as :func:`with_tuple_id` makes it) and ``weight`` beside it weighs them; with ``key`` both are data like any other column. Columns ``beside`` go along with each cell.
    """
    if scope not in ("literal", "qualified") or null_policy not in ("value", "skip"):
        raise ValueError("scope is 'literal' or 'qualified', null_policy 'value' or 'skip'")
    if key is None and "tid" in df.columns:
        rows = df if "weight" in df.columns else df.withColumn("weight", F.lit(1).cast("bigint"))
    else:
        rows = with_tuple_id(df, key)
    names = {(c[:-1] if BOOKKEEPING.fullmatch(c) else c): c for c in rows.columns if c not in ("tid", "weight")}
    attrs = list(attrs or names)
    for name, cut in (discretize or {}).items():
        rows = rows.withColumn(names[name], cut(F.col(f"`{names[name]}`")))
    lits = {a: literal(rows, names[a]) for a in attrs}
    if null_policy == "value":
        lits = {a: F.coalesce(x, F.lit(NULL_LITERAL)) for a, x in lits.items()}
    each = F.array(*(F.struct(F.lit(a).alias("attr"), value_id(a, x, scope).alias("vid")) for a, x in lits.items()))
    held = F.filter(each, lambda x: x["vid"].isNotNull()) if null_policy == "skip" else each
    listed = rows.select("tid", "weight", *beside, held.alias("_held"))
    if scope == "literal":
        listed = listed.withColumn("_held", F.transform("_held", lambda x, i: x.withField("once", F.array_position(F.transform("_held", lambda y: y["vid"]), x["vid"]) == i + 1)))
    # qualified values stand in one attribute, so in a tuple once: said in the column's metadata
    once = F.col("c.once").alias("once") if scope == "literal" else F.lit(True).alias("once", metadata={"always": True})
    exploded = listed.select("tid", "weight", *beside, F.explode("_held").alias("c"), (F.lit(1.0) / F.size("_held")).alias("mass"))
    return exploded.select("tid", "weight", *beside, "c.attr", "c.vid", "mass", once)


def row_values(rows: DataFrame, attrs: Sequence[str]) -> list[Column]:
    """The qualified value of each attribute of rows that :func:`with_tuple_id` made, NULL an ordinary value."""
    names = {(c[:-1] if BOOKKEEPING.fullmatch(c) else c): c for c in rows.columns if c not in ("tid", "weight")}
    return [value_id(a, F.coalesce(literal(rows, names[a]), F.lit(NULL_LITERAL)), "qualified") for a in attrs]


def token_cells(df: DataFrame, key: str, text: str) -> DataFrame:
    """Set-valued objects: the distinct tokens of a text, each with equal mass."""
    tokens = F.array_distinct(F.filter(F.split(F.coalesce(F.col(text), F.lit("")), r"\s+"), lambda x: x != ""))
    rows = df.select(F.col(key).cast("string").alias("tid"), tokens.alias("_t")).where(F.size("_t") > 0)
    return rows.select("tid", F.lit(1).cast("bigint").alias("weight"), F.lit(text).alias("attr"), F.explode("_t").alias("vid"), (F.lit(1.0) / F.size("_t")).alias("mass"), F.lit(True).alias("once", metadata={"always": True}))


def tuple_rows(cell: DataFrame) -> DataFrame:
    """Rows of the tuple matrix: the conditional mass of each value in a tuple (a literal twice in a tuple adds up)."""
    return cell.groupBy("tid", "vid").agg(F.sum("mass").alias("mass"))


def prune_unique(cell: DataFrame) -> DataFrame:
    """Drop values of one tuple only: they never take part in a loss between different objects. Take thresholds before."""
    seen = cell.groupBy("vid").agg(F.count_distinct("tid").alias("n")).where("n > 1").select("vid")
    return cell.join(seen, "vid", "left_semi")
