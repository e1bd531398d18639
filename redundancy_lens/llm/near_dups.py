"""Near duplicates by a chosen-path set similarity join over word shingles.

1. Each document becomes its set of five-word shingles: its size, a digest of the whole set and a sketch of
   minimum hashes.  Documents of equal sets are one vertex from here on.
2. Independent trees branch the vertices: at a node one or two sketch positions are chosen by the node's own
   hash and each vertex goes to the child of the value it has there.  Members of nodes of at most
   ``small_node`` vertices are compared with each other by sketch; larger nodes first link all members to one of them.
   The chance to lose a pair at the threshold is below 2**-30 where nodes are compared at the first level and
   below one in a thousand at the last.
3. Candidate pairs are confirmed on the full sets of whole texts, compared by their words and not by hashes, first a forest of them, then, after the
   components are known, those that still join two components.
4. A large node whose members are one component has no link left to find.  One of at most ``tile_node`` members with several components is
   compared exhaustively in tiles: first by sketch, which leaves the members that may have a link across components, then those by their
   full sets; a tile gives out no more links than it has components.  A larger node is branched on, and at the last level compared in tiles too,
   so no node is cut short.
5. Components are found by contraction: every vertex moves to its smallest neighbour, in tables.

Defined results: a null, empty or blank text has no shingles and is a component of its own; a text of fewer words
is one shingle; null ids take part by their text but never give a component its id (a component of only null ids has a
null id and keeps all its rows); repeated rows are one vertex; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm import words
from redundancy_lens.llm.shared import free_name, lighten, materialise
from redundancy_lens.shipping import ship

SHINGLE, LEAST_PERCENT = 5, 75

#: Sketch positions; root positions (trees of one or two first positions each); levels; largest nodes compared by pairs, and in tiles.
POSITIONS, ROOTS, LEVELS, SMALL_NODE, TILE_NODE = 64, 16, 6, 24, 8192

#: Positions of the comparison sketch (the first ``POSITIONS`` in full, the others by one byte) and how many must agree: five
#: deviations below the mean of a pair at the threshold.
WIDTH, LEAST_AGREEING = 256, 157

#: How many of the first ``POSITIONS`` must agree before the others are looked at: six deviations below that mean.
FIRST_AGREEING = 27

#: Rows of two keys in a file of a round of contraction.
FILE_ROWS = 100_000

#: Members and shingles of one side of a tile.
TILE, TILE_SHINGLES = 2048, 1 << 18

#: Broadcast the wanted vertices up to this many rows (about 40 bytes each); beyond it, a shuffle join.
BROADCAST_ROWS = 500_000

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_FACTORS = words.seeded(WIDTH, 5) | np.uint64(1)


def shingle_sets(texts: pa.Array, k: int = SHINGLE) -> Iterator[list[np.ndarray]]:
    """For successive groups of texts, each text's sorted distinct shingle hashes."""
    for s in words.slices(texts):
        h = s.hashes(0, _LOWER[s.data])
        grams = words.ngram(h, k)
        out = []
        for a, b in zip(s.first[:-1].tolist(), s.first[1:].tolist(), strict=True):
            if b - a >= k:
                x = np.sort(grams[a : b - k + 1])
                out.append(x[np.append(True, x[1:] != x[:-1])])
            elif b > a:
                out.append(words.ngram(h[a:b], b - a, seed=10 + b - a))
            else:
                out.append(h[:0])
        yield out


def sketch(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Minimum of each position's hash over each non-empty range, folded to 32 bits: an array (ranges, ``WIDTH``)."""
    out = np.empty((len(bounds), WIDTH), dtype=np.int32)
    for i in range(WIDTH):
        least = np.minimum.reduceat(values * _FACTORS[i], bounds)
        out[:, i] = words.mix(least).astype(np.uint32).view(np.int32)
    return out


def compact(full: np.ndarray) -> np.ndarray:
    """Bytes of the comparison sketch, a row a set: 32 bits of the first positions, 8 of the others."""
    head = np.ascontiguousarray(full[:, :POSITIONS]).view(np.uint8)
    return np.concatenate([head, (full[:, POSITIONS:] & 255).astype(np.uint8)], axis=1)


def unpacked(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The two parts of compact sketches: (rows, POSITIONS) and (rows, WIDTH - POSITIONS)."""
    size = 4 * POSITIONS + WIDTH - POSITIONS
    raw = np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint8).reshape(-1, size)
    return np.ascontiguousarray(raw[:, : 4 * POSITIONS]).view("<u4"), raw[:, 4 * POSITIONS :]


FEATURES = "id {kind}, tie long, n long, digest binary, sig array<int>, cmp binary"


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    lighten()
    for batch in batches:
        at = 0
        for sets in shingle_sets(batch.column(2)):
            size = np.array([len(x) for x in sets], dtype=np.int64)
            held = np.flatnonzero(size)
            sigs: list = [None] * len(sets)
            cmps: list = [None] * len(sets)
            if len(held):
                bounds = np.concatenate([np.zeros(1, np.int64), np.cumsum(size[held])[:-1]])
                full = sketch(np.concatenate([sets[i] for i in held]), bounds)
                for i, row, short in zip(held.tolist(), full, compact(full), strict=True):
                    sigs[i], cmps[i] = row[:POSITIONS], short.tobytes()
            digests = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() if len(x) else None for x in sets]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(at, len(sets)), batch.column(1).slice(at, len(sets)), pa.array(size), pa.array(digests, pa.binary()), pa.array(sigs, pa.list_(pa.int32())), pa.array(cmps, pa.binary())],
                names=["id", "tie", "n", "digest", "sig", "cmp"],
            )
            at += len(sets)


def features(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    ship(docs.sparkSession)
    text = F.coalesce(F.col(text_col), F.lit(""))
    source = docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("tie"), text.alias("text"))
    return source.mapInArrow(_features, FEATURES.format(kind=source.schema["id"].dataType.simpleString()))


def vertices(rows: DataFrame) -> DataFrame:
    """(k, digest, least, id, tie, sig): one row a distinct set. ``k`` is a 64-bit key, or the digest where 64 bits collide."""
    each = rows.where("n > 0").groupBy("digest").agg(
        F.min("id").alias("least"), F.min(F.struct(F.col("id").isNull().alias("none"), "id", "tie")).alias("held"), F.first("sig").alias("sig"), F.first("cmp").alias("cmp"), F.first("n").alias("n")
    )
    named = materialise(each.select(F.xxhash64("digest").alias("k"), "digest", "least", "held.id", "held.tie", "sig", "cmp", "n"), "near-vertices")
    n = named.agg(F.count(F.lit(1)).alias("a"), F.count_distinct("k").alias("b")).first()
    return named if n["a"] == n["b"] else named.withColumn("k", F.col("digest"))


def _child(parent, position, value):
    return F.xxhash64(parent, position, value)


def _sized(rows: DataFrame, label: str) -> DataFrame:
    """Rows of nodes with two members at least, with the node's size and its leads: members drawn by four orders, so that stars differ."""
    if rows.schema["k"].dataType.simpleString() == "bigint":  # an order for each mask: the smallest key after flipping its bits
        masks = words.seeded(4, 9).astype(np.int64).tolist()
    else:
        masks = []
    draws = [F.min(F.col("k").bitwiseXOR(F.lit(m))).alias(f"d{i}") for i, m in enumerate(masks)] or [F.min("k").alias("d0")]
    nodes = rows.groupBy("node").agg(F.count(F.lit(1)).alias("size"), *draws).where("size > 1")
    choices = [F.col(f"d{i}").bitwiseXOR(F.lit(m)) for i, m in enumerate(masks)] or [F.col("d0")]
    lead = F.element_at(F.array(*choices), (F.pmod("node", F.lit(len(choices))) + 1).cast("int"))
    written = materialise(nodes.select("node", "size", lead.alias("lead")), f"{label}-nodes")  # both sides of the join are plain shuffles, so a hot node can be split
    return materialise(rows.join(written, "node"), label)


def _candidates(sized: DataFrame, small_node: int) -> DataFrame:
    """All pairs of the small nodes, and of the large ones the pairs with the lead."""
    members = sized.where(F.col("size") <= small_node).groupBy("node").agg(F.sort_array(F.collect_set("k")).alias("m")).select("m").distinct()
    close = members.select("m", F.explode("m").alias("a")).select("a", F.explode(F.filter("m", lambda x: x > F.col("a"))).alias("b"))
    star = sized.where((F.col("size") > small_node) & (F.col("k") != F.col("lead"))).select(F.least("k", "lead").alias("a"), F.greatest("k", "lead").alias("b"))
    return close.union(star).distinct()


def first_nodes(vertex: DataFrame) -> DataFrame:
    """(k, n, root, node): the nodes of the first level and the position each comes from."""
    roots = F.array(*(_child(F.lit(-1), F.lit(i), F.col("sig")[i]) for i in range(ROOTS)))
    return vertex.select("k", "n", F.posexplode(roots).alias("root", "node"))


def _with_vertex(rows: DataFrame, vertex: DataFrame, columns: list[str]) -> DataFrame:
    """Rows of (k, any columns of a node) with columns of the vertex.

    The nodes of a vertex (a bounded number) are gathered first, so a sketch is joined once a vertex and not once a node.
    """
    others = [c for c in rows.columns if c != "k"]
    held = rows.groupBy("k").agg(F.collect_list(F.struct(*others)).alias("nodes"))
    return held.join(vertex.select("k", *columns), "k").select("k", *columns, F.explode("nodes").alias("at")).select("k", *columns, *(F.col(f"at.{c}").alias(c) for c in others))


def children(large: DataFrame, vertex: DataFrame) -> DataFrame:
    """The next level of nodes: one or two positions a node, chosen by its hash."""
    pick = lambda salt: F.lit(ROOTS).cast("long") + F.pmod(F.xxhash64("node", F.lit(salt)), F.lit(POSITIONS - ROOTS))
    chosen = F.when(F.pmod(F.xxhash64("node", F.lit(0)), F.lit(3)) == 0, F.array(pick(1), pick(2))).otherwise(F.array(pick(1)))
    held = _with_vertex(large, vertex, ["sig", "n"]).select("k", "n", "node", "sig", F.explode(F.array_distinct(chosen)).alias("c"))
    return held.select("k", "n", F.lit(-1).alias("root"), _child(F.col("node"), F.col("c"), F.get("sig", F.col("c").cast("int"))).alias("node"))


def _agreeing(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        (xa, ya), (xb, yb) = unpacked(batch.column(2)), unpacked(batch.column(3))
        mask = pa.array((xa == xb).sum(axis=1) + (ya == yb).sum(axis=1) >= LEAST_AGREEING)
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], names=["a", "b"])


def alike(pairs: DataFrame, vertex: DataFrame) -> DataFrame:
    """Pairs whose set sizes allow the threshold and whose sketches agree in enough positions."""
    a, b = (vertex.select(F.col("k").alias(c), F.col("cmp").alias(f"s{c}"), F.col("n").alias(f"n{c}")) for c in "ab")
    both = pairs.join(a, "a").join(b, "b").where(F.least("na", "nb") * 100 >= F.greatest("na", "nb") * LEAST_PERCENT)
    kind = vertex.schema["k"].dataType.simpleString()
    return both.select("a", "b", "sa", "sb").mapInArrow(_agreeing, f"a {kind}, b {kind}")


def wanted_texts(docs: DataFrame, vertex: DataFrame, names: DataFrame, id_col: str, text_col: str, broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """(k, text) of the vertices in ``names``, written once."""
    need = materialise(vertex.select("k", "id", "tie").join(names, "k", "left_semi"), "near-wanted")
    few = need.count() <= broadcast_rows
    text = F.coalesce(F.col(text_col), F.lit(""))
    source = docs.select(F.col(id_col).alias("d_id"), F.xxhash64(text).alias("d_tie"), text.alias("text"))
    joined = source.join(F.broadcast(need) if few else need, F.col("d_id").eqNullSafe(F.col("id")) & (F.col("d_tie") == F.col("tie")))
    return materialise(joined.select("k", "text").dropDuplicates(["k"]), "near-texts")


def ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("k")).union(pairs.select("b")).distinct()


#: Bytes of text that are confirmed at once (or one pair).
CONFIRMED_BYTES = 1 << 20


def numbered_sets(texts: pa.Array, k: int = SHINGLE) -> list[np.ndarray]:
    """Each text's sorted distinct shingles as numbers that are equal exactly where the words are, among the given texts."""
    data, offsets = words.utf8(texts)
    s = words.word_table(_LOWER[data], offsets)
    names, word = words.distinct(s.data, s.starts, s.ends)
    n = len(names)
    if n**k < 1 << 63:
        grams = word[: max(0, len(word) - k + 1)]
        for i in range(1, k):
            grams = grams * n + word[i : len(word) - k + 1 + i]
    else:  # pairs, then pairs of pairs, are numbered anew
        grams, taken = word, 1
        while taken < k:
            step = min(taken, k - taken)
            _, grams = np.unique(grams[:-step] * len(data) + grams[step:], return_inverse=True)
            taken += step
    short, out = {}, []
    for a, b in zip(s.first[:-1].tolist(), s.first[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(grams[a : b - k + 1]))
        else:  # the whole sequence is one shingle
            out.append(np.array([-1 - short.setdefault(tuple(word[a:b].tolist()), len(short))][: b - a], dtype=np.int64))
    return out


def _linked(x: np.ndarray, y: np.ndarray) -> bool:
    low, high = sorted((len(x), len(y)))
    if not low or 100 * low < LEAST_PERCENT * high:
        return False
    shared = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * shared >= LEAST_PERCENT * (low + high - shared)


def _confirming(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sets are made for a few pairs at a time, whatever the size of the batch."""
    for whole in batches:
        size = np.cumsum(np.diff(words.utf8(whole.column(2))[1]) + np.diff(words.utf8(whole.column(3))[1]))
        lo = 0
        while lo < len(whole):
            hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + CONFIRMED_BYTES, side="right")))
            batch = whole.slice(lo, hi - lo)
            sets = numbered_sets(pa.concat_arrays([batch.column(2), batch.column(3)]))
            mask = pa.array([_linked(x, y) for x, y in zip(sets[: len(batch)], sets[len(batch) :], strict=True)], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], names=["a", "b"])
            lo = hi


def confirmed(pairs: DataFrame, texts: DataFrame, label: str) -> DataFrame:
    """Pairs whose full shingle sets reach the threshold."""
    kind = pairs.schema["a"].dataType.simpleString()
    both = pairs.join(texts.select(F.col("k").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("k").alias("b"), F.col("text").alias("tb")), "b")
    return materialise(both.select("a", "b", "ta", "tb").mapInArrow(_confirming, f"a {kind}, b {kind}"), label)


def components(edges: DataFrame) -> DataFrame | None:
    """(k, label) of every vertex on an edge, or None without edges.

    Each round moves a vertex to the smallest of itself and its neighbours and rewrites the edges; keys are hashes, so
    a round leaves a constant share of the vertices and the number of rounds grows with the logarithm.
    """
    moves = []
    while n := edges.count():  # rows only get fewer, so few files hold a round's tables
        parts = -(-n // FILE_ROWS)
        both = edges.union(edges.select("b", "a"))
        move = materialise(both.groupBy("a").agg(F.least("a", F.min("b")).alias("to")).coalesce(2 * parts), "near-move")
        moves.append(move)
        left, right = move.select("a", F.col("to").alias("x")), move.select(F.col("a").alias("b"), F.col("to").alias("y"))
        edges = materialise(edges.join(left, "a").join(right, "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct().coalesce(parts), "near-edges")
    if not moves:
        return None
    label, parts = moves[0].select(F.col("a").alias("k"), F.col("to").alias("label")), -(-moves[0].count() // FILE_ROWS)
    for move in moves[1:]:
        label = label.join(move.select(F.col("a").alias("label"), "to"), "label", "left").select("k", F.coalesce("to", "label").alias("label"))
    return materialise(label.coalesce(parts), "near-labels")


def _forest(pairs: DataFrame) -> DataFrame:
    """One pair for each vertex that has a smaller partner."""
    return pairs.groupBy("b").agg(F.min("a").alias("a")).select("a", "b")


def _across(pairs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """Pairs that do not yet lie in one component."""
    if labels is None:
        return pairs
    a, b = (labels.select(F.col("k").alias(c), F.col("label").alias(f"l{c}")) for c in "ab")
    return pairs.join(a, "a", "left").join(b, "b", "left").where(F.coalesce("la", "a") != F.coalesce("lb", "b")).select("a", "b")


def _named(large: DataFrame, labels: DataFrame | None, label: str) -> DataFrame:
    """(node, root, k, n, label, main, size, and how many tiles its outside and all its members fill): members of large nodes that hold several components.

    ``main`` is the node's most frequent component; what is outside is compared with everything.
    """
    held = large.groupBy("k").agg(F.collect_list(F.struct("node", "root", "n")).alias("nodes"))
    held = held.withColumn("label", F.col("k")) if labels is None else held.join(labels, "k", "left").withColumn("label", F.coalesce("label", "k"))
    row = held.select("k", "label", F.explode("nodes").alias("at")).select("k", "label", "at.node", "at.root", "at.n")
    parts = row.groupBy("node", "label").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("s"))
    main = parts.groupBy("node").agg(F.sum("c").alias("size"), F.sum("s").alias("s"), F.max(F.struct("c", "label", "s")).alias("m")).where("m.c < size")
    tiles = lambda count, shingles: F.greatest(F.ceil(count / TILE), F.ceil(shingles / TILE_SHINGLES), F.lit(1)).cast("int")
    outside = tiles(F.col("size") - F.col("m.c"), F.col("s") - F.col("m.s"))
    mixed = materialise(main.select("node", "size", F.col("m.label").alias("main"), outside.alias("tiles_out"), tiles(F.col("size"), F.col("s")).alias("tiles_all")), f"{label}-nodes")
    return materialise(row.join(mixed, "node"), label)


def _tiled(rows: DataFrame, columns: list[str]) -> DataFrame:
    """Rows of ``_named`` dealt into tiles: members outside the main component (``left``) against all members; a task holds two of about ``TILE``."""
    place = lambda count: F.pmod(F.xxhash64("k", "node"), F.col(count)).cast("int")
    spread = lambda count: F.explode(F.sequence(F.lit(0), F.col(count) - 1))
    outside = F.col("label") != F.col("main")
    left = rows.where(outside).select("node", "root", place("tiles_out").alias("x"), spread("tiles_all").alias("y"), "k", "label", F.lit(True).alias("left"), F.lit(True).alias("outside"), *columns)
    right = rows.select("node", "root", spread("tiles_out").alias("x"), place("tiles_all").alias("y"), "k", "label", F.lit(False).alias("left"), outside.alias("outside"), *columns)
    return left.union(right)


def _codes(table: pa.Table) -> tuple[list, np.ndarray, np.ndarray]:
    """Keys, and keys and labels as ranks that compare like them."""
    keys, labels = table.column("k").to_pylist(), table.column("label").to_pylist()
    rank = {x: i for i, x in enumerate(sorted({*keys, *labels}))}
    return keys, np.array([rank[x] for x in keys]), np.array([rank[x] for x in labels])


def _may_link(rooted: bool):
    """The members of a tile that may have a link across components, by size and sketch.

    With ``rooted`` a pair is looked at only in the node of the first root position it agrees in.
    """

    def run(table: pa.Table) -> pa.Table:
        left = table.column("left").to_numpy()
        outside, n, root = table.column("outside").to_numpy(), table.column("n").to_numpy(), table.column("root")[0].as_py()
        wide, narrow = unpacked(table.column("cmp"))
        _, key, label = _codes(table)
        every, b = np.flatnonzero(left), np.flatnonzero(~left)
        keep = np.zeros(table.num_rows, dtype=bool)
        for at in range(0, len(every), 256):  # the arrays of pairs follow the slice
            a = every[at : at + 256]
            low, high = np.minimum(n[a][:, None], n[b][None, :]), np.maximum(n[a][:, None], n[b][None, :])
            open_pair = (100 * low >= LEAST_PERCENT * high) & (label[a][:, None] != label[b][None, :])
            open_pair &= ~outside[b][None, :] | (key[a][:, None] < key[b][None, :])
            for i in range(root if rooted else 0):
                open_pair &= wide[a, i][:, None] != wide[b, i][None, :]
            agreeing = np.zeros(open_pair.shape, dtype=np.uint8)
            for i in range(POSITIONS):
                agreeing += wide[a, i][:, None] == wide[b, i][None, :]
            x, y = np.nonzero(open_pair & (agreeing >= FIRST_AGREEING))
            for lo in range(0, len(x), 1 << 16):
                p, q = x[lo : lo + (1 << 16)], y[lo : lo + (1 << 16)]
                good = (narrow[a[p]] == narrow[b[q]]).sum(axis=1) + agreeing[p, q] >= LEAST_AGREEING
                keep[a[p[good]]] = keep[b[q[good]]] = True
        return table.select(["node", "x", "y", "k", "label", "left"]).filter(pa.array(keep))

    return run


def _tile_links(kind: pa.DataType):
    """Links between the left and right members of a tile on full sets: only such as join two components that earlier ones have not joined."""

    def run(table: pa.Table) -> pa.Table:
        keys, _, label = _codes(table)
        left = table.column("left").to_numpy()
        sets = numbered_sets(table.column("text").combine_chunks())
        size = np.array([len(x) for x in sets])
        right = np.flatnonzero(~left & (size > 0))
        found = []
        if len(right):
            names = np.unique(np.concatenate([sets[i] for i in right]))
            flat = np.searchsorted(names, np.concatenate([sets[i] for i in right]))
            starts = np.cumsum(size[right]) - size[right]
            parent = {int(x): int(x) for x in label}

            def top(x: int) -> int:
                while parent[x] != x:
                    parent[x] = x = parent[parent[x]]
                return x

            for i in np.flatnonzero(left).tolist():
                at = np.minimum(np.searchsorted(names, sets[i]), len(names) - 1)
                held = np.zeros(len(names), dtype=np.int32)
                held[at[names[at] == sets[i]]] = 1
                shared = np.add.reduceat(held[flat], starts)
                linked = (100 * shared >= LEAST_PERCENT * (size[i] + size[right] - shared)) & (label[right] != label[i])
                for j in right[linked].tolist():
                    x, y = top(int(label[i])), top(int(label[j]))
                    if x != y:
                        parent[max(x, y)] = min(x, y)
                        found.append(sorted((keys[i], keys[j])))
        return pa.Table.from_arrays([pa.array([p[i] for p in found], kind) for i in (0, 1)], names=["a", "b"])

    return run


def links_across(named: DataFrame, vertex: DataFrame, docs: DataFrame, rooted: bool, id_col: str, text_col: str, label: str) -> DataFrame:
    """Links between components within nodes, found in tiles: by sketch, then by full sets."""
    from pyspark.sql.pandas.types import to_arrow_type

    kind = vertex.schema["k"].dataType
    name = kind.simpleString()
    rows = _tiled(_with_vertex(named.drop("n", "size"), vertex, ["cmp", "n"]), ["cmp", "n"])
    open_rows = materialise(rows.groupBy("node", "x", "y").applyInArrow(_may_link(rooted), f"node long, x int, y int, k {name}, label {name}, left boolean"), f"{label}-open")
    texts = wanted_texts(docs, vertex, open_rows.select("k").distinct(), id_col, text_col)
    whole = _with_vertex(open_rows, texts, ["text"])
    return materialise(whole.groupBy("node", "x", "y").applyInArrow(_tile_links(to_arrow_type(kind)), f"a {name}, b {name}").distinct(), f"{label}-links")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", small_node: int = SMALL_NODE, levels: int = LEVELS, tile_node: int = TILE_NODE) -> DataFrame:
    """(id, tie, n_shingles, component, kept): one row for each input row; ``tie`` is the text's 64-bit fingerprint."""
    rows = materialise(features(docs, id_col, text_col), "near-features")  # counts, digests and sketches of every row
    vertex = vertices(rows)
    edges = labels = None
    nodes = first_nodes(vertex)
    for level in range(levels):
        sized = _sized(nodes, f"near-level{level}")
        pairs = materialise(_across(alike(_candidates(sized, small_node), vertex), labels), f"near-pairs{level}")
        if not pairs.isEmpty():
            texts = wanted_texts(docs, vertex, ends(pairs), id_col, text_col)
            first = confirmed(_forest(pairs), texts, f"near-forest{level}")
            edges = first if edges is None else edges.union(first)
            rest = materialise(_across(pairs, components(edges)), f"near-rest{level}")
            if not rest.isEmpty():
                edges = edges.union(confirmed(rest, texts, f"near-more{level}"))
            labels = components(edges)
        large = sized.where(F.col("size") > small_node).drop("lead", "size")
        if large.isEmpty():
            break
        named, last = _named(large, labels, f"near-mixed{level}"), level + 1 == levels
        beyond = named.where(F.col("size") > tile_node)
        done = last or beyond.isEmpty()
        tiled = named if last else named.where(F.col("size") <= tile_node)
        if not tiled.isEmpty():
            new = links_across(tiled, vertex, docs, level == 0 and done and not last, id_col, text_col, f"near-tiles{level}")
            if not new.isEmpty():
                edges = new if edges is None else edges.union(new)
                labels = components(edges)
        if done:
            break
        nodes = children(beyond.select("node", "k"), vertex)
    known = vertex.select("k", "digest", "least")
    if labels is not None:
        whole = labels.join(known.select("k", "least"), "k").groupBy("label").agg(F.min("least").alias("component"))
        own = labels.join(whole, "label").select("k", "component")
        known = known.join(own, "k", "left").select("digest", F.coalesce("component", "least").alias("component"))
    else:
        known = known.select("digest", F.col("least").alias("component"))
    classes = materialise(known, "near-classes")
    joined = rows.select("id", "tie", F.col("n").alias("n_shingles"), "digest").join(classes, "digest", "left")
    component = F.when(F.col("n_shingles") == 0, F.col("id")).otherwise(F.col("component"))
    return joined.select("id", "tie", "n_shingles", component.alias("component"), component.eqNullSafe(F.col("id")).alias("kept"))


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """The rows of ``docs`` that are kept, with all their columns: one document of each component."""
    own_id, own_tie = free_name(docs, "_id"), free_name(docs, "_tie")
    dropped = materialise(near_duplicates(docs, id_col, text_col).where(~F.col("kept")).select(F.col("id").alias(own_id), F.col("tie").alias(own_tie)), "near-dropped")
    few = dropped.count() <= broadcast_rows
    tie = F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))
    return docs.join(F.broadcast(dropped) if few else dropped, F.col(id_col).eqNullSafe(F.col(own_id)) & (tie == F.col(own_tie)), "left_anti")
