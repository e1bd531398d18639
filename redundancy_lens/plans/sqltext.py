"""Building blocks of the DuckDB SQL."""

from __future__ import annotations

W1 = """SELECT c_custkey, c_name, c_acctbal, c_mktsegment, c_nationkey, n_nationkey, n_name, n_regionkey, r_regionkey, r_name,
  s_suppkey, s_name, s_nationkey, s_acctbal
FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN supplier ON s_nationkey = n_nationkey"""
NR = "SELECT n_nationkey, n_name, n_regionkey, r_regionkey, r_name FROM nation JOIN region ON n_regionkey = r_regionkey"
W1_KINDS = {c: ("d" if c.endswith("acctbal") else "s") for c in "c_custkey c_name c_acctbal c_mktsegment c_nationkey n_nationkey n_name n_regionkey r_regionkey r_name s_suppkey s_name s_nationkey s_acctbal".split()}
NR_KINDS = dict.fromkeys("n_nationkey n_name n_regionkey r_regionkey r_name".split(), "s")
W3S_KINDS = {c: ("d" if c in ("l_quantity", "l_extendedprice") else "t" if c.endswith("date") else "s") for c in "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_returnflag l_linestatus l_shipdate o_custkey o_orderstatus o_orderdate o_orderpriority c_name c_mktsegment n_name p_name p_brand p_type".split()}

ETA = "CASE WHEN {0} > 0 THEN {0} * log2({0}) ELSE 0.0 END"


def eta(x: str) -> str:
    return "(" + ETA.format(f"({x})") + ")"


def r6(x: str) -> str:
    return f"round({x}, 6) + 0.0"


def lit(col: str, kind: str) -> str:
    shown = {"s": f"CAST({col} AS VARCHAR)", "d": f"CAST({col} + 0.0e0 AS VARCHAR)", "t": f"strftime({col}, '%Y-%m-%d %H:%M:%S.%f')"}[kind]
    return f"coalesce({shown}, chr(30) || 'NULL')"


def cells(relation: str, kinds: dict[str, str], tid: str, scope: str = "qualified") -> str:
    """(tid, attr, vid, mass) of a relation in SQL."""
    name = lambda c: f"'{c}' || chr(31) || " if scope == "qualified" else ""
    parts = [f"SELECT {tid} AS tid, '{c}' AS attr, {name(c)}{lit(c, k)} AS vid, 1.0e0 / {len(kinds)} AS mass FROM {relation}" for c, k in kinds.items()]
    return "\nUNION ALL ".join(parts)


W1_TID = "CAST(c_custkey AS VARCHAR) || '|' || CAST(s_suppkey AS VARCHAR)"
W1_CELLS = f"w1 AS ({W1}),\nc AS ({cells('w1', W1_KINDS, W1_TID)})"
NR_CELLS = f"nr AS ({NR}),\nc AS ({cells('nr', NR_KINDS, 'CAST(n_nationkey AS VARCHAR)')})"

#: Value groups of equal tuple sets from cells ``c``: members, n_tuples, n_attrs.
VALUE_GROUPS = """
sets AS (SELECT vid, count(DISTINCT tid) AS d_v, md5(string_agg(DISTINCT tid, ',' ORDER BY tid)) AS ts FROM c GROUP BY vid),
grp AS (SELECT d_v, ts, min(vid) AS group_id, count(*) AS n_members FROM sets GROUP BY d_v, ts),
sup AS (SELECT g.group_id, c.attr, count(*) AS cnt FROM c JOIN sets s ON c.vid = s.vid JOIN grp g ON g.d_v = s.d_v AND g.ts = s.ts GROUP BY 1, 2),
vg AS (SELECT g.group_id, any_value(g.n_members) AS n_members, any_value(g.d_v) AS n_tuples, count(*) AS n_attrs,
  string_agg(s.attr || ':' || s.cnt, ',' ORDER BY s.attr) AS support FROM grp g JOIN sup s ON s.group_id = g.group_id GROUP BY g.group_id)"""

#: The attribute matrix from those groups.
MATRIX = """
dup AS (SELECT s.group_id, s.attr, s.cnt FROM sup s JOIN vg ON vg.group_id = s.group_id WHERE n_tuples >= 2 AND n_attrs >= 2),
f AS (SELECT attr, group_id, cnt, cnt / sum(cnt) OVER (PARTITION BY attr) AS w FROM dup),
fm AS (SELECT CAST(count(DISTINCT attr) AS DOUBLE) AS m FROM f),
fj AS (SELECT attr, group_id, w / m AS g, 1 / m AS p FROM f, fm)"""

#: Pair losses of the attributes of that matrix.
ATTRIBUTE_LOSS = f"""
shared AS (SELECT a.attr AS i, b.attr AS j, sum({eta('a.g + b.g')} - {eta('a.g')} - {eta('b.g')}) AS s
  FROM fj a JOIN fj b ON a.group_id = b.group_id AND a.attr < b.attr GROUP BY 1, 2),
att AS (SELECT DISTINCT attr, p FROM fj),
loss AS (SELECT a.attr AS i, b.attr AS j, {eta('a.p + b.p')} - {eta('a.p')} - {eta('b.p')} - coalesce(s, 0) AS raw
  FROM att a JOIN att b ON a.attr < b.attr LEFT JOIN shared ON shared.i = a.attr AND shared.j = b.attr),
losses AS (SELECT i, j, CASE WHEN raw < 1e-12 THEN 0.0 ELSE raw END AS loss FROM loss)"""



def merge_sequence(n: int) -> str:
    """The merges of up to ``n`` attributes of that matrix, a few steps of SQL each: ``q`` holds (step, merged, loss). A cluster goes by its first attribute."""
    steps = ["s0 AS MATERIALIZED (SELECT DISTINCT attr, attr AS cluster FROM fj)"]
    for k in range(1, n):
        steps.append(f"""f{k} AS MATERIALIZED (SELECT cluster, group_id, sum(g) AS g FROM fj JOIN s{k - 1} USING (attr) GROUP BY 1, 2), p{k} AS MATERIALIZED (SELECT cluster, sum(g) AS p FROM f{k} GROUP BY 1),
h{k} AS MATERIALIZED (SELECT a.cluster AS i, b.cluster AS j, sum({eta('a.g + b.g')} - {eta('a.g')} - {eta('b.g')}) AS s FROM f{k} a JOIN f{k} b ON a.group_id = b.group_id AND a.cluster < b.cluster GROUP BY 1, 2),
l{k} AS MATERIALIZED (SELECT a.cluster AS i, b.cluster AS j, {eta('a.p + b.p')} - {eta('a.p')} - {eta('b.p')} - coalesce(s, 0) AS raw FROM p{k} a JOIN p{k} b ON a.cluster < b.cluster LEFT JOIN h{k} ON h{k}.i = a.cluster AND h{k}.j = b.cluster),
m{k} AS MATERIALIZED (SELECT i, j, CASE WHEN raw < 1e-12 THEN 0.0 ELSE round(raw, 12) END AS loss FROM l{k} ORDER BY 3, 1, 2 LIMIT 1),
s{k} AS MATERIALIZED (SELECT attr, coalesce(m{k}.i, cluster) AS cluster FROM s{k - 1} LEFT JOIN m{k} ON cluster = m{k}.j)""")
    rows = " UNION ALL ".join(f"SELECT {k} AS step, list(attr) AS merged, any_value(loss) AS loss FROM m{k} JOIN s{k} ON s{k}.cluster = m{k}.i HAVING count(*) > 0" for k in range(1, n))
    return ",\n".join([*steps, f"q AS MATERIALIZED ({rows})"])


#: W2 in SQL; orders and customer are joined, labels may be missing.
W2 = """
SELECT 'orders' AS origin, 'o' || o_orderkey AS rid, c_name AS actor, NULL AS kind, NULL AS detail, substr(CAST(o_orderdate AS VARCHAR), 1, 7) AS day,
  o_orderstatus AS status, o_orderpriority AS priority, c_mktsegment AS segment, NULL AS lang, NULL AS source, NULL AS quality, NULL AS toxic, NULL AS role, NULL AS turn
  FROM orders JOIN customer ON o_custkey = c_custkey
UNION ALL SELECT 'events', 'e' || event_id, CAST(user_id AS VARCHAR), event_type, props, substr(CAST(ts AS VARCHAR), 1, 10), NULL, NULL, NULL, NULL, NULL, NULL, NULL, NULL, NULL FROM events
UNION ALL SELECT 'documents', 'd' || documents.doc_id, NULL, NULL, NULL, NULL, NULL, NULL, NULL, lang, source, CAST(quality AS VARCHAR), CAST(toxic AS VARCHAR), NULL, NULL
  FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id
UNION ALL SELECT 'conversations', 'c' || conv_id || '.' || turn, 'v' || conv_id, NULL, NULL, NULL, NULL, NULL, NULL, NULL, NULL, NULL, NULL, role, CAST(turn AS VARCHAR) FROM conversations"""
W2_KINDS = dict.fromkeys("actor kind detail day status priority segment lang source quality toxic role turn".split(), "s")

W3 = """SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"""
W3S = f"SELECT {', '.join(W3S_KINDS)} FROM ({W3}) ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber LIMIT 90"
