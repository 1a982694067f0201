"""Oracle SQL: the graphs, features, dense maps and rounding that the families share. Independent of the Spark side."""

from __future__ import annotations


def code(col: str, n: int = 97) -> str:
    return f"(CAST('0x' || substr(md5({col}), 1, 6) AS BIGINT) % {n})"


RAW_FEATURES = f"""
raw_ AS (
  SELECT c_custkey * 4 AS vid, [CAST(round(c_acctbal * 100) AS BIGINT), CAST(c_nationkey AS BIGINT), {code('c_mktsegment')}, CAST(coalesce(n, 0) AS BIGINT)] AS x
  FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey
  UNION ALL SELECT p_partkey * 4 + 1, [CAST(round(p_retailprice * 100) AS BIGINT), CAST(p_size AS BIGINT), {code('p_brand')}, {code('p_type')}] FROM part
  UNION ALL SELECT s_suppkey * 4 + 2, [CAST(round(s_acctbal * 100) AS BIGINT), CAST(s_nationkey AS BIGINT), CAST(coalesce(n, 0) AS BIGINT), 0]
  FROM supplier LEFT JOIN (SELECT l_suppkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1) ON l_suppkey = s_suppkey)"""

BOUNDED = "x_ AS (SELECT vid, d AS dim, CAST(((x[d + 1] % 97) + 97) % 97 AS DOUBLE) AS val FROM raw_, range(4) t(d)"

SHOP_VERTICES = "v_ AS (SELECT c_custkey * 4 AS vid, 0 AS vtype FROM customer UNION ALL SELECT p_partkey * 4 + 1, 1 FROM part UNION ALL SELECT s_suppkey * 4 + 2, 2 FROM supplier)"


def shop(quantity: int | None = 45) -> str:
    """CTEs v_ (vid, vtype), e_ (src, dst, et), raw_, x_ (vid, dim, val)."""
    where = f"WHERE l_quantity >= {quantity}" if quantity is not None else ""
    return f"""
l_ AS (SELECT o_custkey * 4 AS c, l_partkey * 4 + 1 AS p, l_suppkey * 4 + 2 AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey {where}),
e_ AS (SELECT c AS src, p AS dst, 1 AS et FROM l_ UNION SELECT p, c, 4 FROM l_ UNION SELECT c, s, 2 FROM l_ UNION SELECT s, c, 8 FROM l_ UNION SELECT p, s, 6 FROM l_ UNION SELECT s, p, 9 FROM l_),
{SHOP_VERTICES},{RAW_FEATURES},
{BOUNDED})"""


COBUY = f"""
e_ AS (SELECT DISTINCT a.l_partkey * 4 + 1 AS src, b.l_partkey * 4 + 1 AS dst, 5 AS et FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey),
v_ AS (SELECT p_partkey * 4 + 1 AS vid, 1 AS vtype FROM part),{RAW_FEATURES},
{BOUNDED} WHERE vid % 4 = 1)"""

BIPARTITE = f"""
l_ AS (SELECT o_custkey * 4 AS c, l_suppkey * 4 + 2 AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
e_ AS (SELECT c AS src, s AS dst, 2 AS et FROM l_ UNION SELECT s, c, 8 FROM l_),
v_ AS (SELECT c_custkey * 4 AS vid, 0 AS vtype FROM customer UNION ALL SELECT s_suppkey * 4 + 2, 2 FROM supplier),{RAW_FEATURES},
{BOUNDED} WHERE vid % 4 <> 1)"""

NATION = """
e_ AS (SELECT c_nationkey * 4 + 3 AS src, s_nationkey * 4 + 3 AS dst, 15 AS et, CAST(sum(CAST(round(l_extendedprice) AS BIGINT)) AS DOUBLE) AS weight
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2),
v_ AS (SELECT n_nationkey * 4 + 3 AS vid, 3 AS vtype FROM nation),
x_ AS (SELECT n_nationkey * 4 + 3 AS vid, d AS dim, CAST([n_nationkey, n_regionkey, length(n_name), 1][d + 1] % 97 AS DOUBLE) AS val FROM nation, range(4) t(d))"""

GRAPHS = {"shop_thin": shop(45), "shop": shop(None), "cobuy": COBUY, "bipartite": BIPARTITE, "nation_trade": NATION}

ACT = {
    "relu": "greatest({}, 0.0)",
    "identity": "{}",
    "leaky": "CASE WHEN {0} > 0 THEN {0} ELSE {0} * 0.01 END",
    "sigmoid": "1.0 / (1.0 + exp(-({})))",
    "tanh": "tanh({})",
}


def w(layer: int | str, i: str = "dim", j: str = "j") -> str:
    return f"((7 * {i} + 13 * {j} + 5 * {layer}) % 11 - 5) / 10.0"


def dense(name: str, source: str, n_out: int, layer: int, act: str = "relu", dim: str = "dim") -> str:
    """CTE ``name`` (vid, dim, val) from a long-form source of the same shape."""
    value = f"sum(val * {w(layer, dim)})"
    return f"{name} AS (SELECT vid, j AS dim, {ACT[act].format(value)} AS val FROM {source}, range({n_out}) t(j) GROUP BY vid, j)"


def fold(name: str, how: str = "sum", edges: str = "e_", x: str = "x_") -> str:
    """CTE ``name``: one-step fold of in-neighbours, (vid, dim, val)."""
    return f"{name} AS (SELECT e.dst AS vid, x.dim, {how}(x.val) AS val FROM (SELECT DISTINCT src, dst FROM {edges}) e JOIN {x} x ON x.vid = e.src GROUP BY 1, 2)"


def add(name: str, own: str, folded: str) -> str:
    return f"{name} AS (SELECT o.vid, o.dim, o.val + coalesce(f.val, 0) AS val FROM {own} o LEFT JOIN {folded} f USING (vid, dim))"


def concat(name: str, own: str, folded: str, d: int) -> str:
    return f"{name} AS (SELECT vid, dim, val FROM {own} UNION ALL SELECT o.vid, o.dim + {d}, coalesce(f.val, 0) FROM {own} o LEFT JOIN {folded} f USING (vid, dim))"


def only(name: str, own: str, folded: str) -> str:
    return f"{name} AS (SELECT o.vid, o.dim, coalesce(f.val, 0) AS val FROM {own} o LEFT JOIN {folded} f USING (vid, dim))"


def out(source: str) -> str:
    return f"SELECT vid, CAST(dim AS BIGINT) AS dim, round(val + 1e-7, 4) + 0.0 AS val FROM {source}"


def query(*ctes: str, last: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(ctes) + "\n" + last


def walks(walks: int, hops: int, seed: int = 42, epoch: int = 0, graph_edges: str = "e_") -> str:
    """CTEs adj_ and s0_..s<hops>_ (root, walk, vid)."""
    parts = [f"adj_ AS (SELECT src, list(dst ORDER BY dst) AS nb FROM (SELECT DISTINCT src, dst FROM {graph_edges}) GROUP BY src)", f"s0_ AS (SELECT vid AS root, k AS walk, vid FROM v_, range({walks}) t(k))"]
    for h in range(1, hops + 1):
        draw = f"CAST('0x' || substr(md5(concat_ws('|', root, walk, {h}, {epoch}, {seed})), 1, 8) AS BIGINT)"
        parts.append(f"s{h}_ AS (SELECT root, walk, nb[1 + {draw} % len(nb)] AS vid FROM s{h - 1}_ JOIN adj_ ON src = vid)")
    return ",\n".join(parts)


def visits(hops: int, top_k: int, name: str = "top_") -> str:
    """CTE (root, leaf, visits): most visited others."""
    union = " UNION ALL ".join(f"SELECT root, vid FROM s{h}_" for h in range(1, hops + 1))
    return f"""{name} AS (SELECT root, leaf, n AS visits FROM (SELECT root, leaf, n, row_number() OVER (PARTITION BY root ORDER BY n DESC, leaf) AS r
  FROM (SELECT root, vid AS leaf, count(*) AS n FROM ({union}) WHERE vid <> root GROUP BY 1, 2)) WHERE r <= {top_k})"""


PATTERNS = ((0, 1, 0), (0, 2, 0), (1, 0, 1), (1, 2, 1), (2, 0, 2), (2, 1, 2))


def metapaths(simple: bool = True, name: str = "i_", patterns=PATTERNS) -> str:
    """CTE (root, t, m, e): instances of all patterns."""
    parts = []
    for t, (a, b, c) in enumerate(patterns):
        parts.append(f"SELECT p.src AS root, {t} AS t, p.dst AS m, q.dst AS e FROM e_ p JOIN e_ q ON p.dst = q.src WHERE p.et = {a * 4 + b} AND q.et = {b * 4 + c}" + (" AND p.src <> q.dst" if simple else ""))
    return f"{name} AS (" + " UNION ALL ".join(parts) + ")"


def metapath_fold(name: str, x: str = "x_", inst: str = "i_", middle: str = "softmax", tag: str = "") -> str:
    """CTEs ending in ``name`` (vid, dim, val): mean of leaves, fold inside types, mean over types."""
    inner = {"softmax": "sum(v * exp(v - mx)) / sum(exp(v - mx))", "mean": "avg(v)", "sum": "sum(v)", "max": "max(v)"}[middle]
    return f"""iv{tag}_ AS (SELECT root, t, a.dim, (a.val + b.val + c.val) / 3 AS v FROM {inst} JOIN {x} a ON a.vid = root JOIN {x} b ON b.vid = m AND b.dim = a.dim JOIN {x} c ON c.vid = e AND c.dim = a.dim),
im{tag}_ AS (SELECT root, t, dim, max(v) AS mx FROM iv{tag}_ GROUP BY 1, 2, 3),
it{tag}_ AS (SELECT root, t, dim, {inner} AS val FROM iv{tag}_ JOIN im{tag}_ USING (root, t, dim) GROUP BY 1, 2, 3),
{name} AS (SELECT root AS vid, dim, avg(val) AS val FROM it{tag}_ GROUP BY 1, 2)"""
