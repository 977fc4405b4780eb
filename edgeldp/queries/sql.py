"""Pieces of SQL from which the comparison queries are put together.

They are written for an engine with ANSI SQL and md5; keyed uniforms make even
random results comparable.
"""

from __future__ import annotations

import math

SEED = 7
SPAN = "4503599627370496.0"


def uniform(tag: str, a: str, b: str) -> str:
    return f"(('0x' || substr(md5('{SEED}|{tag}|' || {a} || '|' || {b}), 1, 13))::BIGINT / {SPAN})"


def keep(eps) -> str:
    return f"(exp({eps}) / (1 + exp({eps})))"


def flip(eps) -> str:
    return f"(1.0 / (1 + exp({eps})))"


def laplace(u: str, scale) -> str:
    c = f"({u} - 0.5 + {2.0**-53!r})"
    return f"(-({scale}) * sign({c}) * ln(1 - 2 * abs({c})))"


def debias(ones: str, pairs: str, eps) -> str:
    return f"((({ones}) - {flip(eps)} * ({pairs})) / (2 * {keep(eps)} - 1))"


def variance(n: str, d: str, eps, kind: str = "printed") -> str:
    noise = f"(({n}) * {keep(eps)} * {flip(eps)} / pow(2 * {keep(eps)} - 1, 2))"
    return noise if kind == "conditional" else f"({noise} + ({d}) * (1 - ({d}) / ({n})::DOUBLE))"


def clustering_loss(alpha: str, eps, d: str) -> str:
    x = f"exp({alpha} * {eps})"
    return f"(({x} + 2) / (pow({x}, 3) * pow({x} - 1, 2)) * (1 + 8 * (10 * {d} * {d} - 10 * {d} + 3) / ({d} * {d} * ({d} - 1) * ({d} - 1) * pow((1 - {alpha}) * {eps}, 2))))"


def modularity_loss(alpha: str, eps, n: str, edges: str) -> str:
    s = f"pow((1 - {alpha}) * {eps}, 2)"
    return f"(({s} * {edges} * {edges} + 6 * {n} * {n}) / ({s} * pow({edges}, 4)) * (1.0 / (16 * pow({keep(f'({alpha} * {eps})')} - 0.5, 2)) - pow(2.0 * {edges} / ({n} * ({n} - 1)) - 0.5, 2)))"


PAIRS = {
    "supplier_clearance": ("supplier", "s_suppkey", "SELECT DISTINCT x.l_suppkey AS a, y.l_suppkey AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_suppkey < y.l_suppkey WHERE x.l_returnflag = 'R' AND y.l_returnflag = 'R' AND x.l_discount >= 0.08 AND y.l_discount >= 0.08"),
    "customer_affinity": (
        "customer",
        "c_custkey",
        "SELECT DISTINCT x.c AS a, y.c AS b FROM buys x JOIN buys y ON x.p = y.p AND x.m = y.m AND x.c < y.c UNION SELECT x.c_custkey, y.c_custkey FROM customer x JOIN customer y ON x.c_nationkey = y.c_nationkey AND x.c_mktsegment = y.c_mktsegment AND x.c_custkey < y.c_custkey",
    ),
    "user_cooccurrence": ("events", "user_id", "SELECT DISTINCT x.u AS a, y.u AS b FROM slots x JOIN slots y ON x.e = y.e AND x.s = y.s AND x.u < y.u"),
    "document_overlap": ("documents", "doc_id", "SELECT DISTINCT x.d AS a, y.d AS b FROM shared x JOIN shared y ON x.l = y.l AND x.d < y.d"),
    "part_copurchase": ("part", "p_partkey", "SELECT DISTINCT x.l_partkey AS a, y.l_partkey AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey"),
    "embedding_cosine": (
        "embeddings",
        "vec_id",
        "SELECT x.vec_id AS a, y.vec_id AS b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_inner_product(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) >= 0.35 * sqrt(list_inner_product(x.embedding::DOUBLE[], x.embedding::DOUBLE[])) * sqrt(list_inner_product(y.embedding::DOUBLE[], y.embedding::DOUBLE[]))",
    ),
    "nation_trade": (
        "nation",
        "n_nationkey",
        "SELECT DISTINCT least(c.c_nationkey, s.s_nationkey) AS a, greatest(c.c_nationkey, s.s_nationkey) AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer c ON o_custkey = c_custkey JOIN supplier s ON l_suppkey = s_suppkey WHERE c.c_nationkey <> s.s_nationkey",
    ),
}
HELPERS = {
    "customer_affinity": "buys AS (SELECT DISTINCT o_custkey AS c, l_partkey AS p, date_trunc('month', l_shipdate) AS m FROM lineitem JOIN orders ON l_orderkey = o_orderkey), ",
    "user_cooccurrence": "slots AS (SELECT DISTINCT user_id AS u, event_type AS e, floor(floor(epoch(ts)) / 600) AS s FROM events), ",
    "document_overlap": "lines AS (SELECT DISTINCT doc_id AS d, md5(l) AS l FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(l) >= 20), shared AS (SELECT d, l FROM lines WHERE l IN (SELECT l FROM lines GROUP BY l HAVING count(*) BETWEEN 2 AND 50)), ",
}


def graph(name: str) -> str:
    """nodes (node_id, rank), edges (u, v), size (n), deg (rank, d)."""
    table, key, pairs = PAIRS[name]
    return (
        f"{HELPERS.get(name, '')}nodes AS (SELECT node_id, row_number() OVER (ORDER BY node_id) AS rank FROM (SELECT DISTINCT {key}::BIGINT AS node_id FROM {table} WHERE {key} IS NOT NULL)), "
        f"size AS (SELECT count(*) AS n FROM nodes), "
        f"edges AS (SELECT least(p.rank, q.rank) AS u, greatest(p.rank, q.rank) AS v FROM ({pairs}) e JOIN nodes p ON e.a = p.node_id JOIN nodes q ON e.b = q.node_id), "
        "arcs AS (SELECT u AS a, v AS b FROM edges UNION ALL SELECT v, u FROM edges), "
        "deg AS (SELECT rank, (SELECT count(*) FROM arcs WHERE a = rank) AS d FROM nodes), "
    )


def pairs(tag: str = "bit") -> str:
    """all_pairs (owner, partner, u, v, truth, x)."""
    return (
        "all_pairs AS (SELECT CASE WHEN 2 * (j.rank - i.rank) <= n THEN i.rank ELSE j.rank END AS owner, CASE WHEN 2 * (j.rank - i.rank) <= n THEN j.rank ELSE i.rank END AS partner, i.rank AS u, j.rank AS v, "
        f"CASE WHEN e.u IS NULL THEN 0 ELSE 1 END AS truth, {uniform(tag, 'i.rank', 'j.rank')} AS x FROM nodes i JOIN nodes j ON i.rank < j.rank CROSS JOIN size LEFT JOIN edges e ON e.u = i.rank AND e.v = j.rank), "
    )


def reports(eps1: float, eps2: float, sensitivity: int = 2, kind: str = "printed") -> str:
    """obs_edges (u, v), obs (rank, ones), noisy (rank, d_noisy), degrees (rank, ones, d_bits, d_noisy, d_star)."""
    q = flip(eps1)
    known = "least(greatest(d_noisy, 0.0), n - 1.0)"
    half = f"({variance('n', known, eps1, kind)} * {eps2} / 2.0)"
    return (
        pairs()
        + f"obs_edges AS (SELECT u, v FROM all_pairs WHERE (CASE WHEN x < {q} THEN 1 - truth ELSE truth END) = 1), "
        + "obs_arcs AS (SELECT u AS a, v AS b FROM obs_edges UNION ALL SELECT v, u FROM obs_edges), "
        + "obs AS (SELECT rank, count(a) AS ones FROM nodes LEFT JOIN obs_arcs ON a = rank GROUP BY rank), "
        + f"noisy AS (SELECT rank, d + {laplace(uniform('deg', 'rank', '0'), sensitivity / eps2)} AS d_noisy FROM deg), "
        + f"degrees AS (SELECT rank, ones, d_bits, d_noisy, least(greatest(d_noisy, d_bits - {half}), d_bits + {half}) AS d_star FROM (SELECT o.rank, ones, {debias('ones', 'n - 1.0', eps1)} AS d_bits, d_noisy, n FROM obs o JOIN noisy USING (rank) CROSS JOIN size)), "
    )


def triangles(edges: str, name: str) -> str:
    """A table (rank, t) of the triangles of another table."""
    return (
        f"{name} AS (SELECT rank, count(*) AS t FROM (SELECT unnest([x.u, x.v, y.v]) AS rank FROM {edges} x JOIN {edges} y ON x.u = y.u AND x.v < y.v JOIN {edges} z ON z.u = x.v AND z.v = y.v) GROUP BY rank), "
    )


def mean_field(t: str, d: str, n: str, eps, g: str) -> str:
    p, q = keep(eps), flip(eps)
    return f"(({t} - ({d} * ({d} - 1) / 2.0) * {p} * {p} * {q} - {d} * ({n} - {d} - 1) * {p} * {q} * {g} - ({n} - {d} - 1) * ({n} - {d} - 2) / 2.0 * {q} * {q} * {g}) / ({p} * {p} * (2 * {p} - 1)))"


def ratio(t: str, d: str) -> str:
    low = f"greatest({d}, 2.0)"
    return f"least(greatest(2 * {t} / ({low} * ({low} - 1)), 0.0), 1.0)"


def density(source: str, value: str, eps) -> str:
    """A scalar: density of the observed graph from reported degrees."""
    g = f"(SELECT sum({value}) / (n::DOUBLE * (n - 1)) FROM {source}, size GROUP BY n)"
    return f"({g} * {keep(eps)} + (1 - {g}) * {flip(eps)})"


MEMBERS = "members AS (SELECT rank, c_nationkey || '/' || c_mktsegment AS community FROM customer JOIN nodes ON node_id = c_custkey), "
#: Communities of the suppliers by nation group, for small graphs.
SUPPLIER_MEMBERS = "members AS (SELECT rank, rank % 5 AS community FROM nodes), "


def modularity(edges: str, degrees: str, value: str, l_c: str) -> str:
    """q (community, n_c, l_c, k_c, q_c); ``l_c`` is an expression of l and n_c."""
    return (
        f"inner_l AS (SELECT p.community, count(*) AS l FROM {edges} JOIN members p ON p.rank = u JOIN members r ON r.rank = v AND r.community = p.community GROUP BY 1), "
        f"mass AS (SELECT community, count(*) AS n_c, sum({value}) AS k_c FROM members JOIN {degrees} USING (rank) GROUP BY 1), "
        f"q AS (SELECT community, n_c, {l_c} AS l_c, k_c, {l_c} / m - pow(k_c / (2.0 * m), 2) AS q_c FROM (SELECT mass.*, coalesce(l, 0) AS l, (SELECT sum({value}) / 2.0 FROM {degrees}) AS m FROM mass LEFT JOIN inner_l USING (community))), "
    )


def with_(*parts: str) -> str:
    """WITH of the parts, whose last comma goes."""
    return "WITH " + "".join(parts).rstrip().rstrip(",") + " "


def runs(values: list[float]) -> str:
    return ", ".join(f"({v!r})" for v in values)


LOG2_16 = math.ceil(math.log2(16))
