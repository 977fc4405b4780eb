"""Exact top-k inner products: a ball tree in each shard, branch and bound, a shared k-th score.

Rows are dealt to shards by a hash of their id, each shard becomes one packed
ball tree (median splits, so equal vectors split evenly).  Shards form groups, and
a group's trees are read once by one task; after them the packs of queries stream
past, so no row holds a tree and a pack, and trees are never repeated.  A pack first
meets one group; the k-th scores found there go along to all others as lower
bounds, and in a group the scores found go from shard to shard.  In a shard each
query opens the node of the largest upper bound centre.q + radius*|q| that it knows,
inner nodes giving the bounds of their two children, until no bound reaches its
current k-th score.

Scores are whole numbers, in floating point where it is exact, else in 64-bit
or Python's integers; a score beyond the range of a long counts as the nearest
long.

Vectors that are null or hold null or non-finite components (before or after
scaling) take no part, nor do rows without an id.  Vectors of different lengths
do not meet.  Repeated ids are candidates of their own; only the query's own row
is left out.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut

SCALE = 1024
#: Vectors in a shard at most, about; vectors in a leaf; shards whose queries travel in one pack; shards of a group.
SHARD_ROWS, LEAF_ROWS, PACK_SHARDS, GROUP_SHARDS = 4096, 256, 48, 64
#: Least number of shards (and of groups), so that small tables are dealt to many tasks.
LEAST_SHARDS = 16
#: Queries of a pack whose hits are merged together.
PART = 256


class Tree(NamedTuple):
    """Nodes with the ranges of their rows, centres, radii and first child (-1: a leaf; the other child follows it); the root is the first."""

    bounds: np.ndarray
    child: np.ndarray
    centres: np.ndarray
    radii: np.ndarray


def build_tree(x: np.ndarray) -> tuple[np.ndarray, Tree]:
    """Order of the rows, and the tree over them."""
    order, bounds, child, centres, radii = np.arange(len(x)), [(0, len(x))], [], [], []
    node = 0
    with np.errstate(over="ignore", invalid="ignore"):
        while node < len(bounds):
            a, b = bounds[node]
            own = x[order[a:b]]
            centre = own.mean(axis=0)
            away = ((own - centre) ** 2).sum(axis=1)
            centres.append(centre)
            radii.append(np.sqrt(away.max()))
            child.append(-1)
            if b - a > LEAF_ROWS:
                far = own[np.argmax(away)]
                other = own[np.argmax(((own - far) ** 2).sum(axis=1))]
                mid = (b - a) // 2
                order[a:b] = order[a:b][np.argpartition(own @ (other - far), mid)]
                child[node] = len(bounds)
                bounds += [(a, a + mid), (a + mid, b)]
            node += 1
    return order, Tree(np.array(bounds, np.int64), np.array(child, np.int64), np.array(centres), np.array(radii))


#: Stands for no score; scores are larger.
NONE = np.iinfo(np.int64).min


def _exact(x: np.ndarray, q: np.ndarray) -> type:
    """The number type in which all inner products of the two, and their partial sums, are exact."""
    with np.errstate(over="ignore", invalid="ignore"):
        top = [np.sqrt((m.astype(np.float64) ** 2).sum(axis=1).max(initial=0.0)) for m in (x, q)]
        most = 1.001 * top[0] * top[1]
    fits = [t < 2.0**24 for t in top]
    return np.float32 if most < 2.0**24 and all(fits) else np.float64 if most < 2.0**53 else np.int64 if most < 2.0**62 and max(top) < 2.0**62 else object


def _products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of rows that are of a type in which they are exact."""
    if q.dtype == object:
        queries, rows = ([[int(c) for c in r] for r in m] for m in (q, x))
        whole = [[min(max(sum(a * b for a, b in zip(r, w)), NONE + 1), -(NONE + 1)) for w in rows] for r in queries]
        return np.array(whole, np.int64).reshape(len(q), len(x))
    return q @ x.T


def nothing(queries: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Scores and ids before anything is found."""
    return np.full((queries, k), NONE), np.full((queries, k), np.iinfo(np.int64).max)


def search(x: np.ndarray, ids: np.ndarray, tree: Tree, q: np.ndarray, least: np.ndarray, own: np.ndarray, k: int, best: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(query, id, score) of each query's k best rows with score >= least, ties to smaller ids; and the number of rows looked at.

    ``own`` is the place in x that a query may not return, or -1; ``least`` is NONE where nothing is known.
    ``best`` (scores, ids; NONE and the largest id where there is none) holds what other shards gave and is brought up to date.
    """
    kind = _exact(x, q)
    xs, qs, q = x.astype(kind, copy=False), q.astype(kind, copy=False), q.astype(np.float64, copy=False)
    with np.errstate(over="ignore", invalid="ignore"):
        norms = np.sqrt((q**2).sum(axis=1))

    def upper(rows: np.ndarray, nodes: slice) -> np.ndarray:
        with np.errstate(over="ignore", invalid="ignore"):
            u = q[rows] @ tree.centres[nodes].T + norms[rows, None] * tree.radii[nodes]
            u += 1e-6 * np.abs(u) + 1e-9 * norms[rows, None] * np.sqrt((tree.centres[nodes] ** 2).sum(axis=1)) + 1e-3
        return np.where(np.isnan(u), np.inf, np.maximum(u, float(NONE)))

    known = np.full((len(q), len(tree.child)), -np.inf)
    known[:, :1] = upper(np.arange(len(q)), slice(0, 1))
    floor, looked = np.where(least == NONE, -np.inf, least.astype(np.float64)), 0
    best_s, best_i = best or nothing(len(q), k)
    floor = np.maximum(floor, np.where(best_s[:, -1] == NONE, -np.inf, best_s[:, -1]))
    live = np.arange(len(q))
    while len(live):
        node = known[live].argmax(axis=1)
        bound = known[live, node]
        on = (bound > -np.inf) & (bound >= floor[live])
        live, node = live[on], node[on]
        known[live, node] = -np.inf
        by = np.argsort(node, kind="stable")
        edges = np.flatnonzero(np.diff(node[by], prepend=-1, append=-2)) if len(by) else []
        for e, f in zip(edges, edges[1:]):
            rows, at = live[by[e:f]], int(node[by[e]])
            if (first := int(tree.child[at])) >= 0:
                known[rows, first : first + 2] = upper(rows, slice(first, first + 2))
                continue
            a, b = tree.bounds[at]
            s = _products(qs[rows], xs[a:b])
            looked += s.size
            inside = (own[rows] >= a) & (own[rows] < b)
            s[np.flatnonzero(inside), own[rows][inside] - a] = NONE
            most, last = s.max(axis=1).astype(np.int64), best_s[rows, -1]
            some = (most >= least[rows]) & ((most > last) | ((most == last) & (ids[a:b].min() < best_i[rows, -1])))
            if not some.any():
                continue
            rows, s, inside = rows[some], s[some].astype(np.int64), inside[some]
            i = np.broadcast_to(ids[a:b], s.shape).copy()
            i[np.flatnonzero(inside), own[rows][inside] - a] = np.iinfo(np.int64).max
            s, i = np.concatenate([best_s[rows], s], axis=1), np.concatenate([best_i[rows], i], axis=1)
            pick = np.lexsort((i, -np.maximum(s, NONE + 1), s == NONE), axis=1)[:, :k]
            best_s[rows], best_i[rows] = np.take_along_axis(s, pick, 1), np.take_along_axis(i, pick, 1)
            last = best_s[rows, -1]
            floor[rows] = np.maximum(floor[rows], np.where(last == NONE, -np.inf, last))
    n, j = np.nonzero((best_s != NONE) & (best_s >= least[:, None]))
    return n, best_i[n, j], best_s[n, j], looked


def pack(x: np.ndarray) -> bytes:
    """Whole numbers in 16 bits where all fit, else doubles; the first byte tells which."""
    small = bool((np.abs(x) < 2**15).all())
    return (b"h" + x.astype("<i2").tobytes()) if small else (b"d" + x.astype("<f8").tobytes())


def unpack(raw: bytes, rows: int) -> np.ndarray:
    small = raw[:1] == b"h"
    x = np.frombuffer(raw, "<i2" if small else "<f8", offset=1)
    return x.astype(np.float32 if small else np.float64).reshape(rows, len(x) // max(rows, 1))


_INDEX = "dim int, shard int, ids binary, x binary, bounds binary, child binary, centres binary, radii binary, place binary, qid binary, q binary"


def _frame(schema: str, rows: list) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=[c.split()[0] for c in schema.split(", ")])


def index(vectors: DataFrame, every: int, id_col: str = "vec_id", vector_col: str = "embedding") -> tuple[DataFrame, int]:
    """One packed ball tree per (dim, shard), and the number of shards; ``place``, ``qid`` and ``q`` are those of the ids divisible by ``every``."""
    x = F.col("v")
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v"))
    rows = rows.where(F.col("id").isNotNull() & x.isNotNull() & ~F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c * F.lit(float(SCALE))) == float("inf"))))
    shards = max(LEAST_SHARDS, -(-rows.count() // SHARD_ROWS))

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id", kind="stable")
        data = np.floor(SCALE * np.array(pdf["v"].tolist(), np.float64).reshape(len(pdf), int(pdf["dim"].iloc[0])))
        order, tree = build_tree(data)
        data, ids = data[order], pdf["id"].to_numpy(np.int64)[order]
        own = np.flatnonzero(ids % every == 0)
        packed = [ids.tobytes(), pack(data), *(a.tobytes() for a in (*tree, own.astype(np.int64), ids[own])), pack(data[own])]
        return _frame(_INDEX, [[int(pdf["dim"].iloc[0]), int(pdf["shard"].iloc[0]), *packed]])

    keyed = rows.select("id", "v", F.size("v").alias("dim"), F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("shard"))
    return cut(keyed.groupBy("dim", "shard").applyInPandas(build, _INDEX)), shards


def _tree(row) -> tuple[np.ndarray, np.ndarray, Tree]:
    ids, child = np.frombuffer(row.ids, np.int64), np.frombuffer(row.child, np.int64)
    tree = Tree(np.frombuffer(row.bounds, np.int64).reshape(-1, 2), child, np.frombuffer(row.centres).reshape(len(child), row.dim), np.frombuffer(row.radii))
    return unpack(row.x, len(ids)), ids, tree


_PACKS = "dim int, pack int, qid binary, q binary, qshard binary, place binary"
_HITS = "dim int, pack int, part int, qid binary, n binary, id binary, score binary, least binary"


def top_k(vectors: DataFrame, k: int = 10, every: int = 100, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score of the k best rows for each row whose id is divisible by ``every``."""
    trees, shards = index(vectors, every, id_col, vector_col)
    groups = max(min(shards, LEAST_SHARDS), -(-shards // GROUP_SHARDS))

    def gather(pdf: pd.DataFrame) -> pd.DataFrame:
        qid, place = ([np.frombuffer(raw, np.int64) for raw in pdf[c]] for c in ("qid", "place"))
        q = np.concatenate([unpack(raw, len(ids)).astype(np.float64) for raw, ids in zip(pdf["q"], qid)])
        shard = np.repeat(pdf["shard"].to_numpy(np.int64), [len(ids) for ids in qid])
        return _frame(_PACKS, [[int(pdf["dim"].iloc[0]), int(pdf["pack"].iloc[0]), np.concatenate(qid).tobytes(), pack(q), shard.tobytes(), np.concatenate(place).tobytes()]])

    asked = trees.where(F.length("qid") > 0).select("dim", "shard", "place", "qid", "q", F.floor(F.col("shard") / PACK_SHARDS).cast("int").alias("pack"))
    packs = cut(asked.groupBy("dim", "pack").applyInPandas(gather, _PACKS))

    def meet(pdfs):
        dim, held = None, []
        for pdf in pdfs:
            for row in pdf.itertuples():
                if row.dim != dim:
                    dim, held = row.dim, []
                if row.x is not None:
                    held.append((row.shard, *_tree(row)))
                    continue
                qid, home, place = (np.frombuffer(raw, np.int64) for raw in (row.qid, row.qshard, row.place))
                q, best = unpack(row.q, len(qid)), nothing(len(qid), k)
                least = np.full(len(qid), NONE) if row.least is None else np.frombuffer(row.least, np.int64)
                for shard, x, ids, tree in held:
                    search(x, ids, tree, q, least, np.where(home == shard, place, -1), k, best)
                for part in range(0, len(qid), PART):
                    own = slice(part, part + PART)
                    s, i = best[0][own], best[1][own]
                    n, j = np.nonzero((s != NONE) & (s >= least[own, None]))
                    yield _frame(_HITS, [[row.dim, row.pack, part // PART, qid[own].tobytes(), n.tobytes(), i[n, j].tobytes(), s[n, j].tobytes(), s[:, -1].tobytes()]])

    held = trees.select("dim", (F.col("shard") % groups).alias("group"), "shard", "ids", "x", "bounds", "child", "centres", "radii")

    def met(asked: DataFrame) -> DataFrame:
        """Hits of packs (with group and least) in the trees of their groups, which come first in a task."""
        both = held.unionByName(asked, allowMissingColumns=True).repartitionById(groups, F.col("group"))
        return both.sortWithinPartitions("dim", F.col("x").isNull(), "shard", "pack").mapInPandas(meet, _HITS)

    home = F.pmod("pack", F.lit(groups))
    first = cut(met(packs.select("*", home.alias("group"), F.lit(None).cast("binary").alias("least"))))

    def joined(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("part")
        return _frame("dim int, pack int, least binary", [[int(pdf["dim"].iloc[0]), int(pdf["pack"].iloc[0]), b"".join(pdf["least"])]])

    bounds = first.select("dim", "pack", "part", "least").groupBy("dim", "pack").applyInPandas(joined, "dim int, pack int, least binary")
    others = packs.join(bounds, ["dim", "pack"]).withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).where(F.col("group") != home)

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        qid = np.frombuffer(pdf["qid"].iloc[0], np.int64)
        n, i, s = (np.concatenate([np.frombuffer(raw, np.int64) for raw in pdf[c]]) for c in ("n", "id", "score"))
        order = np.lexsort((i, -np.maximum(s, NONE + 1), n))
        n, i, s = n[order], i[order], s[order]
        rank = np.arange(1, len(n) + 1) - np.searchsorted(n, n)
        on = rank <= k
        return pd.DataFrame({"query_id": qid[n[on]], "rank": rank[on].astype(np.int32), "vec_id": i[on], "score": s[on]})

    hits = first.unionByName(met(others)).select("dim", "pack", "part", "qid", "n", "id", "score")
    return hits.groupBy("dim", "pack", "part").applyInPandas(merge, "query_id long, rank int, vec_id long, score long")
