"""User side: randomised bits and noisy degrees."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import digests
from ..functions import formulas as f
from ..functions.prf import Prf
from ..graph import LdpGraph

#: Pairs that the dense layouts make at most; beyond that the sparse layout must be used.
DENSE_PAIRS = 10**11
#: Pairs that one task makes, about.
TASK_PAIRS = 1 << 22
#: Most rows and columns of a tile of the matrix of pairs, which one task answers.
TILE_ROWS, TILE_COLUMNS = 2048, 32768
#: Tiles from which on they get more rows: what a tile sends of its nodes then is for more pairs.
MOST_TILES = 1024


class TooManyPairs(ValueError):
    """A dense layout was asked for where it can't end in reasonable time."""


def owner(i: Column, j: Column, n: int | Column) -> Column:
    """Which of two ranks i < j transmits their bit: i if j follows within half the circle."""
    return F.when(F.lit(2) * (j - i) <= n, i).otherwise(j)


def owned(rank: Column, n: int) -> Column:
    """How many bits this rank transmits."""
    return F.when(rank <= F.lit(n // 2), F.lit(n // 2)).otherwise(F.lit((n - 1) // 2))


def owned_pairs(nodes: DataFrame, n: int) -> DataFrame:
    """owner, partner, u, v of every unordered pair, once; each owner makes its own, without a join."""
    offset = F.explode(F.sequence(F.lit(1), owned(F.col("rank"), n)))
    rows = nodes.where(owned(F.col("rank"), n) > 0).select(F.col("rank").alias("owner"), offset.alias("offset"))
    rows = rows.select("owner", (F.pmod(F.col("owner") - 1 + F.col("offset"), F.lit(n)) + 1).alias("partner"))
    return rows.select("owner", "partner", F.least("owner", "partner").alias("u"), F.greatest("owner", "partner").alias("v"))


def guard(n: int) -> None:
    if n * (n - 1) // 2 > DENSE_PAIRS:
        raise TooManyPairs(f"{n} nodes have {n * (n - 1) // 2} pairs; use the sparse layout")


def true_bits(g: LdpGraph, prf: Prf, tag: str = "bit") -> DataFrame:
    """owner, partner, u, v, truth and the pair's uniform."""
    n = g.n()
    guard(n)
    edges = g.edges.withColumn("truth", F.lit(1))
    pairs = owned_pairs(g.nodes, n).join(edges, ["u", "v"], "left")
    return pairs.select("owner", "partner", "u", "v", F.coalesce("truth", F.lit(0)).alias("truth"), prf.uniform(tag, "u", "v").alias("x"))


def half_matrix(g: LdpGraph, eps1: float, prf: Prf = Prf(), layout: str = "pairs", mechanism: str = "response") -> DataFrame:
    """Each unordered pair answered by one end.

    ``pairs``: owner, partner, bit of every pair.  ``sparse``: u, v of the ones,
    drawn by skipping from flip to flip.  ``packed``: row, chunk, bits.
    """
    if layout == "sparse":
        return sparse_half_matrix(g, eps1, prf)
    draw = {"response": f.response, "unary": f.unary_response}[mechanism]
    rows = true_bits(g, prf).select("owner", "partner", "u", "v", draw(F.col("truth"), F.col("x"), eps1).alias("bit"))
    if layout == "packed":
        from .packed import pack

        return pack(rows.where("bit = 1").select("u", "v"))
    return rows.select("owner", "partner", "bit")


def ones(bits: DataFrame) -> DataFrame:
    """u < v of the observed edges, from the pairs layout."""
    return bits.where("bit = 1").select(F.least("owner", "partner").alias("u"), F.greatest("owner", "partner").alias("v"))


def false_ones(g: LdpGraph, eps1: float, prf: Prf = Prf(), tag: str = "bit") -> DataFrame:
    """u, v of pairs without an edge whose bit was flipped.

    Each owner makes its own pairs beside the list of its true partners and drops
    all others where they are made, so no pair is sent anywhere.
    """
    n = g.n()
    guard(n)
    truly = g.edges.select(owner(F.col("u"), F.col("v"), n).alias("rank"), "u", "v").select("rank", (F.col("u") + F.col("v") - F.col("rank")).alias("p"))
    near = truly.groupBy("rank").agg(F.collect_set("p").alias("near"))
    tasks = max(1, -(-(n * (n - 1) // 2) // TASK_PAIRS))
    rows = g.nodes.select("rank").where(owned(F.col("rank"), n) > 0).join(near, "rank", "left").repartition(tasks, "rank")
    rows = rows.select(F.col("rank").alias("a"), F.coalesce("near", F.array().cast("array<bigint>")).alias("near"), F.explode(F.sequence(F.lit(1), owned(F.col("rank"), n))).alias("offset"))
    rows = rows.select("a", "near", (F.pmod(F.col("a") - 1 + F.col("offset"), F.lit(n)) + 1).cast("long").alias("b"))
    flipped = prf.below(f.flip(eps1), tag, F.least("a", "b"), F.greatest("a", "b"))
    return rows.where(flipped & ~F.array_contains("near", F.col("b"))).select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"))


def true_ones(g: LdpGraph, eps1: float, prf: Prf = Prf(), tag: str = "bit", kept: bool = True) -> DataFrame:
    """u, v of the edges whose bit was kept, or flipped."""
    flipped = prf.below(f.flip(eps1), tag, "u", "v")
    return g.edges.where(~flipped if kept else flipped).select("u", "v")


def observed_edges(g: LdpGraph, eps1: float, prf: Prf = Prf(), tag: str = "bit") -> DataFrame:
    """The ones of ``half_matrix`` with the same draws; only they leave the task that makes them."""
    guard(g.n())
    if in_tiles(g, prf):
        return tile_edges(g, eps1, prf, tag)
    return false_ones(g, eps1, prf, tag).union(true_ones(g, eps1, prf, tag))


def in_tiles(g: LdpGraph, prf: Prf) -> bool:
    """Whether there are so many pairs that digests of arrays are worth their tasks of Python."""
    n = g.n()
    return prf.backend == "md5" and n * (n - 1) // 2 > TASK_PAIRS


def _tiled(g: LdpGraph, n: int, work, schema: str) -> DataFrame:
    """What ``work(first u, last u, first v, last v, rows)`` yields for each tile of the pairs u < v.

    ``rows`` are u, its first v and the true ones among its pairs from there.  A tile is one task, and all that is sent to it
    are true edges; of a clustered graph those between cliques, and its nodes' cliques.
    """
    height, width = TILE_ROWS, TILE_COLUMNS
    while height > 64 and n < 32 * height:
        height //= 2
    while height < width and n * (n - 1) // 2 > MOST_TILES * height * width:
        height *= 2
    share = width // height  # rows of tiles that a column of tiles has more than the one before
    columns, high = -(-n // width), -(-n // height)
    count = share * columns * (columns - 1) // 2 + min(share * columns, high)
    i, j = F.floor((F.col("u") - 1) / height), F.floor((F.col("v") - 1) / width)
    no = lambda kind: F.lit(None).cast(kind)
    few = g.edges if g.cliques is None else g.cross
    sent = few.select((j * (j + 1) / 2 * share + i).cast("int").alias("tile"), "u", "v", no("binary").alias("codes"))
    sent = sent.union(few.sparkSession.range(0, count, 1, 1).select(F.col("id").cast("int"), no("long"), no("long"), no("binary")))

    def spread(pdf: pd.DataFrame) -> pd.DataFrame:
        block = int(pdf["block"].iloc[0])
        codes, column = np.zeros(height, "<i8"), block // share
        codes[(pdf["rank"].to_numpy() - 1) % height] = pdf["code"].to_numpy()
        met = {share * x * (x + 1) // 2 + block for x in range(column, columns)} | {share * column * (column + 1) // 2 + y for y in range(min(share * (column + 1), high))}
        return pd.DataFrame({"tile": sorted(met), "u": block, "v": 0, "codes": codes.tobytes()})

    if g.cliques is not None:
        first = g.cliques.groupBy("clique").agg(F.min("rank").alias("code"))
        known = g.cliques.join(first, "clique").select("rank", "code", F.floor((F.col("rank") - 1) / height).alias("block"))
        sent = sent.union(known.groupBy("block").applyInPandas(spread, "tile int, u long, v long, codes binary"))

    def run(batches):
        parts: dict[int, list[np.ndarray]] = {}
        cliques: dict[int, dict[int, np.ndarray]] = {}
        for batch in batches:
            tiles, us, vs = (c.to_numpy(zero_copy_only=False) for c in batch.columns[:3])
            code = batch.column(3).is_valid().to_numpy(zero_copy_only=False)
            for k in np.flatnonzero(code).tolist():
                cliques.setdefault(int(tiles[k]), {})[int(us[k])] = np.frombuffer(batch.column(3)[k].as_py(), "<i8")
            for tile in np.unique(tiles[~code]).tolist():
                on = (tiles == tile) & ~np.isnan(us) & ~code
                u, v = us[on].astype(np.int64) - 1, vs[on].astype(np.int64) - 1
                parts.setdefault(tile, []).append((u % height * width + v % width).astype(np.int32))
        for tile in sorted(parts):
            places = np.sort(np.concatenate(parts.pop(tile)))
            column = 0
            while share * (column + 1) * (column + 2) // 2 <= tile:
                column += 1
            row = tile - share * column * (column + 1) // 2
            ends = row * height + 1, min(n, (row + 1) * height), column * width + 1, min(n, (column + 1) * width)
            known, none = cliques.pop(tile, {}), np.zeros(height, np.int64)
            codes = known.get(row, none), np.concatenate([known.get(x, none) for x in range(share * column, share * (column + 1))])
            yield from work(*ends, _rows(*ends, places, width, *codes))

    return sent.repartitionById(count, F.col("tile")).mapInArrow(run, schema)


def _rows(first_u: int, last_u: int, first_v: int, last_v: int, places: np.ndarray, width: int, codes_u: np.ndarray, codes_v: np.ndarray):
    """The rows of a tile from the places of its edges in order, and its nodes' cliques; 0 is none."""
    ends = np.searchsorted(places, np.arange(last_u - first_u + 2, dtype=np.int64) * width)
    truth, codes_v = np.zeros(last_v - first_v + 1, bool), codes_v[: last_v - first_v + 1]
    for u in range(first_u, last_u + 1):
        v = max(u + 1, first_v)
        at = places[ends[u - first_u] : ends[u - first_u + 1]] % width
        own = int(codes_u[u - first_u])
        if own:
            np.equal(codes_v, own, out=truth)
        truth[at] = True
        if v <= last_v:
            yield u, v, truth[v - first_v :]
        if own:
            truth.fill(False)
        else:
            truth[at] = False


def tile_edges(g: LdpGraph, eps1: float, prf: Prf, tag: str = "bit") -> DataFrame:
    """u, v of the observed edges."""
    bound, seed = digests.limit(eps1), prf.seed

    def work(first_u, last_u, first_v, last_v, rows):
        draws = digests.PairDraws(seed, tag, first_v, last_v)
        us, vs, held = [], [], 0
        for u, start, truth in rows:
            for v, high in draws.high(u, start):
                found = np.flatnonzero(draws.below(u, v, high, bound) ^ truth[v - start : v - start + len(high)]) + v
                us.append(np.full(len(found), u, np.int64))
                vs.append(found.astype(np.int64))
                held += len(found)
            if held > 1 << 17 or (held and u == last_u):
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(us)), pa.array(np.concatenate(vs))], ["u", "v"])
                us, vs, held = [], [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(us)), pa.array(np.concatenate(vs))], ["u", "v"])

    return _tiled(g, g.n(), work, "u long, v long")


def node_ones(g: LdpGraph, draws: dict[str, tuple[tuple[str, float], ...]], prf: Prf = Prf()) -> DataFrame:
    """rank and, under each name, how many ones its pairs are answered with, added up over tags and budgets.

    No answer leaves the task that makes it: each sends one row for a node.
    """
    n, names = g.n(), list(draws)
    if not in_tiles(g, prf):
        tags = sorted({tag for runs in draws.values() for tag, _ in runs})
        rows = true_bits(g, prf).select("u", "v", "truth", *[prf.uniform(tag, "u", "v").alias(f"x_{tag}") for tag in tags])
        answers = [sum((f.response(F.col("truth"), F.col(f"x_{tag}"), e) for tag, e in draws[name]), F.lit(0)).alias(name) for name in names]
        sums = rows.select(F.explode(F.array("u", "v")).alias("rank"), *answers).groupBy("rank").agg(*[F.sum(name).alias(name) for name in names])
    else:
        bounds = [(k, tag, digests.limit(e)) for k, name in enumerate(names) for tag, e in draws[name]]
        by_tag = {tag: [(at, k, bound) for at, (k, t, bound) in enumerate(bounds) if t == tag] for _, tag, _ in bounds}
        seed = prf.seed

        def work(first_u, last_u, first_v, last_v, rows):
            drawn = {tag: digests.PairDraws(seed, tag, first_v, last_v) for tag in by_tag}
            left, right = np.zeros((len(names), last_u - first_u + 1), np.int64), np.zeros((len(names), last_v - first_v + 1), np.int64)
            few, passed = np.zeros((len(bounds), last_v - first_v + 1), np.uint8), 0  # bytes are added up faster

            def settle():
                for at, (k, _, _) in enumerate(bounds):
                    right[k] += few[at]
                few.fill(0)

            for u, start, truth in rows:
                for tag, runs in by_tag.items():
                    for v, high in drawn[tag].high(u, start):
                        real = truth[v - start : v - start + len(high)]
                        for at, k, bound in runs:
                            ones = drawn[tag].below(u, v, high, bound)
                            np.logical_xor(ones, real, out=ones)
                            left[k, u - first_u] += np.count_nonzero(ones)
                            part = few[at, v - first_v : v - first_v + len(high)]
                            np.add(part, ones.view(np.uint8), out=part)
                passed += 1
                if passed % 255 == 0:
                    settle()
            settle()
            for first, last, sums in ((first_u, last_u, left), (first_v, last_v, right)):
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(first, last + 1, dtype=np.int64)), *map(pa.array, sums)], ["rank", *names])

        parts = _tiled(g, n, work, ", ".join(["rank long", *[f"{name} long" for name in names]]))
        sums = parts.groupBy("rank").agg(*[F.sum(name).alias(name) for name in names])
    return g.nodes.select("rank").join(sums, "rank", "left").select("rank", *[F.coalesce(name, F.lit(0)).cast("long").alias(name) for name in names])


def full_matrix(g: LdpGraph, eps1: float, prf: Prf = Prf(), halve_budget: bool = False) -> DataFrame:
    """Both ends of each pair answer independently: owner, partner, bit of all ordered pairs."""
    eps = eps1 / 2 if halve_budget else eps1
    rows = true_bits(g, prf).withColumn("y", prf.uniform("bitR", "u", "v"))
    both = F.explode(F.array(F.struct(F.col("u").alias("owner"), F.col("v").alias("partner"), F.col("x").alias("draw")), F.struct(F.col("v").alias("owner"), F.col("u").alias("partner"), F.col("y").alias("draw"))))
    return rows.select("truth", both.alias("b")).select("b.owner", "b.partner", f.response(F.col("truth"), F.col("b.draw"), eps).alias("bit"))


def sparse_half_matrix(g: LdpGraph, eps1: float, prf: Prf = Prf(), tag: str = "gap") -> DataFrame:
    """u, v of the reported ones: false ones where a flip hits no edge, and edges that no flip hits.

    Gaps between flips are geometric, so an owner draws as many numbers as it
    has flips and not one for each bit; the distribution is that of the dense
    layout.  Draws come from a generator keyed by seed, tag, budget and owner (and by
    the key of a secure ``prf``), so a retry repeats them.
    """
    n, q = g.n(), 1 / (1 + float(np.exp(eps1)))

    def draw(batches):
        for pdf in batches:
            out = []
            for rank in pdf["rank"].to_numpy():
                size = n // 2 if rank <= n // 2 else (n - 1) // 2
                rng = np.random.Generator(np.random.Philox(key=prf.words(tag, eps1, int(rank))))
                at, last = [], 0
                while last <= size:
                    steps = np.cumsum(rng.geometric(q, max(16, int(1.2 * q * size))))
                    at.append(last + steps)
                    last = int(at[-1][-1])
                offsets = np.concatenate(at)
                partner = (rank - 1 + offsets[offsets <= size]) % n + 1
                out.append(pd.DataFrame({"u": np.minimum(rank, partner), "v": np.maximum(rank, partner)}))
            if out:
                yield pd.concat(out).astype(np.int64)

    flips = g.nodes.select("rank").mapInPandas(draw, "u long, v long")
    return flips.join(g.edges, ["u", "v"], "left_anti").union(g.edges.join(flips, ["u", "v"], "left_anti"))


def degree_noise(degrees: DataFrame, eps2: float, prf: Prf = Prf(), sensitivity: float = 2.0, tag: str = "deg", noise: str = "laplace") -> DataFrame:
    """rank, d and d_noisy; sensitivity 2 also holds against a collector who sees both ends of an edge, 1 doesn't."""
    if noise == "geometric":
        extra = f.two_sided_geometric(prf.uniform(tag, "rank", F.lit(0)), prf.uniform(tag, "rank", F.lit(1)), sensitivity / eps2)
    else:
        extra = f.laplace(prf.uniform(tag, "rank", F.lit(0)), sensitivity / eps2)
    return degrees.select("rank", "d", (F.col("d") + extra).alias("d_noisy"))
