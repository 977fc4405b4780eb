"""Similarity join of texts on five-word shingles by chosen paths.

Texts with equal shingle sets form one class, and everything after that works
on classes.  A class is embedded as COORDS minimum hashes ("tokens"), of which
two sets share each one with probability J.  A run splits all sets by one or
two sampled tokens, buckets that are still large are split again by tokens that
the bucket samples from those not used yet, and so on to DEPTH.  Runs repeat
until a pair at the threshold is met with the wanted probability, which follows
from the branching and DEPTH.  Buckets of one set vanish, small ones are
compared as a whole, and what is large even after the last split (mutually
similar sets) is cut into blocks that are compared tile by tile.

A pair that meets in several buckets counts in the smallest of them only: each
set knows its buckets.  Sketches sort out pairs that are far apart, then exact
Jaccard similarities of the shingle sets decide.  Tiles give one row per set
(number of links, one neighbour to hold the group together), never one per
pair.  Groups come from alternating star contraction on these rows.

Texts of one to four words have one shingle of all their words; null and empty
texts have none and are equal to each other and to nothing else.  Rows with
null or repeated doc_id are rows of their own.  Shingles are 44-bit hashes.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut
from .arrays import buffers, mix, release, segment_hashes, steps, words

SHINGLE, THRESHOLD, RECALL = 5, 0.8, 0.9996
COORDS, DEPTH = 64, 3
#: Share of nodes that sample a second token, so that 1/THRESHOLD are sampled on average.
SECOND = 1 / THRESHOLD - 1
#: Sets that are compared without another split; sets in a block of what stays large.
LIMIT, BLOCK = 400, 2048
#: Rows of a large bucket that are dealt by one salt, about; least number of salts; size from which a bucket has more of them.
SALT_ROWS, LEAST_SALTS, GIANT = 1 << 16, 16, 1 << 20

_BITS = np.uint64(44)
_MASK = np.uint64((1 << 44) - 1)
_RNG = np.random.default_rng(97)
_FACTORS = _RNG.integers(1, 1 << 63, size=SHINGLE, dtype=np.uint64) | np.uint64(1)
_MUL = (_RNG.integers(0, 1 << 31, size=COORDS, dtype=np.uint32) << np.uint32(1)) | np.uint32(1)
_ADD = _RNG.integers(0, 1 << 32, size=COORDS, dtype=np.uint32)
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def aims(recall: float, depth: int = DEPTH, similarity: float = THRESHOLD) -> tuple[int, int]:
    """Runs, and least number of equal sketch coordinates, that find a pair of this similarity with probability ``recall``, even at the last depth.

    All runs share one sketch, so the loss is an expectation over how many coordinates two sets have in common:
    a quarter of it at most is left to the filter on the sketch, the rest to the paths.
    """
    chance = [math.comb(COORDS, k) * similarity**k * (1 - similarity) ** (COORDS - k) for k in range(COORDS + 1)]
    least = max(k for k in range(COORDS + 1) if sum(chance[:k]) <= (1 - recall) / 4)
    apart = []
    for k in range(COORDS + 1):
        meet = 1.0
        for used in reversed(range(depth)):
            lost = 1 - max(0, k - used) / (COORDS - used) * meet
            meet = 1 - (1 - SECOND) * lost - SECOND * lost * lost
        apart.append(1 - meet)
    runs = 1
    while sum(chance[:least]) + sum(c * a**runs for c, a in zip(chance[least:], apart[least:])) > 1 - recall:
        runs += 1
    return runs, least


def shingle_sets(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted different shingles of each text, end to end, and how many each text has."""
    n = len(off) - 1
    starts, ends, row = words(raw, off)
    h = segment_hashes(raw, starts, ends)
    many = np.bincount(row, minlength=n)
    first = np.cumsum(many) - many
    place = np.arange(len(h)) - first[row]
    full = (place + SHINGLE <= many[row]) | (place == 0)
    at = np.flatnonzero(full)
    s = np.zeros(len(at), np.uint64)
    for k in range(SHINGLE):
        inside = place[at] + k < many[row[at]]
        s[inside] += h[at[inside] + k] * _FACTORS[k]
    key = np.unique((row[at].astype(np.uint64) << _BITS) | (mix(s) & _MASK))
    return key & _MASK, np.bincount((key >> _BITS).astype(np.int64), minlength=n)


def signature(sets: np.ndarray, many: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The hash of each whole set, and its COORDS minimum hashes (zero for the empty set)."""
    keys, sketch = np.zeros(len(many), np.uint64), np.zeros((len(many), COORDS), np.uint32)
    full = np.flatnonzero(many)
    if len(full):
        first = (np.cumsum(many) - many)[full]
        x = mix(sets + np.uint64(1))
        keys[full] = np.add.reduceat(x, first)
        x = (x >> np.uint64(20)).astype(np.uint32)
        for k in range(COORDS):
            sketch[full, k] = np.minimum.reduceat(x * _MUL[k] + _ADD[k], first)
    return mix(keys ^ (many.astype(np.uint64) * _GOLD)), sketch


def _each_step(batch: pa.RecordBatch, column: str):
    raw, off = buffers(batch.column(column))
    for i, j in steps(off):
        for a in range(i, j, 1 << 19):
            b = min(j, a + (1 << 19))
            yield a, b, *shingle_sets(raw[off[a] : off[b]], off[a : b + 1] - off[a])


def sign(docs: DataFrame) -> DataFrame:
    """doc_id, uid (hash of the text), key (hash of the shingle set), n (its size), sketch, brief (its lowest bytes)."""

    def run(batches):
        for batch in batches:
            for a, b, sets, many in _each_step(batch, "text"):
                keys, sketch = signature(sets, many)
                cols = [batch.column("doc_id")[a:b], batch.column("uid")[a:b], pa.array(keys.view(np.int64)), pa.array(many), pa.array([r.tobytes() for r in sketch], pa.binary()), pa.array([r.tobytes() for r in sketch.astype(np.uint8)], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "uid", "key", "n", "sketch", "brief"])
            release()

    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.col("doc_id").cast("long"), text.alias("text"), F.xxhash64(text).alias("uid")).mapInArrow(run, "doc_id long, uid long, key long, n long, sketch binary, brief binary")


def _sketches(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, COORDS)


def _sample(node: np.ndarray, used: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """(rows, coordinate) of the one or two tokens that each node samples among those not used on its path."""
    rank = mix(node[:, None] ^ (np.arange(1, COORDS + 1, dtype=np.uint64) * _GOLD))
    rank[(used[:, None] >> np.arange(COORDS, dtype=np.uint64) & np.uint64(1)) == 1] = np.iinfo(np.uint64).max
    both = np.argsort(rank, axis=1)[:, :2]
    second = np.flatnonzero((mix(node + _GOLD) >> np.uint64(11)).astype(np.float64) < SECOND * 2.0**53)
    return [(np.arange(len(node)), both[:, 0]), (second, both[second, 1])]


def _children(node: np.ndarray, used: np.ndarray, sketch: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, bucket and used tokens of each set's next buckets."""
    rows, buckets, marks = [], [], []
    for row, c in _sample(node, used):
        value = sketch[row, c].astype(np.uint64) | (c.astype(np.uint64) << np.uint64(32))
        rows.append(row)
        buckets.append(mix(node[row] * np.uint64(3) + value * _GOLD))
        marks.append(used[row] | (np.uint64(1) << c.astype(np.uint64)))
    return np.concatenate(rows), np.concatenate(buckets), np.concatenate(marks)


_LEVEL = "bucket long, id long, used long"


def _roots(runs: int):
    def run(batches):
        for batch in batches:
            ids, sketch = batch.column("id").to_numpy(), _sketches(batch.column("sketch"))
            for r in range(runs):
                node = np.full(len(ids), mix(np.array([r + 1], np.uint64))[0])
                row, bucket, used = _children(node, np.zeros(len(ids), np.uint64), sketch)
                yield pa.RecordBatch.from_arrays([pa.array(bucket.view(np.int64)), pa.array(ids[row]), pa.array(used.view(np.int64))], names=["bucket", "id", "used"])

    return run


def _splits(batches):
    for batch in batches:
        ids = batch.column("id").to_numpy()
        node, used = (batch.column(c).to_numpy().view(np.uint64) for c in ("bucket", "used"))
        row, bucket, used = _children(node, used, _sketches(batch.column("sketch")))
        yield pa.RecordBatch.from_arrays([pa.array(bucket.view(np.int64)), pa.array(ids[row]), pa.array(used.view(np.int64))], names=["bucket", "id", "used"])


def _tiers(most: int) -> list[tuple[int, int]]:
    """(size above which buckets are dealt by salts, number of salts), the largest first."""
    giant = [(GIANT, -(-most // SALT_ROWS))] if most > GIANT else []
    return [*giant, (LIMIT, LEAST_SALTS)]


def paths(classes: DataFrame, runs: int) -> DataFrame:
    """bucket, id, size: the buckets of two or more sets in which the splitting ends.

    Sizes are counted with partial sums; rows of large buckets learn them by (bucket, salt) and leave
    before the rest is dealt by bucket, so that no task gets more than a part of one large bucket.
    """
    level = classes.select("id", "sketch").mapInArrow(_roots(runs), _LEVEL)
    ended = None
    for depth in range(1, DEPTH + 1):
        sizes = cut(level.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1"))
        most = sizes.agg(F.max("size")).first()[0] or 0
        large = None
        for above, salts in _tiers(most) if most > LIMIT else []:
            dealt = sizes.where(F.col("size") > above).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
            level = cut(level.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(salts)).cast("int")).join(dealt, ["bucket", "salt"], "left").drop("salt"))
            own = level.where("size is not null")
            large = own if large is None else large.unionByName(own)
            level = level.where("size is null").drop("size")
        small = level.join(sizes.where(F.col("size") <= LIMIT), "bucket").select("bucket", "id", "size")
        ended = small if ended is None else ended.unionByName(small)
        if large is None:
            return ended
        if depth == DEPTH:
            return ended.unionByName(large.select("bucket", "id", "size"))
        level = large.join(classes.select("id", "sketch"), "id").select("bucket", "id", "used", "sketch").mapInArrow(_splits, _LEVEL)
    return ended


class Sets:
    """Some sets of one bucket: ids, 8-bit sketches, sorted buckets, sizes of their classes, shingles."""

    def __init__(self, table: pa.RecordBatch | pa.Table):
        self.id = table.column("id").to_numpy()
        self.sketch = np.frombuffer(b"".join(table.column("brief").to_pylist()), np.uint8).reshape(-1, COORDS)
        self.paths = table.column("paths").to_pylist()
        self.many = table.column("many").to_numpy()
        self.sets = [np.frombuffer(x, np.uint64) for x in table.column("shingles").to_pylist()] if "shingles" in table.schema.names else None


def _may_link(own: Sets, bucket: int, a: slice, b: slice, least: int) -> np.ndarray:
    """Which pairs of two ranges are near by their sketches and meet in no smaller bucket."""
    x, y = own.sketch[a], own.sketch[b]
    same = np.zeros((len(x), len(y)), np.uint8)
    for k in range(COORDS):
        same += x[:, k, None] == y[None, :, k]
    near = same >= least
    if not near.any():
        return near
    rows = [[(i, p) for i, ps in enumerate(own.paths[s]) for p in ps if p < bucket] for s in (a, b)]
    if not rows[0] or not rows[1]:
        return near
    (i, p), (j, q) = (np.array(r, np.int64).T for r in rows)
    both = np.intersect1d(p, q)
    if not len(both):
        return near
    left, right = np.zeros((len(x), len(both)), np.float32), np.zeros((len(y), len(both)), np.float32)
    for m, r, v in ((left, i, p), (right, j, q)):
        at = np.minimum(np.searchsorted(both, v), len(both) - 1)
        hit = both[at] == v
        m[r[hit], at[hit]] = 1
    return near & (left @ right.T == 0)


def _linked(own: Sets, near: np.ndarray, a: slice, b: slice) -> np.ndarray:
    """Which of the near pairs have a Jaccard similarity of at least THRESHOLD."""
    out = np.zeros_like(near)
    rows, cols = np.flatnonzero(near.any(axis=1)), np.flatnonzero(near.any(axis=0))
    if not len(rows):
        return out
    x, y = [own.sets[a][i] for i in rows], [own.sets[b][j] for j in cols]
    nx, ny = np.array([len(s) for s in x]), np.array([len(s) for s in y])
    vx, vy = np.concatenate(x), np.concatenate(y)
    shared = np.intersect1d(vx, vy)
    common = np.zeros((len(x), len(y)), np.float32)
    rx, ry = np.repeat(np.arange(len(x)), nx), np.repeat(np.arange(len(y)), ny)
    if len(shared):
        at = [np.minimum(np.searchsorted(shared, v), len(shared) - 1) for v in (vx, vy)]
        hit = [shared[t] == v for t, v in zip(at, (vx, vy))]
        for k in range(0, len(shared), 8192):
            w = min(8192, len(shared) - k)
            parts = []
            for r, t, h, m in ((rx, at[0], hit[0], len(x)), (ry, at[1], hit[1], len(y))):
                on = h & (t >= k) & (t < k + w)
                part = np.zeros((m, w), np.float32)
                part[r[on], t[on] - k] = 1
                parts.append(part)
            common += parts[0] @ parts[1].T
    linked = common >= THRESHOLD * (nx[:, None] + ny[None, :] - common) - 1e-4
    out[np.ix_(rows, cols)] = linked
    return out & near


_STEP = 512


def _ranges(n: int) -> list[slice]:
    return [slice(k, min(k + _STEP, n)) for k in range(0, n, _STEP)]


def _candidates(own: Sets, bucket: int, least: int) -> np.ndarray:
    """Which sets of a bucket have a partner that may be linked to them."""
    hit = np.zeros(len(own.id), bool)
    parts = _ranges(len(own.id))
    for k, a in enumerate(parts):
        for b in parts[k:]:
            near = _may_link(own, bucket, a, b, least)
            if a == b:
                near &= ~np.eye(len(near), dtype=bool)
            hit[a] |= near.any(axis=1)
            hit[b] |= near.any(axis=0)
    return hit


def _verify(own: Sets, bucket: int, split: int | None, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(id, links, neighbour) of the sets that have links; with ``split`` only pairs across that place count."""
    n = len(own.id)
    links, root = np.zeros(n, np.int64), np.arange(n)
    parts = _ranges(n) if split is None else [*_ranges(split), *(slice(split + r.start, split + r.stop) for r in _ranges(n - split))]
    for k, a in enumerate(parts):
        for b in parts[k:]:
            if split is not None and not (a.start < split <= b.start):
                continue
            near = _may_link(own, bucket, a, b, least)
            if a == b:
                near &= np.triu(np.ones_like(near), 1)
            link = _linked(own, near, a, b)
            links[a] += link @ own.many[b]
            links[b] += link.T @ own.many[a]
            _unite(root, *(k + s.start for k, s in zip(np.nonzero(link), (a, b))))
    on = np.flatnonzero(links)
    return own.id[on], links[on], own.id[root[on]]


def _unite(root: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Give all that the links (i, j) hold together one root."""
    while len(i):
        low, high = np.minimum(root[i], root[j]), np.maximum(root[i], root[j])
        on = low < high
        i, j = i[on], j[on]
        np.minimum.at(root, high[on], low[on])
        while (root[root] < root).any():
            root[:] = root[root]


def _by_bucket(batches):
    """Tables of the rows of one bucket at a time, from rows sorted by bucket."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        b = batch.column("bucket").to_numpy()
        edges = [0, *(np.flatnonzero(np.diff(b)) + 1).tolist(), len(b)]
        for k, (x, y) in enumerate(zip(edges, edges[1:])):
            part = batch.slice(x, y - x)
            if k == 0 and held and held[0].column("bucket")[0].as_py() != b[0]:
                yield pa.Table.from_batches(held)
                held = []
            held.append(part)
            if k < len(edges) - 2:
                yield pa.Table.from_batches(held)
                held = []
    if held:
        yield pa.Table.from_batches(held)


def _sketch_small(least: int):
    def run(batches):
        for table in _by_bucket(batches):
            own, bucket = Sets(table), table.column("bucket")[0].as_py()
            hit = own.id[_candidates(own, bucket, least)]
            if len(hit):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hit), bucket)), pa.array(hit)], names=["bucket", "id"])

    return run


_FOUND = "id long, links long, neighbour long"


def _verify_small(least: int):
    def run(batches):
        for table in _by_bucket(batches):
            found = _verify(Sets(table), table.column("bucket")[0].as_py(), None, least)
            if len(found[0]):
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in found], names=["id", "links", "neighbour"])

    return run


_CARRIED = ("id", "brief", "paths", "many", "shingles")


def _pack_block(table: pa.Table) -> pa.Table:
    own = table.select(list(_CARRIED))
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, own.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
        w.write_table(own)
    return pa.Table.from_arrays([table.column(c)[:1] for c in ("bucket", "blocks", "block")] + [pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["bucket", "blocks", "block", "data"])


def _verify_tile(least: int):
    def run(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("block").to_numpy())
        parts = [pa.ipc.open_stream(table.column("data")[int(k)].as_py()).read_all() for k in order]
        split = None if len(parts) == 1 else parts[0].num_rows
        if split is None and table.column("low")[0].as_py() != table.column("high")[0].as_py():
            return pa.Table.from_arrays([pa.array([], pa.int64())] * 3, names=["id", "links", "neighbour"])  # the other block has no rows
        found = _verify(Sets(pa.concat_tables(parts).combine_chunks()), table.column("bucket")[0].as_py(), split, least)
        return pa.Table.from_arrays([pa.array(c) for c in found], names=["id", "links", "neighbour"])

    return run


def _shingles(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """id and shingles of the wanted classes, from the texts of their uids."""

    def run(batches):
        for batch in batches:
            for a, b, sets, many in _each_step(batch, "text"):
                ends = np.cumsum(many)
                cuts = [sets[y - m : y].tobytes() for y, m in zip(ends.tolist(), many.tolist())]
                yield pa.RecordBatch.from_arrays([batch.column("id")[a:b], pa.array(cuts, pa.binary())], names=["id", "shingles"])

    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    texts = docs.select(text.alias("text"), F.xxhash64(text).alias("uid"))
    return texts.join(wanted, "uid").select("id", "text").mapInArrow(run, "id long, shingles binary").dropDuplicates(["id"])


def _mark(pairs: DataFrame) -> tuple:
    """Number and sum of hashes of the pairs, by which two sets of pairs are compared."""
    return tuple(pairs.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first())


def components(edges: DataFrame) -> DataFrame:
    """node and the smallest node of its group, from edges (a, b), by alternating stars."""
    pairs = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    mark = _mark(pairs)
    while True:
        both = pairs.union(pairs.select("v", "u")).toDF("u", "v")
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        pairs = cut(small.select(F.col("v").alias("u"), F.col("m").alias("v")).union(small.select("u", F.col("m"))).where("u <> v").distinct())
        last, mark = mark, _mark(pairs)
        if mark == last:
            return pairs.select(F.col("u").alias("node"), F.col("v").alias("least"))


def join(docs: DataFrame, recall: float = RECALL) -> tuple[DataFrame, DataFrame]:
    """(rows, classes): rows doc_id, uid, key of every document; classes key, first (smallest row), many, links, group.

    ``links`` is how many other documents are similar to each one of the class;
    ``group`` is the smallest row of all documents that links hold together.
    """
    rows = cut(sign(docs))
    first = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "uid")
    classes = cut(rows.groupBy("key").agg(F.min(first).alias("first"), F.count(F.lit(1)).alias("many"), F.max("n").alias("n"), F.max("sketch").alias("sketch"), F.max("brief").alias("brief")).withColumnRenamed("key", "id"))
    some = classes.where("n > 0")
    runs, least = aims(recall)
    ended = cut(paths(some, runs))
    known = ended.groupBy("id").agg(F.sort_array(F.collect_set("bucket")).alias("paths"))  # at most two buckets for each split of each run
    info = some.select("id", "brief", "many", F.col("first.uid").alias("uid")).join(known, "id")
    members = ended.join(info, "id").withColumn("blocks", F.ceil(F.col("size") / BLOCK)).withColumn("large", F.col("size") > LIMIT)
    small = members.where(~F.col("large")).select("bucket", "id", "brief", "paths", "many")
    near = cut(small.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_sketch_small(least), "bucket long, id long"))
    wanted = near.select("id").union(members.where("large").select("id")).distinct().join(some.select("id", F.col("first.uid").alias("uid")), "id")
    sets = cut(_shingles(docs, wanted))
    full = near.join(info.select("id", "brief", "paths", "many"), "id").join(sets, "id").select("bucket", *_CARRIED)
    found = full.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_verify_small(least), _FOUND)
    blocks = members.where("large").join(sets, "id").withColumn("block", F.pmod(F.xxhash64("id", "bucket"), F.col("blocks")))
    packed = blocks.select("bucket", "blocks", "block", *_CARRIED).groupBy("bucket", "block").applyInArrow(_pack_block, "bucket long, blocks long, block long, data binary")
    tiles = packed.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))).withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other"))
    found = cut(found.union(tiles.groupBy("bucket", "low", "high").applyInArrow(_verify_tile(least), _FOUND)))
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    groups = components(found.select(F.col("id").alias("a"), F.col("neighbour").alias("b")))
    joined = classes.select("id", "first", "many").join(links, "id", "left").join(groups.withColumnRenamed("node", "id"), "id", "left")
    joined = joined.select("id", "first", "many", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("links"), F.coalesce("least", "id").alias("least"))
    best = joined.groupBy("least").agg(F.min("first").alias("group"))
    return rows.select("doc_id", "uid", "key"), joined.join(best, "least").select(F.col("id").alias("key"), "first", "many", "links", "group")


def groups(docs: DataFrame, recall: float = RECALL) -> DataFrame:
    """doc_id, class_id (the smallest doc_id of the group) and n_links of every document."""
    rows, classes = join(docs, recall)
    return rows.join(classes.select("key", "links", F.col("group.doc_id").alias("class_id")), "key").select("doc_id", "class_id", F.col("links").alias("n_links"))


def keep_one(docs: DataFrame, recall: float = RECALL) -> DataFrame:
    """One document of each group, the one with the smallest doc_id, with its columns."""
    _, classes = join(docs, recall)
    best = classes.select("group.doc_id", "group.uid").distinct().withColumnRenamed("doc_id", "best_id").withColumnRenamed("uid", "best_uid")
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("own"), F.col("doc_id").cast("long").alias("own_id"), F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("own_uid"))
    kept = own.join(best, (F.col("own_uid") == F.col("best_uid")) & F.col("own_id").eqNullSafe(F.col("best_id")))
    return kept.dropDuplicates(["own_uid", "own_id"]).select("own.*")
