"""Best-fit packing of token sequences by exact complements.

Whole documents are encoded, ended with id 0 and cut only if they are longer
than a sequence.  What matters for packing is a count for each length, at most
``capacity`` numbers however many documents there are.  On these counts the
planner looks for a single length, then pairs, then triples that fill the gap
of the longest remaining piece exactly, and uses each combination as often as
all its lengths are available; what is left is filled by best fit.  The plan
is a list of patterns with multiplicities.  Each piece gets a rank among those
of its length (counted by salted groups, so one frequent length is shared by
many tasks) and the plan turns ranks into sequence and offset.

Null and empty texts are one piece of length 1.  Rows with equal or null
doc_id are packed as rows of their own.  No documents, no pieces.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from .arrays import buffers, release
from .bpe import load

END_ID = 0
#: Pieces of one length that one task ranks, about.
RANK_ROWS = 50_000
#: Least number of salts, however few rows.
LEAST_SALTS = 64


def piece_bounds(n: int, capacity: int) -> list[tuple[int, int]]:
    """Starts and ends of the pieces of a document of n ids: full ones, after a first one that may be shorter."""
    first = n % capacity or min(n, capacity)
    cuts = [0, *range(first, n + 1, capacity)]
    return list(zip(cuts, cuts[1:]))


def encode_pieces(docs: DataFrame, path: str, capacity: int) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            raw, off = buffers(batch.column(1))
            rows: list[tuple[int, int, int, int, int]] = []
            for k, ids in enumerate(bpe.encode_flat(raw, off)):
                data = ids.astype("<u4", copy=False).tobytes() + END_ID.to_bytes(4, "little")
                rows += [(k, p, a, b - a, zlib.crc32(data[4 * a : 4 * b])) for p, (a, b) in enumerate(piece_bounds(len(data) // 4, capacity))]
            if rows:
                row, piece, start, length, crc = map(np.array, zip(*rows))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])
            release()

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


class _Stock:
    """How many pieces of each length are left."""

    def __init__(self, counts: np.ndarray):
        self.left = counts.astype(np.int64).copy()

    def times(self, lengths: list[int]) -> int:
        """How often this combination can be taken."""
        need = np.bincount(lengths)
        used = np.flatnonzero(need)
        return int((self.left[used] // need[used]).min())

    def pair(self, total: int, extra: list[int]) -> list[int] | None:
        """Two lengths of this sum, the larger as large as possible, available beside ``extra``."""
        if total < 2:
            return None
        has = self.left[1:total] > 0
        for b in (np.flatnonzero(has & has[::-1])[::-1] + 1).tolist():
            if 2 * b < total:
                return None
            if self.times([*extra, b, total - b]):
                return [b, total - b]
        return None

    def complement(self, first: int, gap: int) -> list[int] | None:
        """One, two or three lengths that fill the gap exactly."""
        if self.left[gap] and self.times([first, gap]):
            return [gap]
        if two := self.pair(gap, [first]):
            return two
        for b in np.flatnonzero(self.left[1:gap])[::-1].tolist():
            b += 1
            if 3 * b < gap:
                break
            if self.times([first, b]) and (two := self.pair(gap - b, [first, b])):
                return [b, *two]
        return None


def plan(counts: np.ndarray) -> list[tuple[int, list[tuple[int, int]]]]:
    """Patterns (times, [(length, how many of it in a sequence), ...]) that use up all counts.

    ``counts[n]`` is the number of pieces of length n; the last index is the capacity.
    """
    capacity, stock, out = len(counts) - 1, _Stock(counts), []

    def take(lengths: list[int]) -> None:
        times = stock.times(lengths)
        need = np.bincount(lengths)
        used = np.flatnonzero(need)[::-1].tolist()
        for n in used:
            stock.left[n] -= times * int(need[n])
        out.append((times, [(n, int(need[n])) for n in used]))

    if stock.left[capacity]:
        take([capacity])
    for n in range(capacity - 1, 0, -1):
        while stock.left[n] and (rest := stock.complement(n, capacity - n)):
            take([n, *rest])
    for n in range(capacity - 1, 0, -1):
        while stock.left[n]:
            lengths, gap = [n], capacity - n
            left = stock.left.copy()
            left[n] -= 1
            while gap and len(fits := np.flatnonzero(left[1 : gap + 1])):
                b = int(fits[-1]) + 1
                k = min(gap // b, int(left[b]))
                lengths += [b] * k
                left[b] -= k
                gap -= k * b
            take(lengths)
    return out


def slots(patterns: list[tuple[int, list[tuple[int, int]]]], capacity: int) -> np.ndarray:
    """Rows (length, first rank, first sequence, offset, how many), by length and rank."""
    rank = np.zeros(capacity + 1, np.int64)
    rows, sequence = [], 0
    for times, parts in patterns:
        at = 0
        for n, k in parts:
            rows.append((n, int(rank[n]), sequence, at, k))
            rank[n] += times * k
            at += n * k
        sequence += times
    table = np.array(rows, np.int64).reshape(-1, 5)
    return table[np.lexsort((table[:, 1], table[:, 0]))]


def place(pieces: DataFrame, table: np.ndarray) -> DataFrame:
    """Sequence and offset of each piece from its length and its rank among those of that length."""

    def run(batches):
        key = table[:, 0] << 44 | table[:, 1]
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            at = np.searchsorted(key, length << 44 | rank, "right") - 1
            _, first, sequence, offset, many = table[at].T
            inside = rank - first
            kept = [batch.column(c) for c in names]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(sequence + inside // many), pa.array(offset + inside % many * length)], names=[*names, "sequence_id", "offset"])

    names = [c for c in pieces.columns if c != "rank"]
    schema = ", ".join(f"`{c}` {t}" for c, t in pieces.dtypes if c != "rank")
    return pieces.mapInArrow(run, f"{schema}, sequence_id long, offset long")


def rank_by_length(pieces: DataFrame, rows: int) -> DataFrame:
    """Adds ``rank``, from 0, among the pieces of each length."""
    salts = max(LEAST_SALTS, -(-rows // RANK_ROWS))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    first = salted.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n")).select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    own = Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")
    ranked = salted.withColumn("own", F.row_number().over(own) - 1)
    return ranked.join(first, ["length", "salt"]).withColumn("rank", (F.col("first") + F.col("own")).cast("long")).drop("salt", "own", "first")


def pack(docs: DataFrame, path: str, capacity: int = 2048) -> DataFrame:
    """Pieces of all documents with sequence_id and offset."""
    pieces = cut(encode_pieces(docs, path, capacity))
    counts = np.zeros(capacity + 1, np.int64)
    for n, k in pieces.groupBy("length").count().collect():  # at most ``capacity`` rows
        counts[n] = k
    placed = place(rank_by_length(pieces, int(counts.sum())), slots(plan(counts), capacity))
    return placed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
