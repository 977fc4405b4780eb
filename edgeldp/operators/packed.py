"""Bits packed in native bitmaps, and the popcount kernel for triangles."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Least and most rows of one block of the popcount kernel, and its bytes.
BLOCK_ROWS, MOST_ROWS, BLOCK_BYTES = 1024, 8192, 1 << 26
#: Rows that are met with one row at once; they stay in a core's cache.
MET = 64


def pack(edges: DataFrame) -> DataFrame:
    """row, chunk and a bitmap of 32768 partners, both directions; made by native aggregation."""
    arcs = edges.select(F.col("u").alias("row"), F.col("v").alias("bit")).union(edges.select("v", "u"))
    chunk = F.bitmap_bucket_number("bit") - 1
    arcs = arcs.repartition("row")  # else each task would send bitmaps of its own for all rows
    return arcs.groupBy("row", chunk.cast("int").alias("chunk")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("bit")).alias("bits"))


def degrees(packed: DataFrame) -> DataFrame:
    return packed.groupBy(F.col("row").alias("rank")).agg(F.sum(F.bitmap_count("bits")).alias("ones"))


def gaps(bits: bytes) -> bytes:
    """A bitmap as the steps from one to one, a byte each, or itself where that is no longer.

    A byte below 255 is a step to a one, less 1; 255 is a step of 255 that ends at none.
    """
    at = np.flatnonzero(np.unpackbits(np.frombuffer(bits, np.uint8), bitorder="little"))
    steps = np.diff(at, prepend=-1) - 1
    ends = np.cumsum(steps // 255 + 1)
    length = int(ends[-1]) if len(ends) else 0
    if length >= len(bits):
        return bits
    out = np.full(length, 255, np.uint8)
    out[ends - 1] = steps % 255
    return out.tobytes()


def bitmap(coded: bytes, size: int) -> np.ndarray:
    """The bytes of a bitmap of ``size`` bytes from its ``gaps``."""
    steps = np.frombuffer(coded, np.uint8)
    if len(steps) == size:
        return steps
    ones = steps != 255
    flags = np.zeros(8 * size, bool)
    flags[(np.cumsum(steps + ones.astype(np.int64)) - 1)[ones]] = True
    return np.packbits(flags, bitorder="little")


def triangles(packed: DataFrame, n: int) -> DataFrame:
    """rank and triangles: half the sum over a row's ones of the bits that both rows share.

    Blocks of rows meet in pairs: block x is sent to each of the n/size
    pairs it is in, which is what a matrix product costs without more memory.
    So blocks are as large as a task holds, and bitmaps travel as gaps.  Each edge is
    met once and counts at both its ends.
    """
    size = min(max(BLOCK_ROWS, 1 << max(0, (8 * BLOCK_BYTES // (n + 1)).bit_length() - 1)), MOST_ROWS)
    if n < 8 * MOST_ROWS:
        size = min(size, max(BLOCK_ROWS, 1 << (n // 8).bit_length()))  # some blocks for small graphs too
    blocks = -(-(n + 1) // size)

    def shorten(batches):
        for batch in batches:
            short = pa.array([gaps(x) for x in batch.column("bits").to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("chunk"), short], ["row", "chunk", "bits"])

    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    short = packed.select(F.col("row").cast("long").alias("row"), "chunk", "bits").mapInArrow(shorten, "row long, chunk int, bits binary")
    rows = short.withColumn("block", F.floor(F.col("row") / size).cast("int")).withColumn("other", other)
    pairs = rows.withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other"))

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        low, high = int(pdf["low"].iloc[0]), int(pdf["high"].iloc[0])
        chunks = int(pdf["chunk"].max()) + 1
        dense = {b: np.zeros((size, chunks * 4096), np.uint8) for b in {low, high}}
        for row, chunk, bits, block in zip(pdf["row"], pdf["chunk"], pdf["bits"], pdf["block"]):
            dense[block][row - block * size, chunk * 4096 : (chunk + 1) * 4096] = bitmap(bits, 4096)
        # one bitmap's bit k stands for rank chunk * 32768 + k + 1
        first = high * size - 1
        a, b = max(first, 0), min(first + size, chunks * 32768)
        words = {x: d.view(np.uint64) for x, d in dense.items()}
        found = {x: np.zeros(size, np.int64) for x in dense}
        both, count = np.empty((MET, words[low].shape[1]), np.uint64), np.empty((MET, words[low].shape[1]), np.uint8)
        for k in np.flatnonzero(dense[low].any(axis=1)).tolist() if b > a else ():
            near = np.flatnonzero(np.unpackbits(dense[low][k, a // 8 : -(-b // 8)], bitorder="little")[a % 8 : a % 8 + b - a]) + (a - first)
            if low == high:
                near = near[near > k]
            for x in range(0, len(near), MET):
                some = near[x : x + MET]
                m = len(some)
                np.take(words[high], some, axis=0, out=both[:m], mode="clip")
                np.bitwise_and(both[:m], words[low][k], out=both[:m])
                shared = np.bitwise_count(both[:m], out=count[:m]).sum(axis=1, dtype=np.int64)
                found[low][k] += shared.sum()
                found[high][some] += shared
        ranks = np.concatenate([x * size + np.flatnonzero(f) for x, f in found.items()])
        return pd.DataFrame({"rank": ranks, "twice": np.concatenate([f[f > 0] for f in found.values()])}, dtype=np.int64)

    parts = pairs.groupBy("low", "high").applyInPandas(kernel, "rank long, twice long")
    return parts.groupBy("rank").agg((F.sum("twice") / 2).cast("long").alias("t")).where("t > 0")
