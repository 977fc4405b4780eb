"""The packed triangle kernel: its choice, and bitmaps that travel as gaps."""

import numpy as np
import pytest

from edgeldp.operators import packed, triangles


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("share", [0.0, 0.0005, 0.018, 0.047, 0.5, 1.0])
def test_gaps_give_the_bitmap_back(share):
    flags = np.random.default_rng(3).random((5, 32768)) < share
    flags[1:, [0, 255, 256, 511, 32767]] = True
    for row in np.packbits(flags, axis=1, bitorder="little"):
        coded = packed.gaps(row.tobytes())
        assert len(coded) <= 4096 and packed.bitmap(coded, 4096).tobytes() == row.tobytes()
        assert share > 0.05 or len(coded) < 32768 * share * 1.2 + 160


def test_wedges_are_not_made_where_they_outnumber_the_words():
    """60,000 suppliers observed at a budget of 4 have some 1e10 wedges."""
    assert triangles.fitting(32_900_000, 60_000) == "packed" and triangles.fitting(85_000_000, 60_000) == "packed"
    assert triangles.fitting(31_000, 1000) == "wedges" and triangles.fitting(5_000_000, 1_000_000) == "wedges" and triangles.fitting(0, 0) == "wedges"


def test_triangles_across_blocks_and_bitmaps(spark):
    """rows of several bitmaps, gaps of more than a byte, rows that are dense."""
    rng = np.random.default_rng(4)
    some = np.unique(np.r_[1, 2, 255, 256, 257, 4095, 4096, 4097, 32767, 32768, 32769, 65536, 65537, 70000, rng.integers(1, 70001, 60)])
    pairs = {(int(a), int(b)) for a in some for b in some if a < b and rng.random() < 0.4}
    pairs |= {(int(a), b) for a in some[:3] for b in range(int(a) + 1, 6000, 7)}
    edges = spark.createDataFrame(sorted(pairs), "u long, v long").cache()
    found = packed.triangles(packed.pack(edges), 70000)
    assert rows(found) == rows(triangles.by_wedges(edges))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Generate explode(") < plan.index("MapInArrow")  # shortened before blocks are sent to all others


def test_triangles_of_a_random_graph(spark):
    """several blocks, each edge met once."""
    u, v = np.nonzero(np.triu(np.random.default_rng(5).random((1500, 1500)) < 0.03, 1))
    edges = spark.createDataFrame(list(zip((u + 1).tolist(), (v + 1).tolist())), "u long, v long").cache()
    assert rows(packed.triangles(packed.pack(edges), 1500)) == rows(triangles.by_wedges(edges))
