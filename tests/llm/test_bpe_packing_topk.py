import base64
import hashlib
import random
import zlib

import numpy as np
from edgeldp import _tokenizer_assets as P
import pyarrow as pa
import pytest
import tiktoken
from tokenizers import Tokenizer

from edgeldp.llm import bpe, packing, topk
from edgeldp.llm.arrays import buffers

RANKS = P.path("byte_bpe_multi_50k.tiktoken")
JSON = P.path("byte_bpe_50k.json")


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    near = list("ab'strevlldm  \n\t 1½²é中̀'’.!\r \xa0")
    far = [chr(rng.choice([rng.randrange(0x20, 0x3000), rng.randrange(0x10000, 0x1FFFF)])) for _ in range(400)]
    some = ["".join(rng.choice(near if rng.random() < 0.9 else far) for _ in range(rng.randrange(0, 40))) for _ in range(4000)]
    return [*some, "", "a" * 5000, "!?" * 3000, " " * 700, "it's we'll they're 's 've''s x", "word " * 30000]


def reference():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_ids_are_those_of_the_reference(texts):
    raw, off = buffers(pa.array(texts))
    own = bpe.load(RANKS)
    for text, ids in zip(texts, own.encode_flat(raw, off)):
        assert ids.tolist() == reference_ids(text)
        assert own.decode(ids) == text.encode()
        assert own.offsets(ids)[-1] == len(text.encode())


_REF = []


def reference_ids(text):
    if not _REF:
        _REF.append(reference())
    return _REF[0].encode_ordinary(text)


def test_json_vocabulary(texts):
    own, other = bpe.load(JSON), Tokenizer.from_file(JSON)
    raw, off = buffers(pa.array(texts[-1500:]))
    for ids, ref in zip(own.encode_flat(raw, off), other.encode_batch(texts[-1500:], add_special_tokens=False)):
        assert ids.tolist() == ref.ids


def test_round_trip_rows(spark):
    rows = [(1, "a b", 0), (1, "a b", 1), (None, None, 2), (4, "", 3)]
    got = {(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.round_trip(spark.createDataFrame(rows, "doc_id long, text string, ids int"), RANKS).collect()}
    empty = hashlib.sha256(b"").hexdigest()
    assert (None, 0, empty, empty) in got and (4, 0, empty, empty) in got and len(got) == 3
    assert bpe.round_trip(spark.createDataFrame([], "doc_id long, text string"), RANKS).count() == 0


def test_encode_then_decode_columns(spark):
    df = spark.createDataFrame([(1, "héllo it's"), (2, None)], "doc_id long, text string")
    coded = bpe.encode_documents(df, RANKS)
    assert {r.id: bytes(r.data).decode() for r in bpe.decode_documents(coded, RANKS).collect()} == {1: "héllo it's", 2: ""}


def check_plan(counts):
    cap = len(counts) - 1
    patterns = packing.plan(counts)
    used = np.zeros(cap + 1, np.int64)
    for times, parts in patterns:
        assert sum(n * k for n, k in parts) <= cap and times > 0
        for n, k in parts:
            used[n] += times * k
    assert (used == counts).all()
    return sum(t for t, _ in patterns)


def test_plan_uses_everything_and_few_sequences():
    rng = np.random.default_rng(3)
    for cap, top in ((64, 64), (2048, 2048), (2048, 300)):
        counts = np.bincount(rng.integers(1, top + 1, 20000), minlength=cap + 1)
        least = -(-int((counts * np.arange(cap + 1)).sum()) // cap)
        assert check_plan(counts) <= 1.03 * least + 2
    counts = np.zeros(2049, np.int64)
    counts[700] = 1001
    assert check_plan(counts) == 501
    assert packing.plan(np.zeros(9, np.int64)) == []


def test_pieces_of_long_documents():
    assert packing.piece_bounds(1, 4) == [(0, 1)] and packing.piece_bounds(4, 4) == [(0, 4)]
    assert packing.piece_bounds(10, 4) == [(0, 2), (2, 6), (6, 10)] and packing.piece_bounds(8, 4) == [(0, 4), (4, 8)]


def test_pack_covers_each_sequence_without_gaps(spark):
    rng = random.Random(2)
    texts = [" ".join(rng.choice(["tree", "a", "weiß", "!!"]) for _ in range(rng.randrange(0, 120))) for _ in range(300)] + ["long text " * 400, "", None, "same", "same"]
    rows = [(i if i != 5 else None, t, i) for i, t in enumerate(texts)]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string, rank int"), JSON, 128).collect()
    other, want = Tokenizer.from_file(JSON), {}
    for i, t, _ in rows:
        ids = [*other.encode(t or "", add_special_tokens=False).ids, 0]
        for p, (a, b) in enumerate(packing.piece_bounds(len(ids), 128)):
            want[i, p] = (a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes()))
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == want and len(got) == len(want)
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 128
    assert len(bins) <= 1.05 * sum(r.length for r in got) / 128 + 2
    assert packing.pack(spark.createDataFrame([], "doc_id long, text string"), JSON, 128).count() == 0


def brute_top_k(rows, k, every):
    ok = [(i, [int(np.floor(1024 * float(x))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for n, (i, q) in enumerate(ok):
        if i % every == 0:
            s = sorted((-sum(a * b for a, b in zip(q, v)), j) for m, (j, v) in enumerate(ok) if m != n and len(v) == len(q))
            out += [(i, r + 1, j, -t) for r, (t, j) in enumerate(s[:k])]
    return sorted(out)


def test_top_k_is_exact(spark):
    rng = np.random.default_rng(4)
    rows = [(i, rng.normal(size=8).astype(np.float32).tolist()) for i in range(900)]
    rows += [(900 + i, rows[20][1]) for i in range(300)]
    rows += [(2000, None), (2100, [float("nan")] * 8), (2200, [1.0, None] + [0.0] * 6), (None, [0.0] * 8), (2300, [1.0, 2.0]), (40, rows[40][1]), (2400, [])]
    got = topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), k=5, every=20).collect()
    assert sorted((r.query_id, r.rank, r.vec_id, r.score) for r in got) == brute_top_k(rows, 5, 20)
    assert topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


@pytest.mark.parametrize("scale", [1, 2.0**18, 2.0**34])
def test_search_is_exact_at_any_size_of_scores(scale):
    rng = np.random.default_rng(6)
    x = np.floor(rng.normal(size=(700, 6)) * 1024 * scale)
    x[200:260] = x[7]  # ties
    q, own = np.concatenate([x[:5], x[200:203]]), np.array([0, 1, 2, 3, 4, 200, 201, 202])
    order, tree = topk.build_tree(x)
    place = np.argsort(order)
    n, i, s, _ = topk.search(x[order], order, tree, q, np.full(8, topk.NONE), place[own], 10)
    clamp = lambda v: min(max(v, -(2**63) + 1), 2**63 - 1)
    for row in range(8):
        whole = sorted((-clamp(sum(int(a) * int(b) for a, b in zip(q[row], x[c]))), c) for c in range(700) if c != own[row])[:10]
        assert [(-v, c) for v, c in whole] == list(zip(s[n == row].tolist(), i[n == row].tolist()))


def test_search_skips_far_nodes():
    rng = np.random.default_rng(7)
    x = np.floor(1024 * (rng.normal(size=(4000, 8)) * 0.1 + np.repeat(rng.normal(size=(20, 8)) * 4, 200, axis=0)))
    order, tree = topk.build_tree(x)
    assert (tree.child >= 0).sum() == (tree.child < 0).sum() - 1
    *_, looked = topk.search(x[order], order, tree, x[::100], np.full(40, topk.NONE), np.argsort(order)[np.arange(0, 4000, 100)], 10)
    assert looked < 0.5 * 40 * 4000


def test_top_k_sends_no_tree_twice(spark, monkeypatch):
    """no row holds a tree and a pack of queries; trees of a group are read once for all packs."""
    monkeypatch.setattr(topk, "SHARD_ROWS", 40)
    monkeypatch.setattr(topk, "PACK_SHARDS", 2)
    monkeypatch.setattr(topk, "GROUP_SHARDS", 8)
    rng = np.random.default_rng(9)
    rows = [(i, rng.normal(size=4).astype(np.float32).tolist()) for i in range(3000)] + [(5000 + i, [0.5] * 4) for i in range(50)]
    found = topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), k=3, every=50)
    assert sorted((r.query_id, r.rank, r.vec_id, r.score) for r in found.collect()) == brute_top_k(rows, 3, 50)
    joins = [line for line in found._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join" in line]
    assert not any("shard" in line or "group" in line for line in joins)
