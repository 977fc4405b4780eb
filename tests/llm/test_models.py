import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from edgeldp.llm import lm, quality, toxicity
from edgeldp.llm.arrays import buffers

SF = "/root/testdata/sf0.01"


@pytest.mark.parametrize("order,fan,chunk_bytes", [(2, 2048, 6 << 20), (3, 3, 900)])
def test_lm_against_plain_counts(spark, monkeypatch, order, fan, chunk_bytes):
    monkeypatch.setattr(lm, "PACK", 4)
    rng = random.Random(1)
    vocabulary = [f"W{k}é" for k in range(60)]
    rows = [(i, " ".join(rng.choice(vocabulary[: rng.choice([5, 60])]) for _ in range(rng.randrange(0, 60))) + rng.choice(["", "\x0b ", "\x1c", "\n"]), 0) for i in range(400)]
    rows += [(None, "w1é", 0), (900, None, 0), (900, None, 0), (901, "\t", 0)]
    got = sorted(map(tuple, lm.scores(spark.createDataFrame(rows, "doc_id long, text string, n_tokens int"), order=order, fan=fan, chunk_bytes=chunk_bytes).collect()), key=str)
    split = lambda t: (t or "").encode().lower().split() + [None]
    rem = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 7
    grams = lambda ws, k: [tuple((["<s>"] * order + ws)[order + i - k + 1 : order + i + 1]) for i in range(len(ws))]
    seen, starts = Counter(), 0
    for i, t, _ in rows:
        if rem(i) != 2:
            starts += 1
            for k in range(1, order + 1):
                seen.update(grams(split(t), k))
    total, v = sum(n for g, n in seen.items() if len(g) == 1), sum(len(g) == 1 for g in seen)

    def context(g):
        return total if len(g) == 1 else starts if g[-2] == "<s>" else seen[g[:-1]]

    def ratio(g, less=0):
        c = context(g) - less
        return (seen[g] - less) / c if c > 0 else 0.0

    bucket = lambda c: int(lm.context_bucket(np.array(max(c, 0))))
    near = lambda p: float(lm.level_values(lm.levels(np.array(p))))
    weights = []

    def lower(gs, less, upto):
        p = 1 / (v + 1)
        for g, w in zip(gs[:upto], weights):
            own = w[bucket(context(g) - less)]
            p = own * ratio(g, less) + (1 - own) * p
        return p

    tuned = [list(z) for i, t, _ in rows if rem(i) == 3 for z in zip(*(grams(split(t), k) for k in range(1, order + 1)))]
    ones = np.ones(len(tuned))
    below = np.array([near(ratio(z[0], 1)) for z in tuned])
    flat = lm.learn(np.ones(len(tuned), int), below, ones / (v + 1), ones)[1]
    weights.append(np.full(lm.CONTEXTS, flat))
    for k in range(1, order):
        short = flat * below + (1 - flat) / (v + 1) if k == 1 else np.array([near(lower(z, 1, k)) for z in tuned])
        weights.append(lm.learn(np.array([bucket(context(z[k]) - 1) for z in tuned]), np.array([near(ratio(z[k], 1)) for z in tuned]), short, ones))
    want = []
    for i, t, _ in rows:
        ws = split(t)
        p = sum(math.log10(lower(z, 0, order)) for z in zip(*(grams(ws, k) for k in range(1, order + 1))))
        want.append((i, rem(i) == 2, len(ws), sum(seen[w,] > 0 for w in ws), total, sum(math.log10((seen[w,] + 1) / (total + v + 1)) for w in ws), p))
    want.sort(key=str)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert np.allclose([g[5:] for g in got], [w[5:] for w in want], rtol=1e-9)
    assert lm.scores(spark.createDataFrame([], "doc_id long, text string"), fan=fan).count() == 0


def test_lm_beats_its_base_on_held_out_texts(spark):
    rows = lm.scores(spark.read.parquet(f"{SF}/documents.parquet")).collect()
    held = [r for r in rows if r.held_out]
    assert len(held) > 100 and sum(r.score for r in held) > 0.97 * sum(r.base_score for r in held)
    assert all(r.score <= 0 and math.isfinite(r.score) for r in rows)


def labelled_scores(spark, operator, column, modulus, held, limit):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in operator.scores(docs, operator.train(docs, labels)).collect()}
    assert len(got) == docs.count()
    for i, r in got.items():
        assert r.held_out == (zlib.crc32(str(i).encode()) % modulus == held)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= limit)
    return [(getattr(r, column), got[r.doc_id].score) for r in labels.collect() if got[r.doc_id].held_out]


def auc(pairs):
    good, bad = [s for y, s in pairs if y], [s for y, s in pairs if not y]
    return np.mean([(a > b) + 0.5 * (a == b) for a in good for b in bad])


def test_quality_on_held_out_rows(spark):
    pairs = labelled_scores(spark, quality, "quality", 3, 1, 0.5)
    assert auc(pairs) > 0.97 and np.mean([(s >= 0.5) == y for y, s in pairs]) > 0.95


def test_toxicity_on_held_out_rows(spark):
    pairs = labelled_scores(spark, toxicity, "toxic", 4, 2, 0.3)
    assert auc(pairs) > 0.8 and np.mean([s >= 0.3 for y, s in pairs if not y]) < 0.06


def some_texts():
    rng = random.Random(2)
    return [" ".join(rng.choice(["idiot", "tree", "Haus", "là"]) if k % 3 == 0 else rng.choice(["tree", "Haus", "là"]) for _ in range(rng.randrange(1, 30))) for k in range(300)]


@pytest.mark.parametrize("operator,keep,column", [(quality, "keep_good", "quality"), (toxicity, "keep_ordinary", "toxic")])
def test_classifiers_take_odd_rows(spark, operator, keep, column):
    texts = some_texts()
    docs = spark.createDataFrame([(i, t, 1.0) for i, t in enumerate(texts)] + [(None, None, 0.0), (7, "", 0.0), (8, "x" * 200_000, 0.0)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(300)] + [(1, None), (None, 1)], f"doc_id long, {column} int")
    model = operator.train(docs, labels)
    assert operator.scores(docs, model).count() == 303
    kept = getattr(operator, keep)(docs, model)
    assert kept.columns == docs.columns and kept.count() <= 303
    assert operator.scores(docs.limit(0), model).count() == 0
    for few in (labels.where(f"{column} = 1"), labels.limit(0)):
        assert operator.scores(docs, operator.train(docs, few)).count() == 303


def test_spelling_model_shares_rare_expressions():
    texts = some_texts()
    raw, off = buffers(pa.array(texts))
    model = toxicity.fit(raw, off, np.array([int(k % 3 == 0) for k in range(300)]))
    probe = ["you idiot tree", "tree Haus là", "zzyzx qqq", "", "idiotic idiots"]
    bad, fine, rare, none, near = toxicity.score_texts(model, *buffers(pa.array(probe)))
    assert bad > 0.8 and near > 0.5 and fine < 0.3
    assert abs(rare - none) < 0.25


def test_network_gradients_match_differences():
    rng = np.random.default_rng(0)
    raw, off = buffers(pa.array(["abc def ghi " * 9, "%%%% x", "", "zz zz zz zz " * 80]))
    y, weight = np.array([1, 0, 1, 0], np.float32), np.ones(4, np.float32)
    net = quality.Network(*(a.astype(np.float64) for a in quality._start(rng)))
    grads = quality._gradients(net, raw, off, y, weight)
    loss = lambda: -np.mean(np.log(np.where(y == 1, p := quality.forward(net, raw, off), 1 - p)))
    for array, grad in zip(net, grads):
        flat, g = array.reshape(-1), grad.reshape(-1)
        for k in rng.choice(len(flat), 12, replace=False):
            old, eps = flat[k], 1e-6
            flat[k] = old + eps
            up = loss()
            flat[k] = old - eps
            down = loss()
            flat[k] = old
            assert abs((up - down) / (2 * eps) - g[k]) < 1e-5


def test_chunks_cover_whole_texts():
    for size in (0, 1, 5, 447, 449, 512, 513, 5000):
        lay = quality.lay_out(np.full(size, 65, np.uint8), np.array([0, size]))
        covered = np.zeros(len(lay.data), bool)
        for a, b in zip(lay.begin, lay.end):
            covered[a:b] = True
            assert b > a
        assert covered[: max(1, -(-size // 4))].all()
