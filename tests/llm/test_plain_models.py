"""The classifiers against plain loops: Kneser-Ney counts in dictionaries, a convolution text by text."""

from __future__ import annotations

import math
import random
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa

from edgeldp.llm import quality, toxicity
from edgeldp.llm.arrays import buffers


def words_of(text):
    out, word = [], []
    for c in [*text.lower(), " "]:
        if c.isalpha():
            word.append(c)
        elif word:
            out.append("".join(word).encode())
            word = []
    return out


def plain_ratios(texts, labels):
    """A function from a word to its log-likelihood ratio, by the definition."""
    m, d = toxicity.CONTEXT, toxicity.DISCOUNT
    n = [Counter(), Counter()]

    def runs(word, size):
        symbols = ["^", *word, "$"]
        return [tuple(symbols[max(0, k - size) : k + 1]) for k in range(1, len(symbols))]

    for text, y in zip(texts, labels):
        for word in set(words_of(text)):
            for size in range(m + 1):
                n[y].update(r for r in runs(word, size) if len(r) == size + 1)
    whole = set(n[0]) | set(n[1])
    before = defaultdict(set)
    for run in whole:
        before[run[1:]].add(run[0])

    def shared(run):
        if not run:
            return 1 / 257
        after = [r for r in before if r[:-1] == run[:-1] and len(r) == len(run)]
        total = sum(len(before[r]) for r in after)
        return max(len(before[run]) - d, 0) / total + d * len(after) / total * shared(run[1:])

    totals, kinds = [Counter(), Counter()], [Counter(), Counter()]
    for y in (0, 1):
        for run, c in n[y].items():
            totals[y][run[:-1]] += c
            kinds[y][run[:-1]] += 1

    def ratio(word):
        out = 0.0
        for run in runs(word, m):
            while run and not (totals[0][run[:-1]] and totals[1][run[:-1]]):
                run = run[1:]
            h = run[:-1]
            if run in whole:
                p = [max(n[y][run] - d, 0) / totals[y][h] + d * kinds[y][h] / totals[y][h] * shared(run[1:]) for y in (0, 1)]
            else:  # the shared part is the same for both
                p = [kinds[y][h] / totals[y][h] for y in (0, 1)]
            out += math.log(p[1] / p[0])
        return out

    return ratio


def some_texts(seed, n):
    rng = random.Random(seed)
    common = ["tree", "walks", "house", "Là", "grüße", "incomprehensibilities", "treehouse", "street"]
    return [" ".join(rng.choice(common + ["idiot", "trash"] if k % 3 == 0 else common) for _ in range(rng.randrange(1, 14))) + rng.choice([".", " idiotic", ""]) for k in range(n)]


def test_toxicity_against_plain_kneser_ney():
    texts = some_texts(1, 90)
    labels = np.array([int(k % 3 == 0) for k in range(90)])
    model = toxicity.fit(*buffers(pa.array(texts)), labels)
    ratio = plain_ratios(texts, labels)
    probe = ["tree idiot walks", "incomprehensibilities", "Incomprehensibilities idiots zzz qua trash trees", "", "streets grüßen là"]
    raw, off = buffers(pa.array(probe))
    got = []
    for text in probe:
        raw, off = buffers(pa.array([text.lower()]))
        starts, ends, _ = toxicity._words(raw, off)
        pieces = toxicity.word_ratios(raw, starts, ends, model[:4]) if len(starts) else np.zeros(0)
        sizes = toxicity.piece_counts(ends - starts)
        own = np.add.reduceat(pieces, np.cumsum(sizes) - sizes) if len(sizes) else pieces
        assert np.allclose(own, [ratio(w) for w in words_of(text)])
        scale = [pieces.mean() if len(pieces) else 0.0]
        for length in reversed(toxicity.PASSAGES):
            hop, places = max(1, length // 2), range(0, max(1, len(pieces) - length + max(1, length // 2)), max(1, length // 2))
            ranges = [(max(0, min(a + length, len(pieces)) - length), min(a + length, len(pieces))) for a in places]
            scale.insert(0, max(pieces[a:b].sum() / length for a, b in ranges) if len(pieces) else 0.0)
        got.append(1 / (1 + math.exp(-(np.dot(model.unit[:-1], scale) + model.unit[-1]))))
    assert np.allclose(toxicity.score_texts(model, *buffers(pa.array(probe))), got)


def test_words_that_differ_late_differ_in_score():
    rng = random.Random(2)
    texts = [" ".join(rng.choice(["abcdefghijklmnop", "tree"] if k % 2 else ["abcdefghijklmnoq", "tree"]) for _ in range(8)) for k in range(200)]
    model = toxicity.fit(*buffers(pa.array(texts)), np.arange(200) % 2)
    one, other = toxicity.score_texts(model, *buffers(pa.array(["tree abcdefghijklmnop", "tree abcdefghijklmnoq"])))
    assert one > 0.8 and other < 0.2


def plain_network(net, data):
    """The network's probability for one text, window by window."""
    step, taps = quality.STRIDE, quality.TAPS
    rows = max(1, -(-len(data) // step))
    padded = data + bytes((rows + taps) * step - len(data))
    respond = []
    for r in range(rows):
        x = net.embed[list(padded[r * step : (r + taps) * step])].reshape(taps, -1)
        respond.append(sum(x[k] @ net.filters[k] for k in range(taps)))
    hidden, a = [], 0
    while True:
        part = respond[a : a + quality.CHUNK]
        peak = np.maximum(np.max(part, axis=0) + net.bias, 0)
        hidden.append(np.maximum(np.concatenate([peak, [math.log2(len(part) / quality.CHUNK), 1]]) @ net.hidden, 0))
        if a + quality.CHUNK >= rows:
            break
        a += quality.HOP
    z = np.concatenate([np.mean(hidden, axis=0), np.max(hidden, axis=0)]) @ net.out[:-1] + net.out[-1]
    return 1 / (1 + math.exp(-z))


def test_network_against_plain_loops_and_alone():
    rng = random.Random(3)
    texts = ["", "x", "abc " * 3, "Oneaea " * 40, *("".join(rng.choice("abc dé.&\n") for _ in range(rng.choice([3, 40, 448, 512, 513, 1700]))) for _ in range(12))]
    texts += [texts[-1][-40:], "Oneaea Oneaea"]  # begins as its neighbour ends
    net = quality.Network(*(a.astype(np.float64) for a in quality._start(np.random.default_rng(4))))
    net.out[:] = np.random.default_rng(5).normal(size=len(net.out))
    got = quality.forward(net, *buffers(pa.array(texts)))
    assert np.allclose(got, [plain_network(net, t.encode()) for t in texts])
    assert np.allclose(got, [quality.forward(net, *buffers(pa.array([t])))[0] for t in texts], rtol=0, atol=1e-12)
