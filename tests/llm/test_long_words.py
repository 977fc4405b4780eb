"""Toxicity of texts without ASCII blanks: every byte counts, non-ASCII blanks and punctuation are breaks."""

from __future__ import annotations

import random

import numpy as np
import pyarrow as pa

from edgeldp.llm import toxicity
from edgeldp.llm.arrays import buffers


def test_terms_far_inside_unbroken_text():
    rng = random.Random(3)
    han = [chr(c) for c in range(0x4E00, 0x4E50)]

    def text(k):
        parts = [rng.choice(han) for _ in range(rng.randrange(20, 60))]
        if k % 4 == 0:
            parts.insert(rng.randrange(8, len(parts)), "骂人话")
        return "".join(parts)

    model = toxicity.fit(*buffers(pa.array([text(k) for k in range(300)])), np.array([int(k % 4 == 0) for k in range(300)]))
    got = toxicity.score_texts(model, *buffers(pa.array([text(k) for k in range(200)]))) >= 0.3
    assert got[::4].mean() > 0.9 and np.delete(got, np.s_[::4]).mean() < 0.1


def test_breaks_beyond_ascii():
    rng = random.Random(4)
    pick = lambda k: ["idiot", "tree", "Haus", "walk"] if k % 4 == 0 else ["tree", "Haus", "walk"]
    texts = [" ".join(rng.choice(pick(k)) for _ in range(rng.randrange(3, 30))) for k in range(300)]
    model = toxicity.fit(*buffers(pa.array(texts)), np.array([int(k % 4 == 0) for k in range(300)]))
    probe = ["tree Haus walk idiot", "tree Haus walk idiot", "tree—Haus—walk—idiot", "¡tree «Haus» walk、“idiot”", "tree Haus walk"]
    got = toxicity.score_texts(model, *buffers(pa.array(probe)))
    assert np.allclose(got[:4], got[0]) and got[0] > 0.5 > got[4]


def test_slabs_do_not_change_sums(monkeypatch):
    rng = random.Random(5)
    texts = ["".join(rng.choice("abcdeé字") for _ in range(rng.randrange(5, 400))) for _ in range(60)]
    raw, off = buffers(pa.array(texts))
    model = toxicity.fit(raw, off, np.arange(60) % 2)
    whole = toxicity.score_texts(model, raw, off)
    monkeypatch.setattr(toxicity, "_SLAB", 7)
    assert np.allclose(toxicity.score_texts(model, raw, off), whole)
