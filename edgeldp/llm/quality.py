"""Quality by a small byte-level convolutional network in NumPy.

Bytes are embedded; learned filters of 12 bytes slide over the text in steps of
4; each filter's largest response is taken in chunks of 512 bytes that overlap
by 64 and together cover the whole text.  A hidden layer reads the largest
responses of one chunk and the chunk's length, so that it can also tell a chunk of few different words
(where filters that some part of any prose excites stay low).  A text's vector is
the mean and the largest of its chunks' hidden units, and one logistic unit
turns it into one probability.

All weights (embedding, filters, hidden layer, output) are learned by Adam on a
bounded sample of labelled rows; every whole text is scored, each by its own
bytes alone.  Texts are padded with zero bytes, so null and empty texts have a
defined score.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrays import buffers, release, steps
from .samples import labelled, remainder

#: Texts of each label and bytes of each text that the fit uses at most.
SAMPLE_ROWS, SAMPLE_TEXT_BYTES = 700, 8_000
EMBED, FILTERS, HIDDEN, STRIDE, TAPS = 8, 32, 16, 4, 3
#: Steps of STRIDE bytes in a chunk, and from one chunk to the next.
CHUNK, HOP = 128, 112
EPOCHS, BATCH, RATE, DECAY = 20, 32, 0.006, 1e-4
_BLOCK = 1 << 20


class Network(NamedTuple):
    embed: np.ndarray  # 256 x EMBED
    filters: np.ndarray  # TAPS x (STRIDE * EMBED) x FILTERS
    bias: np.ndarray  # FILTERS
    hidden: np.ndarray  # (FILTERS + 2) x HIDDEN, the last rows for the chunk's length and the intercepts
    out: np.ndarray  # 2 * HIDDEN + 1, the last one the intercept


class Layout(NamedTuple):
    """Padded bytes of some texts in rows of STRIDE, and the chunks."""

    data: np.ndarray
    begin: np.ndarray
    end: np.ndarray
    text: np.ndarray


def lay_out(raw: np.ndarray, off: np.ndarray) -> Layout:
    """Each text is followed by TAPS - 1 rows of zeros, so that no filter sees two texts."""
    size = np.diff(off)
    rows = np.maximum(-(-size // STRIDE), 1)
    first = np.concatenate([[0], np.cumsum(rows + TAPS - 1)])
    buf = np.zeros(first[-1] * STRIDE, np.uint8)
    buf[np.arange(len(raw)) + np.repeat(first[:-1] * STRIDE - off[:-1], size)] = raw
    chunks = np.maximum(-(-(rows - (CHUNK - HOP)) // HOP), 1)
    text = np.repeat(np.arange(len(rows)), chunks)
    nth = np.arange(len(text)) - np.repeat(np.cumsum(chunks) - chunks, chunks)
    begin = first[text] + nth * HOP
    end = np.minimum(begin + CHUNK, first[text] + rows[text])
    return Layout(buf.reshape(-1, STRIDE), begin, end, text)


def _respond(net: Network, lay: Layout) -> tuple[np.ndarray, np.ndarray]:
    x = net.embed[lay.data].reshape(len(lay.data), -1)
    out = x @ net.filters[0]
    for k in range(1, TAPS):
        out[:-k] += x[k:] @ net.filters[k]
    return x, out


def _hidden(net: Network, peak: np.ndarray, lay: Layout) -> tuple[np.ndarray, np.ndarray]:
    """Inputs of the hidden layer and its sums: peaks, the share of a whole chunk on a log scale, one."""
    share = np.log2((lay.end - lay.begin) / CHUNK)[:, None]
    inputs = np.hstack([peak, share.astype(peak.dtype), np.ones((len(peak), 1), peak.dtype)])
    return inputs, inputs @ net.hidden


def _pool(hidden: np.ndarray, lay: Layout, n: int) -> np.ndarray:
    """Mean and largest of each text's hidden units."""
    many = np.bincount(lay.text, minlength=n)
    first = np.cumsum(many) - many
    return np.hstack([np.add.reduceat(hidden, first) / many[:, None], np.maximum.reduceat(hidden, first)])


def forward(net: Network, raw: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Probability of label 1 for each text."""
    n = len(off) - 1
    if not n:
        return np.zeros(0)
    lay = lay_out(raw, off)
    _, out = _respond(net, lay)
    edges = np.stack([lay.begin, lay.end], axis=1).ravel()
    peak = np.maximum(np.maximum.reduceat(out, edges, axis=0)[::2] + net.bias, 0)
    z = _pool(np.maximum(_hidden(net, peak, lay)[1], 0), lay, n) @ net.out[:-1] + net.out[-1]
    return 1 / (1 + np.exp(-np.clip(z.astype(np.float64), -30, 30)))


def _gradients(net: Network, raw: np.ndarray, off: np.ndarray, y: np.ndarray, weight: np.ndarray) -> list[np.ndarray]:
    """Gradients of the weighted log loss; only the windows with the largest responses carry any."""
    n = len(y)
    lay = lay_out(raw, off)
    x, out = _respond(net, lay)
    at = np.stack([b + out[b:e].argmax(axis=0) for b, e in zip(lay.begin.tolist(), lay.end.tolist())])
    raw_peak = np.take_along_axis(out, at, 0) + net.bias
    peak = np.maximum(raw_peak, 0)
    inputs, raw_hidden = _hidden(net, peak, lay)
    hidden = np.maximum(raw_hidden, 0)
    pooled = _pool(hidden, lay, n)
    z = pooled @ net.out[:-1] + net.out[-1]
    dz = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * weight / n
    d_out = np.append(pooled.T @ dz, dz.sum())
    many = np.bincount(lay.text, minlength=n)
    top = pooled[:, HIDDEN:][lay.text]
    is_top = (hidden == top) & (top > 0)
    share = is_top / np.maximum(np.add.reduceat(is_top, np.cumsum(many) - many, axis=0), 1)[lay.text]
    d_hidden = (dz[:, None] * net.out[:HIDDEN] / many[:, None])[lay.text] + (dz[:, None] * net.out[HIDDEN:-1])[lay.text] * share
    d_hidden[raw_hidden <= 0] = 0
    d_layer = inputs.T @ d_hidden
    d_peak = d_hidden @ net.hidden[:FILTERS].T
    d_peak[raw_peak <= 0] = 0
    d_filters, d_embed = np.zeros_like(net.filters), np.zeros_like(net.embed)
    for k in range(TAPS):
        rows = at + k
        d_filters[k] = np.einsum("cf,cfw->wf", d_peak, x[rows])
        d_x = d_peak[:, :, None] * net.filters[k].T[None]
        for s in range(STRIDE):
            byte = lay.data[rows, s].ravel()
            for e in range(EMBED):
                d_embed[:, e] += np.bincount(byte, d_x[:, :, s * EMBED + e].ravel(), 256)
    return [d_embed, d_filters, d_peak.sum(axis=0), d_layer, d_out]


def _start(rng: np.random.Generator) -> Network:
    """Random weights; the first numbers of the embedding begin with what kind of byte it is."""
    b = np.arange(256)
    kinds = [(b >= 65) & (b <= 90), (b >= 97) & (b <= 122) | (b >= 128), (b > 32) & (b < 65) | (b > 90) & (b < 97) | (b > 122) & (b < 127), b <= 32]
    embed = rng.normal(size=(256, EMBED)) * np.repeat([0.1, 0.5], [len(kinds), EMBED - len(kinds)])
    embed[:, : len(kinds)] += np.stack(kinds, axis=1)
    filters = rng.normal(size=(TAPS, STRIDE * EMBED, FILTERS)) / np.sqrt(TAPS * STRIDE * EMBED / 4)
    hidden = np.vstack([rng.normal(size=(FILTERS, HIDDEN)) / np.sqrt(FILTERS), np.zeros((2, HIDDEN))])
    out = np.append(0.1 * rng.normal(size=2 * HIDDEN), 0.0)
    return Network(*(a.astype(np.float32) for a in (embed, filters, np.zeros(FILTERS), hidden, out)))


def fit(raw: np.ndarray, off: np.ndarray, labels: np.ndarray, epochs: int = EPOCHS, seed: int = 7) -> Network:
    """Adam over batches of texts; both labels weigh the same."""
    rng = np.random.default_rng(seed)
    net, n = list(_start(rng)), len(labels)
    if not n or labels.min() == labels.max():
        share = (labels.sum() + 1) / (n + 2)
        net[-1][:] = 0
        net[-1][-1] = np.log(share / (1 - share))
        return Network(*net)
    weight = np.where(labels == 1, n / (2 * labels.sum()), n / (2 * (n - labels.sum()))).astype(np.float32)
    first, second, turn = [np.zeros_like(a) for a in net], [np.zeros_like(a) for a in net], 0
    epochs = max(epochs, -(-epochs * 400 // n))
    for epoch in range(epochs):
        order = rng.permutation(n)
        for k in range(0, n, BATCH):
            own = order[k : k + BATCH]
            part = np.concatenate([raw[off[i] : off[i + 1]] for i in own]) if len(own) else raw[:0]
            cuts = np.concatenate([[0], np.cumsum((off[1:] - off[:-1])[own])])
            turn += 1
            rate = RATE * min(1.0, 2 * (1 - epoch / epochs))
            for w, g, m, v in zip(net, _gradients(Network(*net), part, cuts, labels[own].astype(np.float32), weight[own]), first, second):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                w -= (rate * (m / (1 - 0.9**turn) / (np.sqrt(v / (1 - 0.999**turn)) + 1e-8) + DECAY * w)).astype(np.float32)
    return Network(*net)


def train(docs: DataFrame, labels: DataFrame, modulus: int = 3, held: int = 1, rows: int = SAMPLE_ROWS) -> Network:
    net = fit(*labelled(docs, labels, "quality", modulus, held, rows, SAMPLE_TEXT_BYTES)[:3])
    release()
    return net


def _with_scores(docs: DataFrame, net: Network, cut_at: float) -> DataFrame:
    """The rows with score and predicted; the network has some thousand weights."""

    def run(batches):
        for batch in batches:
            raw, off = buffers(batch.column("text"))
            parts = [forward(net, raw[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in steps(off, _BLOCK)]
            p = np.concatenate(parts) if parts else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(p), pa.array((p >= cut_at).astype(np.int32))], names=[*batch.schema.names, "score", "predicted"])
            release()

    schema = ", ".join(f"`{c}` {t}" for c, t in docs.dtypes)
    return docs.mapInArrow(run, f"{schema}, score double, predicted int")


def scores(docs: DataFrame, net: Network, modulus: int = 3, held: int = 1, cut_at: float = 0.5) -> DataFrame:
    """doc_id, held_out, score, predicted for every text."""
    return _with_scores(docs.select("doc_id", "text"), net, cut_at).select("doc_id", (remainder(F.col("doc_id"), modulus) == held).alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, net: Network, cut_at: float = 0.5) -> DataFrame:
    """The documents that are predicted good, with their columns."""
    columns = docs.columns
    free = [c if c == "text" else f"own_{k}" for k, c in enumerate(columns)]  # names that can't clash with the scores
    inner = docs.toDF(*free).withColumn("text", F.col("text").cast("string"))
    kept = _with_scores(inner, net, cut_at).where("predicted = 1")
    return kept.select(*[F.col(c).cast(t).alias(n) for c, n, (_, t) in zip(free, columns, docs.dtypes)])
