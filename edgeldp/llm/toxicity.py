"""Toxicity by two class-conditional Kneser-Ney models of spelling.

A text is a sequence of words, a word a sequence of bytes between a begin and an
end mark.  A model gives the probability of a symbol after the CONTEXT symbols
before it (or all of them back to the begin mark):

    P(s | h, class) = max(n(h s, class) - D, 0) / n(h, class) + g(h, class) * S(s | h without its first symbol)

h is the longest end of them that both classes have, so that a context that one
class lacks doesn't sway the comparison.  S is one interpolated Kneser-Ney
distribution that both classes share: at every shorter context it counts how
many different symbols of the pooled texts come before a run, and backs off to
the next shorter one, down to even shares; rare expressions fall back to it.
Since the shared part cancels, the log-likelihood ratio of a symbol is a number
for each known run, and one for each context's unknown symbols.

The evidence of a run of words is the difference of its two length-normalised
log-likelihoods, toxic less ordinary, per word (long words count by pieces of
PIECE bytes).  A text's evidence is that of the whole text and, for each length
in PASSAGES, that of its strongest passage of as many words.  One logistic unit,
fitted to out-of-fold evidence, turns it into a probability.  Labels are learnt
from a bounded sample; every byte of every text is scored.  Null and empty texts have no evidence and
get the fit's base probability.
"""

from __future__ import annotations

import unicodedata
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrays import buffers, lower, release, segment_hashes, steps
from .samples import labelled, remainder

#: Texts of each label and bytes of each text that the fit uses at most.
SAMPLE_ROWS, SAMPLE_TEXT_BYTES = 1600, 12_000
#: Symbols before one that its probability depends on (a key holds up to seven symbols of 9 bits); discount; folds of the calibration.
CONTEXT, DISCOUNT, FOLDS = 4, 0.9, 3
#: Words in a passage; bytes of a long word that count as one word.
PASSAGES, PIECE = (1, 2, 4, 16), 20
#: Different runs that the fit counts at most before it drops those seen once; symbols handled at once.
RUNS, _SLAB = 1 << 21, 1 << 18
_END, _BEGIN, _BITS = 257, 258, 9
_BLOCK = 3 << 20

_SOLID = np.zeros(256, bool)
_SOLID[128:] = True
_SOLID[np.r_[65:91, 97:123]] = True

#: Code points that part words as ASCII ones do: separators, punctuation, controls, blanks of no width.
_BREAK = np.zeros(0x110000, bool)
_BREAK[[c for c in range(0x80, 0x20000) if unicodedata.category(chr(c))[0] in "ZP" or unicodedata.category(chr(c)) == "Cc"]] = True
_BREAK[[0x200B, 0x2060, 0xFEFF]] = True


class Model(NamedTuple):
    runs: np.ndarray  # sorted keys of contexts with a symbol
    gain: np.ndarray  # log ratio of that symbol
    contexts: np.ndarray  # sorted keys of contexts
    miss: np.ndarray  # log ratio of all other symbols
    unit: np.ndarray  # weights of the evidence, the last one the intercept


def _solid(raw: np.ndarray) -> np.ndarray:
    """Which bytes belong to words: ASCII letters, and all of a non-ASCII character that isn't a break."""
    solid = _SOLID[raw]
    for least, most, size, bits in ((0xC2, 0xDF, 2, 31), (0xE0, 0xEF, 3, 15), (0xF0, 0xF4, 4, 7)):
        at = np.flatnonzero((raw >= least) & (raw <= most))
        at = at[at + size <= len(raw)]
        code = raw[at].astype(np.int32) & bits
        for k in range(1, size):
            code = (code << 6) | (raw[at + k] & 63)
        at = at[_BREAK[np.minimum(code, 0x10FFFF)]]
        for k in range(size):
            solid[at + k] = False
    return solid


def _words(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of runs of letters and non-ASCII characters other than breaks, and each one's row."""
    if not len(raw):
        z = np.zeros(0, np.int64)
        return z, z, z
    solid = _solid(raw)
    begin, stop = solid.copy(), solid.copy()
    begin[1:] &= ~solid[:-1]
    stop[:-1] &= ~solid[1:]
    edge = off[1:-1]
    edge = edge[(edge > 0) & (edge < len(raw))]
    begin[edge], stop[edge - 1] = solid[edge], solid[edge - 1]
    starts = np.flatnonzero(begin)
    return starts, np.flatnonzero(stop) + 1, np.searchsorted(off, starts, "right") - 1


def run_keys(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray):
    """Slab by slab: the word of each symbol, its place in it and its key (the symbol in the last bits, its context before it).

    Words are laid end to end, each with its end mark.
    """
    stop = np.cumsum(ends - starts + 1)
    total = int(stop[-1]) if len(stop) else 0
    first = stop - (ends - starts + 1)
    for a in range(0, total, _SLAB):
        flat = np.arange(a, min(a + _SLAB, total))
        word = np.searchsorted(stop, flat, "right")
        place = flat - first[word]
        at = starts[word] + place
        key = np.where(at < ends[word], raw[np.minimum(at, len(raw) - 1)].astype(np.int64) + 1, _END)
        for k in range(1, CONTEXT + 1):
            on = place >= k
            key[on] |= (raw[at[on] - k].astype(np.int64) + 1) << (_BITS * k)
            edge = place == k - 1
            key[edge] |= _BEGIN << (_BITS * k)
        yield word, place, key


def count_runs(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the runs of words and their counts, from the counts of the words (one row each).

    Where there are more than RUNS different ones, those seen once are dropped.
    """
    keys, tally = np.zeros(0, np.int64), np.zeros((0, counts.shape[1]), np.float32)
    for word, _, own in run_keys(raw, starts, ends):
        keys, inverse = np.unique(np.concatenate([keys, own]), return_inverse=True)
        weight = np.concatenate([tally, counts[word]])
        tally = np.stack([np.bincount(inverse, weight[:, c], len(keys)) for c in range(weight.shape[1])], axis=1).astype(np.float32)
        if len(keys) > RUNS:
            keep = tally.sum(axis=1) > 1
            keys, tally = keys[keep], tally[keep]
    return keys, tally


def _find(sorted_keys: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the keys, and whether they are there."""
    if not len(sorted_keys):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return at, sorted_keys[at] == keys


def symbols_in(keys: np.ndarray) -> np.ndarray:
    """How many symbols a key holds."""
    return sum(((keys >> (_BITS * k)) > 0).astype(np.int64) for k in range(CONTEXT + 1))


def grow(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs, gains, contexts and misses of all lengths, from the longest runs and their counts (one column for each class)."""
    some = counts.sum(axis=1) > 0
    keys, counts = keys[some], counts[some].astype(float)
    size = symbols_in(keys)
    made, shared = [], None
    for m in range(CONTEXT + 1):  # contexts of m symbols
        long = size > m
        runs, at = np.unique(keys[long] & ((1 << (_BITS * (m + 1))) - 1), return_inverse=True)
        n = np.stack([np.bincount(at, counts[long, c], len(runs)) for c in (0, 1)], axis=1)
        contexts, at = np.unique(runs >> _BITS, return_inverse=True)
        total, kinds = (np.stack([np.bincount(at, x[:, c], len(contexts)) for c in (0, 1)], axis=1) for x in (n, n > 0))
        tails, tail = np.unique(runs & ((1 << (_BITS * m)) - 1), return_inverse=True)
        shared = _shared(tails, np.bincount(tail), shared, m)
        both = (total > 0).all(axis=1)
        mass = DISCOUNT * kinds / np.maximum(total, 1)
        on = both[at]
        p = np.maximum(n[on] - DISCOUNT, 0) / total[at[on]] + mass[at[on]] * shared[1][tail[on], None]
        made.append((runs[on], np.log(p[:, 1] / p[:, 0]), contexts[both], np.log(mass[both, 1] / mass[both, 0])))
    return tuple(np.concatenate(x) for x in zip(*made))  # longer keys are larger, so that all stay sorted


def _shared(runs: np.ndarray, before: np.ndarray, shorter: tuple[np.ndarray, np.ndarray] | None, m: int) -> tuple[np.ndarray, np.ndarray]:
    """Runs of m symbols and S of each: interpolated Kneser-Ney by ``before``, how many different symbols come before it."""
    if shorter is None:
        return runs, np.full(len(runs), 1 / 257)
    _, at = np.unique(runs >> _BITS, return_inverse=True)
    total, kinds = np.bincount(at, before), np.bincount(at)
    place, _ = _find(shorter[0], runs & ((1 << (_BITS * (m - 1))) - 1))
    return runs, np.maximum(before - DISCOUNT, 0) / total[at] + DISCOUNT * kinds[at] / total[at] * shorter[1][place]


def piece_counts(lens: np.ndarray) -> np.ndarray:
    """How many pieces words of these lengths count as."""
    return np.maximum(1, -(-lens // PIECE))


def word_ratios(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, tables: tuple) -> np.ndarray:
    """log P(word | toxic) - log P(word | ordinary) of the pieces of words, word by word."""
    runs, gain, contexts, miss = tables
    size = piece_counts(ends - starts)
    first = np.cumsum(size) - size
    out = np.zeros(int(size.sum()))
    for word, place, keys in run_keys(raw, starts, ends):
        value, rest = np.zeros(len(keys)), np.arange(len(keys))
        for m in range(CONTEXT, -1, -1):
            if not len(rest):
                break
            own = keys[rest] & ((1 << (_BITS * (m + 1))) - 1)
            at, hit = _find(contexts, own >> _BITS)
            to, known = _find(runs, own[hit])
            value[rest[hit]] = np.where(known, gain[to], miss[at[hit]])
            rest = rest[~hit]
        out += np.bincount(first[word] + np.minimum(place // PIECE, size[word] - 1), value, len(out))
    return out


def spread(ratio: np.ndarray, size: np.ndarray, same: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ratios and rows of the pieces of all words, from those of different words."""
    first, often = np.cumsum(size) - size, size[same]
    place = np.arange(int(often.sum())) - np.repeat(np.cumsum(often) - often, often)
    return ratio[np.repeat(first[same], often) + place], np.repeat(row, often)


def evidence(ratio: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
    """Per text and passage length: the largest difference of length-normalised log-likelihoods among its passages; last that of the whole text."""
    many = np.bincount(row, minlength=n)
    begin, full = np.cumsum(many) - many, np.flatnonzero(many)
    total = np.concatenate([[0.0], np.cumsum(ratio)])
    out = np.zeros((n, len(PASSAGES) + 1))
    out[full, -1] = (total[(begin + many)[full]] - total[begin[full]]) / many[full]
    for k, length in enumerate(PASSAGES):
        hop = max(1, length // 2)
        passages = 1 + np.maximum(0, -(-(many[full] - length) // hop))
        text = np.repeat(full, passages)
        first = np.cumsum(passages) - passages
        b = np.minimum(begin[text] + (np.arange(len(text)) - np.repeat(first, passages)) * hop + length, (begin + many)[text])
        a = np.maximum(b - length, begin[text])  # the last passage is as long as the others
        if len(full):
            out[full, k] = np.maximum.reduceat((total[b] - total[a]) / length, first)
    return out


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Weights, the last one the intercept, by Newton's method."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w, penalty = np.zeros(x.shape[1]), np.diag([*[0.1] * (x.shape[1] - 1), 1e-3])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty, x.T @ (p - y) + penalty @ w)
        w -= step / max(1.0, float(np.abs(step).max()))
    return w


def fit(raw: np.ndarray, off: np.ndarray, labels: np.ndarray, log_odds: float = 0.0) -> Model:
    """Models of both classes from labelled texts; one label alone gives a constant near it.

    ``log_odds`` corrects the base probability where the sample has more of one label than there is.
    """
    raw, n = lower(raw), len(labels)
    parts = []
    for i, j in steps(off):  # hashing needs many times the bytes it reads
        at = _words(raw[off[i] : off[j]], off[i : j + 1] - off[i])
        parts.append((at[0] + off[i], at[1] + off[i], at[2] + i, segment_hashes(raw[off[i] : off[j]], at[0], at[1])))
    none = np.zeros(0, np.int64)
    starts, ends, row, hashes = map(np.concatenate, zip(*parts)) if parts else (none, none, none, none)
    _, first, same = np.unique(hashes, return_index=True, return_inverse=True)
    starts, ends = starts[first], ends[first]
    size, fold = piece_counts(ends - starts), np.arange(n) % FOLDS
    counts = np.zeros((2 * FOLDS, len(first)), np.float32)
    once = np.unique(row * np.int64(max(1, len(first))) + same)  # a word counts once for a text
    np.add.at(counts, ((2 * fold + labels)[once // max(1, len(first))], once % max(1, len(first))), 1)
    keys, tally = count_runs(raw, starts, ends, counts.T)
    tally = tally.reshape(len(keys), FOLDS, 2)
    seen = np.zeros((n, len(PASSAGES) + 1))
    for k in range(FOLDS):
        own = fold[row] == k
        ratio = word_ratios(raw, starts, ends, grow(keys, tally.sum(axis=1) - tally[:, k]))
        seen[fold == k] = evidence(*spread(ratio, size, same[own], row[own]), n)[fold == k]
    unit = _logistic(seen, labels.astype(float))
    unit[-1] += log_odds
    return Model(*grow(keys, tally.sum(axis=1)), unit)


def train(docs: DataFrame, labels: DataFrame, modulus: int = 4, held: int = 2, rows: int = SAMPLE_ROWS) -> Model:
    model = fit(*labelled(docs, labels, "toxic", modulus, held, rows, SAMPLE_TEXT_BYTES))
    release()
    return model


def score_texts(model: Model, raw: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Probability of label 1 for each text."""
    out = []
    for i, j in steps(off, _BLOCK):
        part, own = lower(raw[off[i] : off[j]]), off[i : j + 1] - off[i]
        starts, ends, row = _words(part, own)
        _, first, same = np.unique(segment_hashes(part, starts, ends), return_index=True, return_inverse=True)
        starts, ends = starts[first], ends[first]
        x = evidence(*spread(word_ratios(part, starts, ends, model[:4]), piece_counts(ends - starts), same, row), j - i)
        out.append(1 / (1 + np.exp(-np.clip(x @ model.unit[:-1] + model.unit[-1], -30, 30))))
    return np.concatenate(out) if out else np.zeros(0)


def scores(docs: DataFrame, model: Model, modulus: int = 4, held: int = 2, cut_at: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every text."""
    return _with_scores(docs.select("doc_id", "text"), model, cut_at).select("doc_id", (remainder(F.col("doc_id"), modulus) == held).alias("held_out"), "score", "predicted")


def _with_scores(docs: DataFrame, model: Model, cut_at: float) -> DataFrame:
    """The rows with score and predicted; the tables of the model have at most a few MB, bounded by the sample."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            raw, off = buffers(batch.column("text"))
            p = score_texts(shared.value, raw, off)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(p), pa.array((p >= cut_at).astype(np.int32))], names=[*batch.schema.names, "score", "predicted"])
            release()

    schema = ", ".join(f"`{c}` {t}" for c, t in docs.dtypes)
    return docs.mapInArrow(run, f"{schema}, score double, predicted int")


def keep_ordinary(docs: DataFrame, model: Model, cut_at: float = 0.3) -> DataFrame:
    """The documents that aren't predicted toxic, with their columns."""
    columns = docs.columns
    free = [c if c == "text" else f"own_{k}" for k, c in enumerate(columns)]  # names that can't clash with the scores
    inner = docs.toDF(*free).withColumn("text", F.col("text").cast("string"))
    kept = _with_scores(inner, model, cut_at).where("predicted = 0")
    return kept.select(*[F.col(c).cast(t).alias(n) for c, n, (_, t) in zip(free, columns, docs.dtypes)])
