"""Language-model scores by deleted interpolation of n-grams.

P(w | h) starts from a uniform share and, order by order, mixes in the
maximum-likelihood estimate of the longer n-gram.  The weight of an estimate
depends on how often its context was seen (in powers of two) and is learned by
expectation-maximisation on held-out counts: each token of one part of the
training documents, with that token itself deleted from the counts.

Counts of all n-grams are as large as the corpus, so they are never broadcast.
Each input partition cuts its texts into chunks, which are kept compressed in
the shared folder.  A chunk asks for each of its different n-grams once, with
its own training count, as sorted hashes dealt to buckets by value; a bucket
adds up the training counts and answers every chunk in the same order; chunks
meet their answers again and score whole texts.  Texts themselves are shuffled
once.  A frequent word costs each chunk one number, so no key is hot.

A chunk sends to FAN buckets at most.  Where there are more, it sends to that
many ranges of buckets; packs of chunks regroup what came for a range into one
message for each bucket and pass the answers back, so that messages stay long
and their number grows with the input and not with its square.

Hashes of words travel whole, those of longer n-grams as 40 bits within their
bucket.  Words are runs of non-blank bytes with A-Z in lower case, then one end
token.  Null and empty texts are just the end token.  A null doc_id counts as
the empty text in the remainder; repeated rows count as often as they occur.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut
from .arrays import buffers, lower, mix, release, segment_hashes, words
from .samples import remainder

#: Longest n-gram.
ORDER = 2
#: Bytes of text in a chunk and of text for which there is one bucket, about; least number of buckets; buckets that a chunk writes to; chunks in a pack.
CHUNK_BYTES, BUCKET_BYTES, LEAST_BUCKETS, FAN, PACK = 6 << 20, 6 << 20, 16, 2048, 512
EM_ROUNDS = 40
#: Context-frequency buckets (powers of two) and steps of log2 in which the EM's counts are kept.
CONTEXTS, LEVELS = 48, 3.0

_END, _START = np.uint64(0x2545F4914F6CDD1D), np.uint64(0x9FB21C651E98DF25)
_ODD = np.uint64(0xD6E8FEB86659FD93)
_HALF = np.uint64(32)


class Tokens:
    """The n-grams of some texts, order by order: different hashes, sorted, and each token's place among them."""

    def __init__(self, raw: np.ndarray, off: np.ndarray, order: int):
        raw = lower(raw)
        starts, ends, row = words(raw, off)
        docs = len(off) - 1
        self.sizes = np.bincount(row, minlength=docs) + 1
        last = np.cumsum(self.sizes) - 1
        h = np.full(int(self.sizes.sum()), _END, np.uint64)
        inner = np.ones(len(h), bool)
        inner[last] = False
        h[inner] = segment_hashes(raw, starts, ends)
        self.first = np.concatenate([[0], last[:-1] + 1]) if docs else last
        gram, self.keys, self.at = h, [], []
        for k in range(order):
            if k:
                gram = mix(self.before(gram, _START) * _ODD + h)
            keys, at = np.unique(gram, return_inverse=True)
            self.keys.append(keys)
            self.at.append(at.astype(np.int32))

    def before(self, values: np.ndarray, start) -> np.ndarray:
        """Each token's value of the token before it in its text."""
        out = np.empty_like(values)
        out[1:] = values[:-1]
        out[self.first] = start
        return out


def squeeze(values: np.ndarray) -> bytes:
    """Integers below 2^64, byte plane by byte plane."""
    planes = max(1, (int(values.max(initial=0)).bit_length() + 7) // 8)
    flat = values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :planes].T.tobytes()
    return bytes([planes]) + zstandard.ZstdCompressor(level=1).compress(flat)


def unsqueeze(data: bytes) -> np.ndarray:
    planes = data[0]
    flat = np.frombuffer(zstandard.ZstdDecompressor().decompress(data[1:]), np.uint8).reshape(planes, -1)
    out = np.zeros((flat.shape[1], 8), np.uint8)
    out[:, :planes] = flat.T
    return out.view("<u8").ravel()


def _bucket(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Buckets in the order of the keys."""
    return (((keys >> _HALF) * np.uint64(buckets)) >> _HALF).astype(np.int64)


def _inside(keys: np.ndarray, bucket: np.ndarray, buckets: int, kind: int) -> np.ndarray:
    """Places of the keys in their buckets: whole for words, else of about 40 bits."""
    low = -(-(bucket << 32) // buckets)
    place = keys - (low.astype(np.uint64) << _HALF)
    return place >> np.uint64(max(0, 24 - int(np.log2(buckets)))) if kind else place


def _steps_of(place: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Differences within runs of the given sizes."""
    out = place.copy()
    out[1:] -= place[:-1]
    first = (np.cumsum(sizes) - sizes)[sizes > 0]
    out[first] = place[first]
    return out


def _places_of(steps: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    total = np.cumsum(steps, dtype=np.uint64)
    full = sizes > 0
    first = (np.cumsum(sizes) - sizes)[full]
    return total - np.repeat(total[first] - steps[first], sizes[full])


def chunks(docs: DataFrame, modulus: int, held: int, tune: int, limit: int) -> DataFrame:
    """chunk, texts (training ones), bytes, data: the documents in compressed chunks; those of remainder ``tune`` apart, in chunks of odd number."""

    def run(batches):
        task, made = TaskContext.get().partitionId(), 0
        open_: dict[bool, list] = {False: [], True: []}
        size = {False: 0, True: 0}

        def close(kind: bool) -> pa.RecordBatch:
            nonlocal made
            table = pa.Table.from_batches(open_[kind])
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=3))) as w:
                w.write_table(table.combine_chunks())
            texts = int((table.column("rem").to_numpy() != held).sum())
            row = [[(task << 32) + 2 * made + kind], [texts], [size[kind]], [sink.getvalue().to_pybytes()]]
            open_[kind], size[kind] = [], 0
            made += 1
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(row, (pa.int64(), pa.int64(), pa.int64(), pa.binary()))], names=["chunk", "texts", "bytes", "data"])

        for batch in batches:
            batch = batch.set_column(1, "text", batch.column("text").cast(pa.large_string()))
            apart = batch.column("rem").to_numpy() == tune
            for kind in (False, True):
                part = batch.filter(pa.array(apart == kind))
                _, off = buffers(part.column("text"))
                i = 0
                while i < part.num_rows:
                    j = max(i + 1, int(np.searchsorted(off, off[i] + limit - size[kind], "right")) - 1)
                    open_[kind].append(part.slice(i, j - i))
                    size[kind] += int(off[j] - off[i])
                    i = j
                    if size[kind] >= limit or i < part.num_rows:
                        yield close(kind)
        for kind in (False, True):
            if open_[kind]:
                yield close(kind)
        release()

    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("rem", remainder(F.col("doc_id"), modulus).cast("int"))
    return rows.mapInArrow(run, "chunk long, texts long, bytes long, data binary")


def _open(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(data).read_all()


_MESSAGE = "kind int, bucket long, pack long, chunks binary, sizes binary, keys binary, counts binary"


def _message_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int64(), pa.int64(), *[pa.binary()] * 4]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=[c.split()[0] for c in _MESSAGE.split(", ")])


def _ask(order: int, held: int, buckets: int, wide: int):
    """One message for each range of ``wide`` buckets; it lists the number of keys of each bucket in it."""

    def run(batches):
        for batch in batches:
            for chunk, data in zip(batch.column("chunk").to_pylist(), batch.column("data").to_pylist()):
                table = _open(data)
                own = Tokens(*buffers(table.column("text")), order)
                training = np.repeat(table.column("rem").to_numpy() != held, own.sizes)
                rows = []
                for kind in range(order):
                    keys = own.keys[kind]
                    n = np.bincount(own.at[kind], training, len(keys)).astype(np.uint64)
                    b = _bucket(keys, buckets)
                    steps = _inside(keys, b, buckets, kind)
                    for r in np.unique(b // wide).tolist():
                        x, y = np.searchsorted(b, [r * wide, (r + 1) * wide])
                        sizes = np.bincount(b[x:y] - r * wide, minlength=wide)
                        rows.append((kind, r, chunk, np.array([chunk], "<i8").tobytes(), sizes.astype("<u4").tobytes(), squeeze(_steps_of(steps[x:y], sizes)), squeeze(n[x:y])))
                yield _message_batch(rows)
                del table, own, training, rows
            release()

    return run


def _regroup(wide: int):
    """From a pack's messages for a range of buckets: one message for each bucket."""

    def run(table: pa.Table) -> pa.Table:
        kind, r, pack = (table.column(c)[0].as_py() for c in ("kind", "bucket", "pack"))
        ids = np.concatenate([np.frombuffer(c, "<i8") for c in table.column("chunks").to_pylist()])
        order = np.argsort(ids, kind="stable")
        sizes = np.stack([np.frombuffer(s, "<u4").astype(np.int64) for s in table.column("sizes").to_pylist()])[order]
        keys = [unsqueeze(table.column("keys")[int(k)].as_py()) for k in order]
        counts = [unsqueeze(table.column("counts")[int(k)].as_py()) for k in order]
        ends = np.cumsum(sizes, axis=1)
        rows = []
        for b in range(wide):
            if not sizes[:, b].any():
                continue
            parts = [slice(int(e - s), int(e)) for s, e in zip(sizes[:, b], ends[:, b])]
            rows.append((kind, r * wide + b, pack, ids[order].tobytes(), sizes[:, b].astype("<u4").tobytes(), squeeze(np.concatenate([k[p] for k, p in zip(keys, parts)])), squeeze(np.concatenate([c[p] for c, p in zip(counts, parts)]))))
        return pa.Table.from_batches([_message_batch(rows)])

    return run


_ANSWER = "kind int, bucket long, pack long, chunks binary, sizes binary, counts binary, tokens long, different long"


def _answer(table: pa.Table) -> pa.Table:
    kind = table.column("kind")[0].as_py()
    sizes = [np.frombuffer(s, "<u4").astype(np.int64) for s in table.column("sizes").to_pylist()]
    asked = np.concatenate([_places_of(unsqueeze(k), s) for k, s in zip(table.column("keys").to_pylist(), sizes)])
    counts = np.concatenate([unsqueeze(c) for c in table.column("counts").to_pylist()])
    _, at = np.unique(asked, return_inverse=True)
    total = np.bincount(at, counts)
    each = total[at].astype(np.uint64)
    cuts = np.concatenate([[0], np.cumsum([int(s.sum()) for s in sizes])]).tolist()
    blobs = [squeeze(each[a:b]) for a, b in zip(cuts, cuts[1:])]
    rest = [0] * (len(sizes) - 1)
    whole, different = ([int(x) if kind == 0 else 0, *rest] for x in (total.sum(), (total > 0).sum()))
    return pa.Table.from_arrays([*(table.column(c) for c in ("kind", "bucket", "pack", "chunks", "sizes")), pa.array(blobs, pa.binary()), pa.array(whole, pa.int64()), pa.array(different, pa.int64())], names=[c.split()[0] for c in _ANSWER.split(", ")])


def _pass_back(table: pa.Table) -> pa.Table:
    """From answers of the buckets of a range to a pack: one answer for each of its chunks."""
    order = np.argsort(table.column("bucket").to_numpy(), kind="stable")
    parts: dict[int, list] = {}
    for k in order.tolist():
        counts, a = unsqueeze(table.column("counts")[k].as_py()), 0
        for chunk, n in zip(np.frombuffer(table.column("chunks")[k].as_py(), "<i8").tolist(), np.frombuffer(table.column("sizes")[k].as_py(), "<u4").tolist()):
            parts.setdefault(chunk, []).append(counts[a : a + n])
            a += n
    n = len(parts)
    kind, at = table.column("kind")[0].as_py(), table.column("range")[0].as_py()
    return pa.Table.from_arrays([pa.array(list(parts), pa.int64()), pa.array([kind] * n, pa.int32()), pa.array([at] * n, pa.int64()), pa.array([squeeze(np.concatenate(p)) for p in parts.values()], pa.binary())], names=["chunk", "kind", "bucket", "counts"])


class Counted:
    """Training counts of a chunk's n-grams and their contexts, order by order."""

    def __init__(self, table: pa.Table, answers: pa.Table, order: int, tokens: int, texts: int):
        self.tokens = Tokens(*buffers(table.column("text")), order)
        self.seen, self.context = [], []
        for kind in range(order):
            rows = sorted((b, c) for k, b, c in zip(*(answers.column(x).to_pylist() for x in ("kind", "bucket", "counts"))) if k == kind)
            found = np.concatenate([unsqueeze(c) for _, c in rows]).astype(np.int64)
            self.context.append(self.tokens.before(self.seen[-1], texts) if kind else np.full(len(self.tokens.at[0]), tokens, np.int64))
            self.seen.append(found[self.tokens.at[kind]])

    def delete_self(self) -> None:
        """Take each token itself out of the counts that it is judged by."""
        self.seen = [s - 1 for s in self.seen]
        self.context = [np.maximum(c - 1, 0) for c in self.context]

    def estimate(self, kind: int) -> np.ndarray:
        c = self.context[kind]
        return np.where(c > 0, self.seen[kind] / np.maximum(c, 1), 0.0)


def context_bucket(context: np.ndarray) -> np.ndarray:
    """0 for contexts that were never seen, else one more than the log2 of their count."""
    return np.where(context > 0, np.minimum(1 + np.log2(np.maximum(context, 1)).astype(np.int64), CONTEXTS - 1), 0)


def levels(p: np.ndarray) -> np.ndarray:
    """Rounded logarithms; 1 stands for zero."""
    return np.where(p > 0, np.round(LEVELS * np.log2(np.maximum(p, 1e-30))).astype(np.int64), 1)


def level_values(q: np.ndarray) -> np.ndarray:
    return np.where(q == 1, 0.0, 2.0 ** (np.minimum(q, 0) / LEVELS))


def interpolate(counted: Counted, weights: list[np.ndarray], different: int) -> np.ndarray:
    """Each token's probability by the orders that have weights."""
    p = np.full(len(counted.seen[0]), 1 / (different + 1))
    for kind, w in enumerate(weights):
        own = w[context_bucket(counted.context[kind])]
        p = own * counted.estimate(kind) + (1 - own) * p
    return p


def learn(bucket: np.ndarray, longer: np.ndarray, shorter: np.ndarray, n: np.ndarray, rounds: int = EM_ROUNDS) -> np.ndarray:
    """Weight of the longer estimate for each context bucket, by EM; buckets without counts get that of all together."""

    def best(rows: np.ndarray, start: float) -> float:
        w = start
        for _ in range(rounds):
            part = w * longer[rows]
            w = ((part / (part + (1 - w) * shorter[rows]) * n[rows]).sum() + start) / (n[rows].sum() + 1)
        return w

    common = best(np.flatnonzero(bucket > 0), 0.5)
    out = np.full(CONTEXTS, common)
    for k in np.unique(bucket).tolist():
        out[k] = best(np.flatnonzero(bucket == k), common)
    out[0] = 0.0
    return out


_CELL = ["context", "longer", "shorter", "n"]


def _observe(kind: int, order: int, tokens: int, texts: int, different: int, weights: list[np.ndarray]):
    """Counts of (context bucket, estimate, estimate of the order below), each token deleted from its counts.

    For pairs the order below is the plain estimate of words, from which the weight of that order is learned too.
    """

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        parts = [Counted(_open(d), right, order, tokens, texts) for d in left.column("data").to_pylist()]
        for c in parts:
            c.delete_self()
        cells = [np.stack([context_bucket(c.context[kind]), levels(c.estimate(kind)), levels(interpolate(c, weights, different) if kind > 1 else c.estimate(0))]) for c in parts]
        found, n = np.unique(np.concatenate(cells, axis=1), axis=1, return_counts=True)
        release()
        return pa.Table.from_arrays([*(pa.array(c) for c in found), pa.array(n)], names=_CELL)

    return run


def _judge(order: int, held: int, tokens: int, texts: int, different: int, weights: list[np.ndarray]):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        table = _open(left.column("data")[0].as_py())
        own = Counted(table, right, order, tokens, texts)
        add = lambda x: np.add.reduceat(x, own.tokens.first) if len(own.tokens.first) else x
        flags, word = table.column("rem").to_numpy() == held, own.seen[0]
        p = interpolate(own, weights, different)
        base = np.log10((word + 1) / (tokens + different + 1))
        cols = [table.column("doc_id"), pa.array(flags), pa.array(own.tokens.sizes.astype(np.int64)), pa.array(add((word > 0).astype(np.int64))), pa.array(np.full(len(flags), tokens, np.int64)), pa.array(add(base)), pa.array(add(np.log10(p)))]
        release()
        return pa.Table.from_arrays(cols, names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return run


def scores(docs: DataFrame, modulus: int = 7, held: int = 2, tune: int = 3, order: int = ORDER, fan: int = FAN, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every text.

    Documents of remainder ``held`` give no counts; those of remainder ``tune``
    give the deleted tokens from which the weights are learned.
    """
    if order < 2:
        raise ValueError("interpolation needs pairs of words at least")
    made = cut(chunks(docs, modulus, held, tune, chunk_bytes))
    size, texts, many = (int(x or 0) for x in made.agg(F.sum("bytes"), F.sum("texts"), F.count(F.lit(1))).first())
    buckets = max(LEAST_BUCKETS, -(-size // BUCKET_BYTES))
    wide = -(-buckets // fan)
    asked = made.select("chunk", "data").mapInArrow(_ask(order, held, buckets, wide), _MESSAGE)
    if wide > 1:
        asked = asked.withColumn("pack", F.pmod(F.xxhash64("pack"), F.lit(-(-many // PACK)))).groupBy("pack", "kind", "bucket").applyInArrow(_regroup(wide), _MESSAGE)
    answers = cut(asked.groupBy("kind", "bucket").applyInArrow(_answer, _ANSWER))
    tokens, different = (int(x or 0) for x in answers.agg(F.sum("tokens"), F.sum("different")).first())
    if wide > 1:
        back = answers.withColumn("range", F.floor(F.col("bucket") / wide)).groupBy("pack", "kind", "range").applyInArrow(_pass_back, "chunk long, kind int, bucket long, counts binary")
    else:
        back = answers.select(F.col("pack").alias("chunk"), "kind", "bucket", "counts")  # each chunk is a pack of its own
    weights: list[np.ndarray] = []
    odd = F.col("chunk") % 2 == 1
    tuned = made.where(odd).select("chunk", "data").groupBy("chunk").cogroup(back.where(odd).groupBy("chunk"))
    for kind in range(1, order):
        seen = tuned.applyInArrow(_observe(kind, order, tokens, texts, different, weights), "context long, longer long, shorter long, n long").groupBy(*_CELL[:3]).agg(F.sum("n").alias("n"))
        cells = np.array([tuple(r) for r in seen.collect()], np.int64).reshape(-1, 4)  # a fixed grid, however long the texts
        below, n = level_values(cells[:, 2]), cells[:, 3].astype(float)
        if kind == 1:
            flat = learn(np.ones(len(n), np.int64), below, np.full(len(n), 1 / (different + 1)), n)[1]
            weights.append(np.full(CONTEXTS, flat))
            below = flat * below + (1 - flat) / (different + 1)
        weights.append(learn(cells[:, 0], level_values(cells[:, 1]), below, n))
    return made.select("chunk", "data").groupBy("chunk").cogroup(back.groupBy("chunk")).applyInArrow(_judge(order, held, tokens, texts, different, weights), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
