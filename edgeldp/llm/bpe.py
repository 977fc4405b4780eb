"""Byte-level BPE: vectorised splitting, cached pair merging, decoding by offsets.

A text becomes an array of symbol classes, one per code point, with one code
point of lookahead folded in.  The splitting pattern is an eight-state
automaton over these symbols.  Each symbol is a function from state to state;
functions compose associatively, so the state before every code point comes
from a blocked scan: compose inside blocks, scan the block totals, replay.  No
regular expression runs over the texts.  Slices are then merged pair by pair
with a bounded cache.

Null and empty texts give no ids.  Ids decode to the bytes of the text exactly.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import heapq
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrays import buffers, segment_hashes, steps

#: Slices that one worker keeps; when more have been met, the cache starts anew.
CACHE_WORDS = 200_000
#: Longer slices are merged one by one with a heap and are not kept.
LONG_SLICE = 48
#: Slices that are merged at once, and bytes of text in which equal slices are merged once.
MERGE_ROWS, BLOCK_BYTES = 10_000, 4 << 20

# What splits off an apostrophe at the start of a token.
SUFFIX_ONE = "stmd"
SUFFIX_TWO = ("re", "ve", "ll")

_NONE, _LET, _NUM, _OTH, _GAP, _PEND, _TWO, _ONE = range(8)
_S_LET, _S_NUM, _S_OTH, _S_AP1, _S_AP2, _S_GAP, _S_SPACE, _S_BREAK = range(8)
_SYMBOLS = 8
_NO_PAIR = 1 << 40


def _automaton() -> tuple[np.ndarray, np.ndarray]:
    """Next state and boundary flag by (state, symbol); symbols from 8 on are those of a text's first code point."""
    nxt, cut = np.zeros((8, 2 * _SYMBOLS), np.uint8), np.zeros((8, 2 * _SYMBOLS), bool)
    runs = {_S_LET: _LET, _S_NUM: _NUM, _S_OTH: _OTH}
    for state in range(8):
        for sym in range(2 * _SYMBOLS):
            now, base = (state, sym) if sym < _SYMBOLS else (_NONE, sym - _SYMBOLS)
            if now == _TWO:
                to, new = _ONE, False
            elif now == _ONE:
                to, new = _NONE, False
            elif base in runs:
                to, new = runs[base], now not in (runs[base], _PEND)
            elif base in (_S_AP1, _S_AP2):
                inside = now in (_OTH, _PEND)
                to, new = (_OTH, False) if inside else (_ONE if base == _S_AP1 else _TWO, True)
            elif base == _S_GAP:
                to, new = _GAP, now != _GAP
            else:
                to, new = (_PEND if base == _S_SPACE else _NONE), True
            nxt[state, sym], cut[state, sym] = to, new
    return nxt, cut


@functools.cache
def _monoid() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Function id of each symbol, the composition table (first, then), and each function's images."""
    nxt, _ = _automaton()
    ident = tuple(range(8))
    known = {ident: 0}
    gens = [tuple(int(x) for x in nxt[:, s]) for s in range(nxt.shape[1])]
    todo = [ident]
    while todo:
        f = todo.pop()
        for g in gens:
            h = tuple(g[x] for x in f)
            if h not in known:
                known[h] = len(known)
                todo.append(h)
    funcs = np.array(list(known), np.uint8)
    m = len(funcs)
    table = np.zeros((m, m), np.uint16)
    for i, f in enumerate(known):
        for j, g in enumerate(known):
            table[i, j] = known[tuple(g[x] for x in f)]
    return np.array([known[g] for g in gens], np.uint16), table.ravel(), funcs


def _scan_states(sym: np.ndarray) -> np.ndarray:
    """The state before each symbol, from state 0, by a blocked scan of composed functions."""
    n = len(sym)
    if n == 0:
        return np.zeros(0, np.uint8)
    nxt, _ = _automaton_cached()
    of, table, funcs = _monoid()
    m, width = len(funcs), nxt.shape[1]
    length = max(16, int(np.sqrt(n) / 4))
    rows = -(-n // length)
    grid = np.zeros(rows * length, np.uint8)
    grid[:n] = sym
    grid = np.ascontiguousarray(grid.reshape(rows, length).T)
    f = of[grid]
    total = f[0].astype(np.int64)
    for k in range(1, length):
        total = table[total * m + f[k]].astype(np.int64)
    begin = np.zeros(rows, np.int64)
    if rows > 4096:
        head = _scan_functions(total, m, table)
        begin[1:] = funcs[head[:-1], 0]
    else:
        state, images = 0, funcs[total]
        for r in range(rows - 1):
            state = images[r, state]
            begin[r + 1] = state
    out = np.empty((length, rows), np.uint8)
    flat = nxt.ravel()
    state = begin
    for k in range(length):
        out[k] = state
        state = flat[state * width + grid[k]].astype(np.int64)
    return out.T.ravel()[:n]


def _scan_functions(f: np.ndarray, m: int, table: np.ndarray) -> np.ndarray:
    """Inclusive prefix compositions by doubling."""
    out, step = f.copy(), 1
    while step < len(out):
        out[step:] = table[out[:-step] * m + out[step:]]
        step *= 2
    return out


@functools.cache
def _automaton_cached() -> tuple[np.ndarray, np.ndarray]:
    return _automaton()


@functools.cache
def _class_table() -> np.ndarray:
    """Symbol class of every code point: letters, numbers, white space, others, as the reference engine has them."""
    import tiktoken

    bytes_only = {bytes([b]): b for b in range(256)}
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    table = np.full(0x110000, _S_OTH, np.uint8)
    for sign, sym in ((r"\p{L}+", _S_LET), (r"\p{N}+", _S_NUM), (r"\s+", _S_GAP)):
        found = bytes(tiktoken.Encoding("class", pat_str=sign, mergeable_ranks=bytes_only, special_tokens={}).encode_ordinary(every))
        table[np.frombuffer(found.decode().encode("utf-32-le"), np.uint32)] = sym
    return table


def split(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Byte starts of all tokens of the texts in ``raw``, and how many tokens each text has."""
    if len(raw) == 0:
        return np.zeros(0, np.int64), np.zeros(len(off) - 1, np.int64)
    code = np.frombuffer(raw.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    at = np.flatnonzero((raw & 0xC0) != 0x80) if len(code) != len(raw) else np.arange(len(raw))
    n = len(code)
    sym = _class_table()[code]
    heads = np.searchsorted(at, off[:-1][off[:-1] < off[1:]])
    follows = np.zeros(n, bool)  # a code point of the same text that isn't white space follows
    follows[:-1] = sym[1:] != _S_GAP
    follows[heads[1:] - 1] = False
    gaps = np.flatnonzero((sym == _S_GAP) & follows)
    ticks = np.flatnonzero(code == 39)
    if len(ticks):
        last = np.zeros(n, bool)
        last[heads[1:] - 1] = True
        last[-1] = True
        ticks = ticks[~last[ticks]]
        a = code[ticks + 1]
        two = ~last[ticks + 1]
        b = np.where(two, code[np.minimum(ticks + 2, n - 1)], 0)
        one = np.isin(a, [ord(c) for c in SUFFIX_ONE])
        pair = np.zeros(len(ticks), bool)
        for x, y in SUFFIX_TWO:
            pair |= (a == ord(x)) & (b == ord(y))
        sym[ticks[one]] = _S_AP1
        sym[ticks[pair & two]] = _S_AP2
    sym[gaps] = np.where(code[gaps] == 32, _S_SPACE, _S_BREAK)
    sym[heads] += _SYMBOLS
    state = _scan_states(sym)
    _, cut = _automaton_cached()
    starts = np.flatnonzero(cut.ravel()[state.astype(np.int64) * cut.shape[1] + sym])
    byte_starts = at[starts]
    counts = np.diff(np.searchsorted(byte_starts, off))
    return byte_starts, counts


class ByteBPE:
    """Ranks of a byte-level BPE; ``encode_flat`` handles many texts in one buffer."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        size = max(ranks.values()) + 1
        self.pieces: list[bytes] = [b""] * size
        for piece, rank in ranks.items():
            self.pieces[rank] = piece
        self.lengths = np.array([len(p) for p in self.pieces], np.int64)
        self.of_byte = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        self.cache: dict[bytes, bytes] = {}
        self._index_pairs()

    def _index_pairs(self) -> None:
        """A table with open addressing from two neighbouring ids to the id of their join."""
        get = self.ranks.get
        pairs = [(a, b, r) for piece, r in self.ranks.items() for k in range(1, len(piece)) if (a := get(piece[:k])) is not None and (b := get(piece[k:])) is not None]
        left, right, joined = np.array(pairs, np.int64).reshape(-1, 3).T
        key = left << 32 | right
        self.bits = max(8, int(np.ceil(np.log2(8 * len(key) + 1))))
        size = 1 << self.bits
        self.keys, self.joined = np.full(size + 64, -1, np.int64), np.full(size + 64, _NO_PAIR, np.int64)
        slot, self.probes = self._slot(key), 0
        while len(key):
            free = self.keys[slot] < 0
            first = np.zeros(len(key), bool)
            first[np.unique(np.where(free, slot, -1), return_index=True)[1]] = True
            take = free & first
            self.keys[slot[take]], self.joined[slot[take]] = key[take], joined[take]
            key, joined, slot = key[~take], joined[~take], slot[~take] + 1
            self.probes += 1

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _join(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The id of each join, or _NO_PAIR."""
        key = left << 32 | right
        slot = self._slot(key)
        out = np.where(self.keys[slot] == key, self.joined[slot], _NO_PAIR)
        for k in range(1, self.probes):
            hit = self.keys[slot + k] == key
            out[hit] = self.joined[slot[hit] + k]
        return out

    def _merge_many(self, pieces: list[bytes], width: int) -> list[bytes]:
        """Ids of slices of at most ``width`` bytes: in each round every slice joins its pair of least rank."""
        sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
        ids = np.full((len(pieces), width), -1, np.int64)  # -1 pads and joins with nothing
        ids[np.arange(width) < sizes[:, None]] = self.of_byte[np.frombuffer(b"".join(pieces), np.uint8)]
        out: list[bytes] = [b""] * len(pieces)
        rows = np.arange(len(pieces))
        rank = self._join(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(len(pieces), width - 1)
        while True:
            best = rank.min(axis=1, initial=_NO_PAIR)
            done = best == _NO_PAIR
            if done.any():
                own = ids[done]
                full = own >= 0
                ends = (4 * np.cumsum(full.sum(axis=1))).tolist()
                data = own[full].astype("<u4").tobytes()
                for r, a, b in zip(rows[done].tolist(), [0, *ends], ends):
                    out[r] = data[a:b]
                ids, rank, rows, best = ids[~done], rank[~done], rows[~done], best[~done]
            if not len(rows):
                return out
            n, at = np.arange(len(rows)), rank.argmin(axis=1)
            width = ids.shape[1] - 1
            ids[n, at] = best
            col = np.arange(width)
            ids = np.take_along_axis(ids, col + (col > at[:, None]), 1)
            if width == 1:
                rank = np.zeros((len(rows), 0), np.int64)
                continue
            col = col[:-1]
            rank = np.take_along_axis(rank, col + (col >= at[:, None]), 1)
            has = at < width - 1
            rank[n[has], at[has]] = self._join(ids[n[has], at[has]], ids[n[has], at[has] + 1])
            has = at > 0
            rank[n[has], at[has] - 1] = self._join(ids[n[has], at[has] - 1], ids[n[has], at[has]])

    def _learn(self, pieces: list[bytes]) -> dict[bytes, bytes]:
        """Put the slices that aren't there yet into the cache; gives what is too long for it."""
        if len(self.cache) > CACHE_WORDS:
            self.cache.clear()
        cache, apart = self.cache, {}
        bands: dict[int, list[bytes]] = {}
        for piece in set(pieces).difference(cache):
            whole = self.ranks.get(piece)
            if whole is not None:
                cache[piece] = whole.to_bytes(4, "little")
            elif len(piece) > LONG_SLICE:
                apart[piece] = np.array(self._merge_long(piece), "<u4").tobytes()
            else:
                bands.setdefault(-(-len(piece) // 4) * 4, []).append(piece)
        for width, near in bands.items():
            for k in range(0, len(near), MERGE_ROWS):
                some = near[k : k + MERGE_ROWS]
                cache.update(zip(some, self._merge_many(some, width)))
        return apart

    def _merge_long(self, piece: bytes) -> list[int]:
        """Ids of one long slice: a heap of ranked neighbours and a linked list of parts."""
        n, get = len(piece), self.ranks.get
        ends, prev, nxt = list(range(1, n + 1)), list(range(-1, n - 1)), [*range(1, n), -1]
        alive = [True] * n
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            j = nxt[i] if alive[i] else -1
            if j < 0 or ends[j] != stop:
                continue
            ends[i], nxt[i], alive[j] = ends[j], nxt[j], False
            if nxt[j] >= 0:
                prev[nxt[j]] = i
            for a in (prev[i], i):
                b = nxt[a] if a >= 0 else -1
                if b >= 0 and (r := get(piece[a : ends[b]])) is not None:
                    heapq.heappush(heap, (r, a, ends[b]))
        out, i = [], 0
        while i >= 0:
            out.append(self.ranks[piece[i : ends[i]]])
            i = nxt[i]
        return out

    def encode_flat(self, raw: np.ndarray, off: np.ndarray) -> Iterator[np.ndarray]:
        """Each text's ids (unsigned, 32 bits), in order.

        Equal slices of a block are found by hash, so that each different one is looked up once.
        """
        for i, j in steps(off, BLOCK_BYTES):
            part, own = raw[off[i] : off[j]], off[i : j + 1] - off[i]
            starts, hashes, counts = [], [], []
            for k, m in steps(own):
                at, n = split(part[own[k] : own[m]], own[k : m + 1] - own[k])
                at = at + own[k]
                starts.append(at)
                hashes.append(segment_hashes(part, at, np.append(at[1:], own[m]) if len(at) else at))
                counts.append(n)
            start, counts = np.concatenate(starts), np.concatenate(counts)
            _, first, same = np.unique(np.concatenate(hashes), return_index=True, return_inverse=True)
            data = part.tobytes()
            stop = np.append(start[1:], len(data))[first].tolist() if len(start) else []
            pieces = [data[a:b] for a, b in zip(start[first].tolist(), stop)]
            apart = self._learn(pieces)
            coded = list(map((self.cache | apart if apart else self.cache).__getitem__, pieces))
            sizes = np.fromiter(map(len, coded), np.int64, len(coded)) // 4
            flat = np.frombuffer(b"".join(coded), "<u4")
            size = sizes[same]
            ends = np.concatenate([[0], np.cumsum(size)])
            ids = flat[np.repeat((np.cumsum(sizes) - sizes)[same] - ends[:-1], size) + np.arange(ends[-1])]
            bounds = ends[np.concatenate([[0], np.cumsum(counts)])].tolist()
            for a, b in zip(bounds, bounds[1:]):
                yield ids[a:b]

    def encode(self, text: str | None) -> np.ndarray:
        raw = np.frombuffer((text or "").encode(), np.uint8)
        return next(self.encode_flat(raw, np.array([0, len(raw)])))

    def offsets(self, ids: np.ndarray) -> np.ndarray:
        """Byte offsets (one more than there are ids) of the tokens in the decoded text."""
        return np.concatenate([[0], np.cumsum(self.lengths[ids])]).astype(np.int64)

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.pieces.__getitem__, np.asarray(ids).tolist()))


@functools.cache
def load(path: str) -> ByteBPE:
    """Ranks from a file of base64 pieces and ranks, or the vocabulary of a tokenizer's JSON file."""
    if path.endswith(".json"):
        with open(path, encoding="utf-8") as f:
            vocab = json.load(f)["model"]["vocab"]
        back = _printable_bytes()
        return ByteBPE({bytes(back[c] for c in piece): i for piece, i in vocab.items() if all(c in back for c in piece) and not piece.startswith("<|")})
    with open(path, "rb") as f:
        return ByteBPE({base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())})


def _printable_bytes() -> dict[str, int]:
    """The code point that stands for each byte in a byte-level vocabulary file: printable ones themselves, the rest from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, the ids (array<int>) and the byte offset of each token (array<int>)."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            raw, off = buffers(batch.column(1))
            ids = [x.astype(np.int32) for x in bpe.encode_flat(raw, off)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array([bpe.offsets(x)[:-1].astype(np.int32) for x in ids], pa.list_(pa.int32()))], names=["id", "ids", "starts"])

    kind = docs.select(id_col).schema[0].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col).cast("string")).mapInArrow(run, f"id {kind}, ids array<int>, starts array<int>")


def decode_documents(coded: DataFrame, path: str, id_col: str = "id", ids_col: str = "ids") -> DataFrame:
    """Per row: id and the decoded bytes; null ids give no bytes."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bpe.decode(x or []) for x in batch.column(1).to_pylist()], pa.binary())], names=["id", "data"])

    kind = coded.select(id_col).schema[0].dataType.simpleString()
    return coded.select(id_col, ids_col).mapInArrow(run, f"id {kind}, data binary")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """Encode every whole text and decode its ids: counts and digests of both.

    Rows with null or repeated doc_id stay rows of their own.
    """

    def run(batches):
        bpe = load(path)
        for batch in batches:
            raw, off = buffers(batch.column(1))
            n, coded, decoded = [], [], []
            for ids in bpe.encode_flat(raw, off):
                n.append(len(ids))
                coded.append(hashlib.sha256(ids.astype("<u4", copy=False).tobytes()).hexdigest())
                decoded.append(hashlib.sha256(bpe.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
