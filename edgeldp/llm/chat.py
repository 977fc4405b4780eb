"""Chat formatting with loss masks that are aligned by offsets.

A conversation is rendered as a whole, encoded once with the byte offset of
every token, and the sorted spans of its turns are laid over the token spans by
binary search.  Control strings become tokens of their own, so no token crosses
the edge of a turn.  Inside roles and texts every "<", backslashes, "|" gets
one more backslash, which undoes itself exactly and leaves no control string.

Turns are ordered by (turn, role, text), nulls first; null roles and texts are
empty; rows without conv_id form one conversation without id.  A conversation
is one output row and so must fit into one task; many conversations share it.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import ByteBPE, load

# The control strings of the template.
TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"
CONTROLS = (TURN, TEXT, END)

_OPEN, _SHUT = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")
_CONTROL = re.compile("|".join(map(re.escape, CONTROLS)).encode())
#: Rendered bytes that are encoded at once, about.
STEP = 4 << 20


def escape(text: str | None) -> str:
    return _OPEN.sub(lambda m: f"<\\{m[1]}|", text or "")


def unescape(text: str) -> str:
    return _SHUT.sub(lambda m: f"<{m[1]}|", text)


def render(turns: list[tuple[str | None, str | None]]) -> str:
    return "".join(f"{TURN}{escape(role)}{TEXT}{escape(text)}{END}" for role, text in turns)


def read_turns(formatted: str) -> list[tuple[str, str]]:
    """Roles and texts of a rendered conversation."""
    out = []
    for part in formatted.split(END)[:-1]:
        role, text = part.removeprefix(TURN).split(TEXT)
        out.append((unescape(role), unescape(text)))
    return out


def encode(rendered: list[bytes], bpe: ByteBPE) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids of each text and the byte offsets of its tokens (one more than ids); control strings have ids behind the ranks."""
    special = {c.encode(): len(bpe.pieces) + k for k, c in enumerate(CONTROLS)}
    cuts, segments = [], []
    for data in rendered:
        at, own = 0, []
        for m in _CONTROL.finditer(data):
            segments.append(data[at : m.start()])
            own.append(m[0])
            at = m.end()
        segments.append(data[at:])
        cuts.append(own)
    off = np.concatenate([[0], np.cumsum([len(s) for s in segments])]).astype(np.int64)
    coded = bpe.encode_flat(np.frombuffer(b"".join(segments), np.uint8), off)
    for own in cuts:
        ids, sizes = [], []
        for c in [*own, None]:
            got = next(coded).astype(np.int64)
            ids.append(got)
            sizes.append(bpe.lengths[got])
            if c is not None:
                ids.append([special[c]])
                sizes.append([len(c)])
        yield np.concatenate(ids).astype(np.int32), np.concatenate([[0], np.cumsum(np.concatenate(sizes))]).astype(np.int64)


def turn_spans(data: bytes) -> tuple[list[bytes], np.ndarray]:
    """Roles, and the sorted byte spans of the turns' texts."""
    roles, spans, at = [], [], 0
    for m in _CONTROL.finditer(data):
        if m[0] == TEXT.encode():
            roles.append(data[at : m.start()])
        elif m[0] == END.encode():
            spans.append((at, m.start()))
        at = m.end()
    return roles, np.array(spans, np.int64).reshape(-1, 2)


def loss_mask(data: bytes, offsets: np.ndarray, role: str = "assistant") -> np.ndarray:
    """Which tokens lie in texts of turns with this role."""
    roles, spans = turn_spans(data)
    own = spans[[unescape(r.decode()) == role for r in roles]]
    mask = np.zeros(len(offsets) - 1, bool)
    lo = np.searchsorted(offsets[:-1], own[:, 0])
    hi = np.searchsorted(offsets[:-1], own[:, 1])
    for a, b in zip(lo.tolist(), hi.tolist()):
        mask[a:b] = True
    return mask


def format_conversations(conversations: DataFrame, path: str, loss_role: str = "assistant") -> DataFrame:
    """conv_id, formatted text, ids, byte offsets of the tokens' starts, and the loss mask."""

    def finish(some: list[tuple[int | None, list]], bpe: ByteBPE) -> pa.RecordBatch:
        texts = [render(turns) for _, turns in some]
        raw = [t.encode() for t in texts]
        ids, starts, masks = [], [], []
        for data, (got, off) in zip(raw, encode(raw, bpe)):
            ids.append(got)
            starts.append(off[:-1].astype(np.int32))
            masks.append(loss_mask(data, off, loss_role).tolist())
        return pa.RecordBatch.from_arrays(
            [pa.array([c for c, _ in some], pa.int64()), pa.array(texts, pa.string()), pa.array(ids, pa.list_(pa.int32())), pa.array(starts, pa.list_(pa.int32())), pa.array(masks, pa.list_(pa.bool_()))],
            names=["conv_id", "formatted", "ids", "starts", "loss"],
        )

    def run(batches):
        bpe = load(path)
        done, now, size, began = [], None, 0, False
        for batch in batches:
            for conv, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "role", "text"))):
                if not began or conv != now[0]:
                    if size >= STEP:
                        yield finish(done, bpe)
                        done, size = [], 0
                    now, began = (conv, []), True
                    done.append(now)
                now[1].append((role, text))
                size += len(text or "") + 32
        if done:
            yield finish(done, bpe)

    rows = conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role").cast("string"), F.col("text").cast("string"))
    together = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return together.mapInArrow(run, "conv_id long, formatted string, ids array<int>, starts array<int>, loss array<boolean>")


def read_back(formatted: DataFrame, path: str) -> DataFrame:
    """Counts and digests of turns and of the text under the loss mask, from the formatted rows alone."""

    def run(batches):
        bpe = load(path)
        pieces = [*bpe.pieces, *(c.encode() for c in CONTROLS)]
        for batch in batches:
            rows = []
            for ids, loss in zip(batch.column("ids"), batch.column("loss")):
                ids, mask = ids.values.to_numpy(), np.asarray(loss.values.to_numpy(zero_copy_only=False), bool)
                whole = b"".join(map(pieces.__getitem__, ids.tolist())).decode()
                turns = read_turns(whole)
                edges = np.flatnonzero(np.diff(mask.astype(np.int8), prepend=0, append=0))
                masked = "".join(unescape(b"".join(map(pieces.__getitem__, ids[a:b].tolist())).decode()) for a, b in edges.reshape(-1, 2).tolist())
                digest = hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest()
                rows.append((len(turns), digest, len(masked), hashlib.sha256(masked.encode()).hexdigest(), len(whole)))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            cols = [pa.array(c, t) for c, t in zip(zip(*rows), kinds)] if rows else [pa.array([], t) for t in kinds]
            yield pa.RecordBatch.from_arrays([batch.column("conv_id"), *cols], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

    return formatted.select("conv_id", "ids", "loss").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
