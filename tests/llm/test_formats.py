import base64
import hashlib
import random
import zlib

import numpy as np
from edgeldp import _tokenizer_assets as P
import pytest

from edgeldp.llm import bpe, chat, matroska, warc

RANKS = P.path("byte_bpe_multi_50k.tiktoken")


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def test_escape_is_reversible():
    rng = random.Random(1)
    for _ in range(2000):
        text = "".join(rng.choice(["<", "|", "\\", "turn", "end", ">", "x", "\n"]) for _ in range(rng.randrange(0, 12)))
        assert chat.unescape(chat.escape(text)) == text
        assert not any(c in chat.escape(text) for c in chat.CONTROLS)


def test_chat_read_back(spark):
    rows = [(1, 1, "assistant", "hi <|end|> \n\n'll", 9), (1, 0, "user", None, 9), (1, 2, "assistant", "second", 9), (2, 0, None, "", 9), (None, 0, "assistant", "x", 9), (None, 0, "assistant", "x", 9), (3, None, "us\ner", "<|turn|>", 9), (3, 1, "assistant", "", 9)]
    rows += [(7, i, "assistant" if i % 2 else "user", "long é " * 300, 9) for i in range(400)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, loss int")
    got = {r.conv_id: r for r in chat.read_back(chat.format_conversations(df, RANKS), RANKS).collect()}
    want = {}
    for r in sorted(rows, key=lambda r: (-1 if r[1] is None else r[1], r[2] or "", r[3] or "")):
        want.setdefault(r[0], []).append((r[2] or "", r[3] or ""))
    assert set(got) == set(want)
    for conv, turns in want.items():
        r, said = got[conv], "".join(t for role, t in turns if role == "assistant")
        assert (r.n_turns, r.turns_sha256) == (len(turns), sha("".join(f"{a}\n{b}\n" for a, b in turns)))
        assert (r.loss_chars, r.loss_sha256) == (len(said), sha(said))
        assert r.formatted_chars == len(chat.render(turns))
    assert chat.format_conversations(df.limit(0), RANKS).count() == 0


def test_mask_by_plain_overlap():
    own = bpe.load(RANKS)
    data = chat.render([("user", "a b c"), ("assistant", "yes  yes\n"), ("assistant", "<|x|>")]).encode()
    ((ids, off),) = chat.encode([data], own)
    _, spans = chat.turn_spans(data)
    for k, m in enumerate(chat.loss_mask(data, off)):
        assert m == any(a <= off[k] and off[k + 1] <= b for a, b in spans[1:].tolist())


def test_warc_round_trip(spark):
    rng = random.Random(3)
    htmls = ["<html>" + "".join(rng.choice("abc é\r\n") for _ in range(rng.randrange(0, 400))) for _ in range(30)] + ["", None, "WARC/1.1\r\n\r\n"]
    rows = [(i, f"http://h/{i}\n" if i % 3 else None, rng.choice(htmls), 5) for i in range(-20, 300)] + [(7, "u", "same", 5), (7, "u", "same", 5), (None, "v", "same", 5), (None, None, "lone", 5)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, size int")
    for least in (0, 5):
        got = warc.round_trip(df, least).collect()
        first = {}
        for i, _, h, _ in rows:
            first[h or ""] = min(first.get(h or "", 1 << 60), 1 << 60 if i is None else i)
        want, seen = [], set()
        for i, _, h, _ in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
            data = (h or "").encode()
            new = len(data) < least or (h or "") not in seen
            seen.add(h or "")
            want.append((i, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if new else "revisit", None if new else first[h or ""]))
        key = lambda r: tuple((x is None, x or 0) if not isinstance(x, str) else (False, x) for x in r)
        assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    assert warc.round_trip(df.limit(0)).count() == 0


def test_archive_leads_with_its_dictionary():
    records = [warc.record("response", warc.record_id(k, "u", 1), "u", b"x" * k, k, "D", None) for k in range(300)]
    data = warc.write_archive(records)
    assert data[:4] == warc.DICT_MAGIC.to_bytes(4, "little")
    back = list(warc.read_archive(data))
    assert [warc.page_of(h["warc-record-id"]) for h, _ in back] == list(range(300))
    assert [b.partition(b"\r\n\r\n")[2] for _, b in back] == [b"x" * k for k in range(300)]
    with pytest.raises(ValueError):
        list(warc.read_archive(b"\0" * 20))


def test_media_round_trip(spark):
    texts = ["", None, "a", "é" * 288, "é" * 289, "word " * 9000, "same", "same"]
    got = matroska.digests(spark.createDataFrame([(k if k else None, t, 1) for k, t in enumerate(texts)], "doc_id long, text string, media int")).collect()
    for r in got:
        data = (texts[r.doc_id or 0] or "").encode()
        full = data + b"\xff" * (-len(data) % 576 if data else 576)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(data), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-32:]))
    by = {r.doc_id: tuple(r)[1:] for r in got}
    assert by[6] == by[7] and len(got) == 8


@pytest.mark.parametrize("lacing", [matroska.XIPH, matroska.FIXED, matroska.EBML_LACING])
def test_every_lacing_reads_back(lacing):
    payload = np.random.default_rng(1).integers(0, 256, 576 * 333, dtype=np.uint8).tobytes()
    data = matroska.mux(payload, lacing)
    parsed = matroska.parse(data)
    assert b"".join(data[p.start : p.start + p.length] for p in parsed.packets) == payload
    assert [p.timestamp for p in parsed.packets] == [72 * k for k in range(333)]
    assert parsed.clusters == len(parsed.cues) == 3
    assert all(data[at : at + 4] == matroska._id(matroska.CLUSTER) for _, _, at in parsed.cues)
    assert parsed.tracks[1]["codec"] == "A_PCM/INT/LIT" and parsed.tracks[1]["bits"] == 8


def test_uneven_laces_and_unknown_sizes():
    frames = [b"a" * n for n in (700, 3, 255, 0, 510, 90)]
    for kind in (matroska.XIPH, matroska.EBML_LACING):
        body = matroska.lace(frames, kind)
        sizes, at = matroska._lace_sizes(body, 0, len(body), kind << 1)
        assert sizes == [len(f) for f in frames] and body[at : at + 700] == frames[0]
    cluster = matroska._id(matroska.CLUSTER) + b"\xff" + matroska.number(matroska.TIMESTAMP, 5) + matroska._block(1, 2, b"xy", 0)
    data = matroska._id(matroska.SEGMENT) + b"\x01" + b"\xff" * 7 + cluster + cluster
    assert [(p.timestamp, p.length) for p in matroska.parse(data).packets] == [(7, 2), (7, 2)]


def test_packet_table_of_broken_media(spark):
    good = bytearray(matroska.mux(matroska.pad(b"x" * 1000)))
    df = spark.createDataFrame([(1, good), (2, None), (3, bytearray(b"\x1a\x45")), (4, good[:200])], "id long, media binary")
    rows = matroska.packet_table(df, "id", "media").collect()
    assert [(r.packet, r.length) for r in rows if r.id == 1] == [(0, 576), (1, 576)]
    assert all(r.error for r in rows if r.id != 1) and {r.id for r in rows} == {1, 2, 3, 4}
