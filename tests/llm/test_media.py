import hashlib
import struct
import zlib

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from fusekit.llm import flac, media


class Bits:
    def __init__(self, data, at):
        self.data, self.at = data, at * 8

    def take(self, n):
        v = 0
        for _ in range(n):
            v = v << 1 | self.data[self.at >> 3] >> (7 - (self.at & 7)) & 1
            self.at += 1
        return v

    def signed(self, n):
        v = self.take(n)
        return v - (1 << n) if n and v >> (n - 1) else v

    def unary(self):
        n = 0
        while not self.take(1):
            n += 1
        return n


def slow_decode(m):
    """Bit by bit, from the published format alone."""
    assert m[:4] == b"fLaC"
    at, final = 4, False
    while not final:
        final, kind, size = m[at] >> 7, m[at] & 127, int.from_bytes(m[at + 1 : at + 4], "big")
        if kind == 0:
            total = int.from_bytes(m[at + 14 : at + 22], "big") & ((1 << 36) - 1)
        at += 4 + size
    out = []
    while len(out) < total:
        b = Bits(m, at)
        assert b.take(16) == 0xFFF8
        code, rate = b.take(4), b.take(4)
        assert (rate, b.take(4), b.take(3), b.take(1)) == (4, 0, 1, 0)
        lead = b.take(8)
        while lead >= 0xC0 and (lead := (lead << 1) & 0xFF) >= 0x80:
            b.take(8)
        n = {6: lambda: b.take(8) + 1, 7: lambda: b.take(16) + 1}.get(code, lambda: 256 << (code - 8))()
        b.take(8)
        assert b.take(1) == 0
        kind = b.take(6)
        assert b.take(1) == 0
        if kind == 0:
            x = [b.signed(8)] * n
        elif kind == 1:
            x = [b.signed(8) for _ in range(n)]
        else:
            order = kind - 8 if kind < 32 else kind - 31
            x = [b.signed(8) for _ in range(order)]
            if kind >= 32:
                w, shift = b.take(4) + 1, b.signed(5)
                coef = [b.signed(w) for _ in range(order)]
            else:
                coef, shift = [[], [1], [2, -1], [3, -3, 1], [4, -6, 4, -1]][order], 0
            assert b.take(2) == 0
            parts = 1 << b.take(4)
            for p in range(parts):
                k = b.take(4)
                for _ in range(n // parts - (order if p == 0 else 0)):
                    z = b.unary() << k | b.take(k)
                    x.append((z >> 1 ^ -(z & 1)) + (sum(c * x[-1 - j] for j, c in enumerate(coef)) >> shift))
        out += x
        b.at += -b.at % 8
        at = b.at // 8 + 2
    return bytes(v + 128 for v in out)


TEXTS = [b"plain words and more words, " * 200, b"\0" * 3000, bytes(range(256)) * 9, b"ab" * 999, b"x" * 64, b"\0\xff" * 900, b"a" * 1024 * 3 + b"b"]


def padded(b):
    return b + b"\0" * (-len(b) % 64 or (0 if b else 64))


def test_against_slow_decoder():
    data = [padded(t) for t in TEXTS]
    streams = flac.encode_many(data)
    assert flac.decode_many(streams) == data == [slow_decode(m) for m in streams]
    assert len(streams[0]) < len(data[0])
    assert flac.read_range(streams[0], 1000, 3000) == data[0][1000:4000]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.binary(max_size=3000), min_size=1, max_size=4))
def test_round_trip(raw):
    data = [padded(t) for t in raw]
    assert flac.decode_many(flac.encode_many(data)) == data


def test_without_seek_table_and_damage():
    data = padded(b"some words here " * 500)
    m = flac.encode_many([data])[0]
    size = int.from_bytes(m[43:46], "big")
    bare = m[:4] + b"\x80" + m[5:42] + m[46 + size :]
    assert flac.decode_many([bare]) == [data]
    for at in (len(m) - 20, 46 + size + 1, 46 + size + 30):
        bad = bytearray(m)
        bad[at] ^= 4
        with pytest.raises(flac.FlacError):
            flac.decode_many([bytes(bad)])


def test_operator(spark, sf_dir, tmp_path):
    rows = [(1, None, 5), (2, "", 5), (3, "é" * 40, None), (4, "word " * 30000, 1), (5, "a", 1), (6, "a", 2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, media int")
    stored = media.store(docs)
    assert stored.columns == ["doc_id", "text", "n_bytes", "media"]
    blocks = media.write_pcm_blocks(stored, str(tmp_path / "pcm"), block=4096)
    got = {r.doc_id: r for r in media.describe(blocks).collect()}
    for i, text, _ in rows:
        raw = padded((text or "").encode())
        assert got[i].n_bytes == len((text or "").encode()) and got[i].payload_bytes == len(raw)
        assert got[i].payload_sha256 == hashlib.sha256(raw).hexdigest() and got[i].tail_crc32 == zlib.crc32(raw[-64:])
    assert got[5][1:] == got[6][1:]
    assert media.describe(media.pcm_blocks(media.store(docs.limit(0)))).count() == 0
    long = [(b.first_sample, b.n_samples) for r in blocks.filter("doc_id = 4").collect() for b in r.blocks]
    assert long == [(a, min(4096, 150016 - a)) for a in range(0, 150016, 4096)]
    assert media.seek(spark, str(tmp_path / "pcm"), 4, 5000, 2500) == ("word " * 30000).encode()[5000:7500]
    whole = media.op2_flac(spark, sf_dir)
    n = spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    assert whole.count() == n
