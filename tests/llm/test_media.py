import gzip
import io
import random
import time
import zipfile

import pytest

from countlens.llm import media

STARTS = [f[0] for f in media.FORMATS]


@pytest.mark.parametrize("unit", [
    b"%PDF-1.0", b"%PDF-1.0 startxref ", b"PK\x03\x04" + b"\0" * 26, b"\x1f\x8b\x08\x08\0\0\0\0\0\0", b"\x1f\x8b\x08\0\0\0\0\0\0\0", b"\xff\xd8\xff", b"\xff\xd8\xff\xda\0\x02", b"\xff\xd8\xff\xe0\0\x02",
    b"GIF89a\0\0\0\0\0\0\0\x21\xff\x01\0", b"GIF89a" + b"\x21" * 7, b"RIFF\xff\xff\0\0WAVE", b"RIFF\0\0\x08\0WAVEdata\0\0\0\0", b"\x89PNG\r\n\x1a\n\0\0\0\rIHDR", b"OggS\0" + b"\0" * 22, b"fLaC\0\0\0\x22", b"BM",
])
def test_a_megabyte_of_false_starts_takes_seconds(unit):
    began = time.time()
    media.spans(unit * ((1 << 20) // len(unit)))
    assert time.time() - began < 20


def test_shared_walks_change_nothing():
    """Every place is judged as it would be in a blob of which nothing is known."""
    z = io.BytesIO()
    with zipfile.ZipFile(z, "w") as f:
        f.writestr("a", "b" * 50)
    gif = b"GIF89a" + b"\x01\0\x01\0\0\0\0" + b"\x2c" + b"\0" * 4 + b"\x01\0\x01\0\0" + b"\x02\x02\x44\x01\0\x3b"
    ogg = (b"OggS\0" + b"\0" * 21 + b"\x01\x03abc") * 3
    jpeg = b"\xff\xd8\xff\xe0\0\x04ab\xff\xda\0\x02data\xff\0more\xff\xd9"
    pdf = b"%PDF-1.4 body startxref 9 %%EOF"
    parts = [z.getvalue(), gif, ogg, jpeg, pdf, media.to_wav(b"abcde"), gzip.compress(b"some text" * 9), *STARTS, b"\0", b"noise", b"\xff\xd9", b"%%EOF"]
    r = random.Random(5)
    for _ in range(200):
        raw = b"".join(r.choice(parts) for _ in range(r.randint(1, 12)))
        alone = []
        for n, (magic, _, judge) in enumerate(media.FORMATS):
            at = raw.find(magic)
            while at >= 0:
                if size := judge(media.Blob(raw), at):
                    alone.append((at, size))
                at = raw.find(magic, at + 1)
        assert sorted(alone) == [s[:2] for s in media.spans(raw)]
    for good in (z.getvalue(), gif, ogg, jpeg, pdf, media.to_wav(b"abcde"), gzip.compress(b"x")):
        assert (0, len(good)) in [s[:2] for s in media.spans(good)]


def test_odd_rows(spark, odd_docs):
    rows = media.stored_texts(odd_docs).collect()
    assert len(rows) == 8 and sum(r["doc_id"] is None for r in rows) == 1
    assert media.stored_texts(odd_docs.where("false")).count() == 0
    assert len({(r["payload_sha256"], r["feature"]) for r in rows if r["doc_id"] == 1}) == 1
