import hashlib
import random
import zlib
from collections import Counter

import numpy as np

from mirrorgraph.llm import packing, warc


def test_archives_round_trip(spark):
    big = "é<p>" * 60
    rows = [(3, "http://a/3", big, "x"), (1, "http://a/1\r\nEvil: 1", big, "x"), (2, None, big, "x"), (4, "u", None, "x"), (5, "u", "", "x"), (6, "u", "short", "x"), (7, "u", "short", "x"), (8, "u", "WARC/1.1\r\n\r\n" * 20, "x"), (9, "u", "WARC/1.1\r\n\r\n" * 20, "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, digest string")
    got = {r["page_id"]: r for r in warc.archive_and_read(pages).collect()}
    assert len(got) == len(rows)
    for page, _, html, _ in rows:
        data = (html or "").encode()
        assert (got[page]["payload_bytes"], got[page]["payload_digest"]) == (len(data), hashlib.sha256(data).hexdigest())
    assert {p: (r["record_type"], r["refers_to"]) for p, r in got.items() if r["record_type"] == "revisit"} == {2: ("revisit", 1), 3: ("revisit", 1), 9: ("revisit", 8)}
    assert all(r["intact"] for r in got.values())


def test_archives_of_members_and_cut_ones():
    import gzip

    import pytest

    def record(n):
        return b"WARC/1.1\r\nX: %d\r\nContent-Length: %d\r\n\r\n" % (n, n) + b"y" * n + b"\r\n\r\n"

    whole = b"".join(gzip.compress(record(n)) for n in (0, 5, 700_000))
    assert [len(b) for _, b in warc.parse(warc.unzipped(whole, 100))] == [0, 5, 700_000]
    assert [len(b) for _, b in warc.parse(record(3) + record(4))] == [3, 4]
    for bad in (record(9)[:-1], record(9)[:-5], b"junk\r\n\r\n"):
        with pytest.raises(ValueError):
            list(warc.parse(bad))
    with pytest.raises(ValueError):
        list(warc.parse(warc.unzipped(whole[:-9])))


def test_revisits_of_missing_pages_and_long_payloads(spark):
    big = "z" * 3_000_000
    rows = [(None, "u", "q" * 150), (4, "u", "q" * 150), (None, "u", "r" * 150), (8, "u", big), (9, "u", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = warc.archive_and_read(pages).collect()
    assert sorted((str(r["page_id"]), r["payload_bytes"], r["record_type"], r["refers_to"]) for r in got) == sorted(
        [("None", 150, "revisit", 4), ("4", 150, "response", None), ("None", 150, "response", None), ("8", 3_000_000, "response", None), ("9", 3_000_000, "revisit", 8)]
    )


def test_repeated_rows_and_no_pages(spark):
    rows = [(1, "u", "y" * 200), (1, "u", "y" * 200), (2, "u", "y" * 200)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert sorted((r["page_id"], r["record_type"]) for r in warc.archive_and_read(pages).collect()) == [(1, "response"), (1, "response"), (2, "revisit")]
    assert warc.archive_and_read(pages.limit(0)).count() == 0


def reference():
    from mirrorgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_tokens_equal_the_reference_library():
    t, ref, rng = packing.Tokens(), reference(), random.Random(1)
    texts = ["", "a", "x<|endoftext|>y", "naïve  \n\n Ünïcode 漢字 🙂", "a" * 5000]
    texts += ["".join(chr(rng.choice([32, 10, 97, 98, 233, 0x4E00, 0x1F600, 39, 115])) for _ in range(200)) for _ in range(50)]
    for x in texts:
        assert t.ids(x).tolist() == [*ref.encode(x, add_special_tokens=False).ids, 0]


def test_pack_is_whole_and_tight(spark):
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choice(["ab", "the", "zq"]) + str(rng.randrange(99)) for _ in range(rng.randrange(900))), 1) for i in range(150)]
    rows += [(500, None, 1), (501, "", 1), (7, rows[7][1], 1), (None, "x", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, length int")
    got = packing.pack(docs).collect()
    ref = reference()
    want = []
    for doc, text, _ in rows:
        ids = np.array([*(ref.encode(text, add_special_tokens=False).ids if text else []), 0], "<u4")
        want += [(doc, at, len(ids[at : at + 1024]), zlib.crc32(ids[at : at + 1024].tobytes()), len(ids)) for at in range(0, len(ids), 1024)]
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(want, key=str)
    fill = {}
    for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == fill.get(r["sequence_id"], 0)
        fill[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(fill.values()) <= 1024
    assert sum(map(packing.padded, fill.values())) <= 1.02 * sum(fill.values())
    assert packing.pack(docs.limit(0)).count() == 0


def test_program_reaches_its_bound():
    rng = np.random.default_rng(0)
    lengths, counts = np.unique(rng.integers(300, 700, 3000), return_counts=True)
    patterns = packing.rounded(lengths, counts)
    held = np.zeros(1024, int)
    for p, n in patterns:
        assert sum(a * b for a, b in p.items()) <= 1024
        for a, b in p.items():
            held[a] += b * n
    assert (held[lengths] == counts).all()
    used = sum(n * packing.padded(sum(a * b for a, b in p.items())) for p, n in patterns)
    program = sum(packing.padded(int(sum(lengths[i] * b for i, b in p.items()))) * v for p, v in packing.solve(lengths, counts.astype(float)))
    assert used <= 1.02 * program


def test_patterns_are_priced_and_beat_no_worse_packing(monkeypatch):
    rng = np.random.default_rng(3)
    calls = []
    price = packing.best_fills
    monkeypatch.setattr(packing, "best_fills", lambda *a: calls.append(1) or price(*a))
    for low, high, n in ((1, 1024, 900), (300, 420, 4000), (500, 520, 100)):
        lengths, counts = np.unique(rng.integers(low, high, n), return_counts=True)
        calls.clear()
        patterns = packing.rounded(lengths, counts)
        used = sum(k * packing.padded(sum(a * b for a, b in p.items())) for p, k in patterns)
        plain = sum(k * packing.padded(sum(int(lengths[i]) * b for i, b in p)) for p, k in packing.best_fit(lengths, counts).items())
        assert calls and int(lengths @ counts) <= used <= plain
        held = Counter()
        for p, k in patterns:
            held.update({a: b * k for a, b in p.items()})
        assert held == dict(zip(lengths.tolist(), counts.tolist()))


def test_program_beats_best_fit_where_that_is_wasteful():
    lengths, counts = np.array([254, 257, 380, 390, 260]), np.array([300, 200, 150, 150, 40])
    used = lambda ps: sum(k * packing.padded(sum(a * b for a, b in p.items())) for p, k in ps)
    plain = [({int(lengths[i]): b for i, b in p}, k) for p, k in packing.best_fit(lengths, counts).items()]
    assert used(packing.rounded(lengths, counts)) < used(plain)


def test_pack_of_a_long_text(spark):
    docs = spark.createDataFrame([(1, "word " * 40_000), (2, "x")], "doc_id long, text string")
    got = packing.pack(docs).collect()
    assert sum(r["length"] for r in got if r["doc_id"] == 1) == got[0]["doc_tokens"] if got[0]["doc_id"] == 1 else True
    assert {(r["doc_id"], r["start"]) for r in got} >= {(1, 0), (1, 1024), (2, 0)}
