import hashlib
import random

import numpy as np
import pytest

from mirrorgraph.llm import suffixdedup as S


def brute(docs):
    """docs: (doc_id, text) in order of precedence, distinct doc_ids."""
    seen, out = set(), {}
    for doc, text in docs:
        data = (text or "").encode()
        gone = np.zeros(len(data), bool)
        for i in range(len(data) - S.LENGTH + 1):
            w = data[i : i + S.LENGTH]
            if w in seen:
                gone[i : i + S.LENGTH] = True
            seen.add(w)
        runs = int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum())
        kept = bytes(np.frombuffer(data, np.uint8)[~gone])
        out[doc] = (len(data), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest())
    return out


def corpus(seed):
    rng = random.Random(seed)
    text = lambda n: "".join(rng.choice("abcdé \n") for _ in range(n))
    passages = [text(rng.randint(90, 260)) for _ in range(6)]
    docs = []
    for i in range(60):
        t = text(rng.randint(0, 300))
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(passages)
            t += p[rng.randint(0, 40) :] + text(rng.randint(0, 120))
        docs.append((i, t))
    docs += [(60, None), (61, ""), (62, "x" * 99), (63, "x" * 100), (64, "y" * 1000), (65, "ab" * 300), (66, docs[3][1]), (67, docs[3][1])]
    return docs


@pytest.mark.parametrize("seed,small", [(1, False), (2, True)])
def test_equals_brute_force(spark, seed, small, monkeypatch):
    docs = corpus(seed)
    want = brute(docs)
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7 if small else 10000)
    try:
        got = {r[0]: tuple(r[1:5]) for r in S.remove_repeats(df).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == want and sum(r[1] for r in want.values()) > 3000


def test_chunks_keep_what_is_open(monkeypatch):
    monkeypatch.setattr(S, "CHUNK_FRAGMENTS", 3)
    import pyarrow as pa

    rng = random.Random(3)
    body = bytes(rng.choice(b"abc") for _ in range(100))
    rows = [(7, 3, d, d, 50 << 8 | 40, body if d % 2 else body[:99] + b"z") for d in range(40)]
    out = [r for b in S._meet(iter([S._rows(rows)])) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
    assert sorted(r[2] for r in out) == list(range(2, 40)) and pa


def test_long_text_in_chunks(monkeypatch):
    rng = random.Random(4)
    data = bytes(rng.choice(b"abcd") for _ in range(3000))
    whole = S.anchors(data)
    assert len(set(S.gram_keys(data).tolist())) > 2900 and len(whole[0]) < 120
    monkeypatch.setattr(S, "PLACE_BITS", 9)
    monkeypatch.setattr(S, "CHUNK", 512)
    place, _, first, last = S.anchors(data)
    spread = lambda p, a, b: {w: int(x) for x, f, t in zip(p, a, b, strict=True) for w in range(f, t + 1)}
    assert spread(place, first, last) == spread(whole[0], whole[2], whole[3]) and len(spread(place, first, last)) == 2901


def test_repeated_and_clashing_rows(spark):
    t = "".join(random.Random(9).choices("abcdef", k=400))
    rows = [(1, t, "x"), (1, t, "x"), (None, t, None), (2, t + "q", "y")]
    got = sorted(map(tuple, S.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string, uid string")).select("doc_id", "n_removed").collect()), key=str)
    assert got == [(1, 400), (1, 400), (2, 400), (None, 0)]
    assert S.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
