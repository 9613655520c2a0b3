import math
import random
from collections import Counter

import corpus_pipeline as P
from mirrorgraph.llm import backoff


def corpus(tmp_path, spark):
    rng = random.Random(21)
    words = [f"w{i:03d}" for i in range(500)]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    item = text(40)
    rows = [(i, text(80), "en", f"s{i % 3}", 0) for i in range(40)]
    rows += [(100, "too short", "en", "s0", 0), (101, "a b c " * 40, "en", "s0", 0), (102, None, None, None, None)]
    near = rows[0][1].split()
    near[40] = "changed"
    rows += [(200, " ".join(near), "en", "s1", 0), (201, rows[1][1].upper(), "en", "s1", 0)]
    rows += [(300, text(30) + " " + item[:100] + "x" + item[101:] + " " + text(30), "en", "s2", 0)]
    rows += [(400, text(60) + ' token = "abcdef0123456789"', "en", "s2", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(7, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    return dict((r[0], r[1]) for r in rows)


def test_each_stage_takes_effect(tmp_path, spark):
    texts = corpus(tmp_path, spark)
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    gone = [{100, 101, 102}, {200, 201}, {300}, set()]
    left = set(texts)
    for i, ((_, step), out) in enumerate(zip(P.STAGES, gone, strict=False)):
        after = step(spark, docs, str(tmp_path))
        assert after.columns == docs.columns
        after.write.parquet(f"{tmp_path}/stage{i}")
        docs = spark.read.parquet(f"{tmp_path}/stage{i}")
        left -= out
        assert {r["doc_id"] for r in docs.collect()} == left
    masked = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert masked[400].endswith(' [SECRET]"') and all(masked[i] == texts[i] for i in left - {400})
    packed = P.STAGES[-1][1](spark, docs, str(tmp_path)).collect()
    assert sorted(tuple(r) for r in packed) == sorted(tuple(r) for r in P.run(spark, str(tmp_path)).collect())
    assert {r["doc_id"] for r in packed} == left


def test_empty_documents(tmp_path, spark):
    corpus(tmp_path, spark)
    none = spark.read.parquet(f"{tmp_path}/documents.parquet").limit(0)
    for _, step in P.STAGES:
        assert step(spark, none, str(tmp_path)).count() == 0


def test_backoff_equals_a_plain_count(spark):
    rng = random.Random(31)
    rows = [(i, " ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(12)))) for i in range(60)]
    rows += [(100, None), (101, " \n"), (3, rows[3][1]), (None, "a b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    one, two = Counter(), Counter()
    for _, t in rows:
        w = (t or "").split()
        one.update(w)
        two.update(zip(w, w[1:], strict=False))
    n = sum(one.values())
    want = []
    for i, t in rows:
        w, total = (t or "").split(), 0.0
        for a, b in zip([None, *w], w, strict=False):
            if a and two[a, b] >= 2:
                total += math.log(two[a, b] / one[a])
            else:
                total += math.log((backoff.BACKOFF if a else 1) * one[b] / n)
        want.append((str(i), len(w), round(total / len(w), 9) if w else None))
    got = [(str(r["doc_id"]), r["n_words"], None if r["score"] is None else round(r["score"], 9)) for r in backoff.score_documents(docs, 2, 2).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert backoff.score_documents(docs.limit(0)).count() == 0


def test_backoff_of_every_ngram_equals_a_plain_count(spark, monkeypatch):
    rng = random.Random(32)
    rows = [(i, " ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(9)))) for i in range(40)]
    rows += [(100, None), (101, "rare pair here once"), (102, "a\x00b a\x01b a\x00b"), (103, "z"), (3, rows[3][1])]
    counts = Counter(tuple(w[i : i + n]) for _, t in rows for w in [(t or "").split(" ") if t else []] for n in (1, 2, 3) for i in range(len(w) - n + 1))
    total = sum(c for g, c in counts.items() if len(g) == 1)

    def value(gram, least):
        if len(gram) == 1:
            return counts[gram] / total
        return counts[gram] / counts[gram[:-1]] if counts[gram] >= least else backoff.BACKOFF * value(gram[1:], least)

    monkeypatch.setattr(backoff, "BLOCK", 64)  # several blocks and buckets
    monkeypatch.setattr(backoff, "BUCKET", 40)
    docs = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, block long, bucket int").repartition(3)
    for order, least in ((2, 2), (3, 1), (3, 2)):
        want = []
        for i, t in rows:
            w = t.split(" ") if t else []
            logs = [math.log(value(tuple(w[max(0, j + 1 - order) : j + 1]), least)) for j in range(len(w))]
            want.append((i, len(w), round(sum(logs) / len(w), 9) if w else None))
        got = [(r["doc_id"], r["n_words"], None if r["score"] is None else round(r["score"], 9)) for r in backoff.score_documents(docs, order, least).collect()]
        assert sorted(got, key=str) == sorted(want, key=str)


def test_packed_keys_come_back():
    import numpy as np
    import zstandard

    rng = np.random.default_rng(4)
    for size in (1, 2, 500):
        keys = np.unique(rng.integers(1 << 50, 1 << 52, size).astype(np.uint64))
        counts = rng.integers(1, 1 << 31, len(keys))
        body = backoff.packed(zstandard.ZstdCompressor(), keys, np.uint64(1 << 50), counts)
        got = backoff.unpacked(zstandard.ZstdDecompressor(), body, np.uint64(1 << 50))
        assert (got[0] == keys).all() and (got[1] == counts).all()
