import random

from mirrorgraph.llm import decontam as D


def brute(item, text):
    """Least edits of item against any part of text."""
    row = [0] * (len(text) + 1)
    for i, c in enumerate(item, 1):
        new = [i]
        for j, d in enumerate(text, 1):
            new.append(min(row[j - 1] + (c != d), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def edited(rng, data, n):
    out = bytearray(data)
    for _ in range(n):
        at, kind = rng.randrange(len(out)), rng.randrange(3)
        if kind == 0:
            out[at] = rng.choice(b"xyz")
        elif kind == 1:
            del out[at]
        else:
            out.insert(at, rng.choice(b"xyz"))
    return bytes(out)


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefg") for _ in range(rng.randint(2, 7))) for _ in range(n)).encode()


def test_scan_equals_brute_force():
    rng = random.Random(5)
    items = [(i, words(rng, 20 + 3 * i)) for i in range(8)] + [(90, b"tiny one"), (91, b"")]
    docs = []
    for i in range(60):
        text = words(rng, 120)
        if i % 3:
            item = items[i % 8][1]
            text = text[:200] + edited(rng, item, rng.randint(0, 2 * D.budget(len(item)))) + text[200:]
        docs.append((i, text))
    docs.append((77, b"a tiny one b"))
    got = {(d, i): n for d, i, _, _, n in D._matches(D.Index(items), docs)}
    want = {}
    for d, text in docs:
        for i, item in items:
            if item and (n := brute(item, text)) <= D.budget(len(item)):
                want[d, i] = n
    assert got == want and any(n > 0 for n in got.values())


def test_bounds_of_lemma():
    for size in range(D.Q, 3000):
        e = D.budget(size)
        assert size - D.Q + 1 - e * D.Q >= 1


def test_degenerate_tables(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "y"), (None, "abcdefghijklmnopqrst", "z"), (3, "abcdefghijklmnopqrst", "z")], "doc_id long, text string, item_id string")
    bench = spark.createDataFrame([(1, None), (2, ""), (3, "BCDEFGHIJKLMNOP")], "item_id long, text string")
    assert sorted(map(tuple, D.matches(docs, bench).select("doc_id", "item_id", "edits").collect()), key=str) == [(3, 3, 0), (None, 3, 0)]
    assert D.matches(docs.limit(0), bench).count() == 0 and D.matches(docs, bench.limit(0)).count() == 0
    assert D.drop_contaminated(docs, bench).where("doc_id = 3").count() == 0


def test_rows_are_dropped_one_by_one(spark, monkeypatch):
    item, other = "the quick brown fox jumps over the lazy dog", "sphinx of black quartz judge my vow at once"
    rows = [(None, f"x {item} y", 1), (None, "clean words without an id", 2), (5, f"see {other}", 3), (5, "clean words that share an id", 4), (6, "long " * 60_000 + item, 5), (7, None, 6), (7, "", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, edits int")
    bench = spark.createDataFrame([(1, item), (2, other)], "item_id long, text string")
    whole = D.drop_contaminated(docs, bench).collect()
    assert sorted(r["edits"] for r in whole) == [2, 4, 6, 7]
    found = {(r["doc_id"], r["item_id"]) for r in D.matches(docs, bench).collect()}
    small = D.blocks
    monkeypatch.setattr(D, "blocks", lambda b: small(b, 10))  # one item a block
    assert sorted(r["edits"] for r in D.drop_contaminated(docs, bench).collect()) == [2, 4, 6, 7]
    assert {(r["doc_id"], r["item_id"]) for r in D.matches(docs, bench).collect()} == found == {(None, 1), (5, 2), (6, 1)}
