import hashlib
import math
import random
import re

import numpy as np
import pytest

from mirrorgraph.llm import hostrules, neardup, secrets, surrogates, toxicity

PATTERNS = {
    "assign": re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A),
    "access": re.compile(r"AKIA[A-Z0-9]+"),
    "hex": re.compile(r"[0-9a-f]+"),
}


def base_spans(text):
    found = []
    for n, (kind, p) in enumerate(PATTERNS.items()):
        for m in p.finditer(text):
            size = {"assign": lambda m: len(m[2]) >= 8, "access": lambda m: len(m[0]) >= 16, "hex": lambda m: len(m[0]) >= 32}[kind]
            if size(m):
                found.append((m.start(), n, f"{kind}:{m.start()}:{m.end()}"))
    return [s for *_, s in sorted(found)]


def secret_texts():
    rng = random.Random(3)
    bits = ["token=", "secret", ":", " = ", "'", '"', "api_key", "APIKEY: ", "abcdefgh1", "x" * 5, "AKIA", "AKIA" + "Q" * 14, "é🙂 ", "0123456789abcdef" * 2, "deadbeef", "\n", "passwd", "==ab+/cdef", "Token = \"abc.def-ghi\"", "user_name: joe.doe ", "https://db.example/x "]
    return ["".join(rng.choice(bits) for _ in range(rng.randrange(25))) for _ in range(300)]


def test_secret_base_equals_python(spark):
    rows = [(i, t, "e") for i, t in enumerate(secret_texts())] + [(900, None, "e"), (901, "", "e"), (3, secret_texts()[3], "e"), (None, "token=abcdefgh", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, kind string")
    got = secrets.scan_secrets(docs).collect()
    assert len(got) == len(rows)
    want = {}
    for i, t, _ in rows:
        spans = base_spans(t or "")
        want[i] = (*(sum(s.startswith(k) for s in spans) for k in PATTERNS), hashlib.sha256(",".join(spans).encode()).hexdigest())
    for r in got:
        assert (r["n_assign"], r["n_access"], r["n_hex"], r["base_sha256"]) == want[r["doc_id"]]
        assert [s for s in r["spans"].split(",") if s.split(":")[0] in PATTERNS] == base_spans(dict((a, b) for a, b, _ in rows)[r["doc_id"]] or "")


def test_weak_parts_need_their_complement(spark):
    far = " word" * 200
    rows = [
        (1, "user_name: joe.doe and token=abcdefgh12"),
        (2, "user_name: joe.doe" + far + " token=abcdefgh12"),
        (3, "user_name: joe.doe at https://db.example/x"),
        (4, "user_name: joe.doe at https://db.example/x token=abcdefgh12"),
    ]
    got = {r["doc_id"]: r["spans"] for r in secrets.scan_secrets(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == "linked_id:0:18,assign:23:39" and got[2].startswith("assign:") and got[3] == ""
    assert [s.split(":")[0] for s in got[4].split(",")] == ["linked_id", "linked_endpoint", "assign"]


@pytest.mark.parametrize("size", [43, 44, 64, 88])
def test_long_bare_tokens_link(spark, size):
    token = ("Zx9/Qw+7" * 12)[: size - 2] + "=="
    docs = spark.createDataFrame([(1, f"user_name: joe.doe https://db.example/x {token}"), (2, f"nothing but {token}")], "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in secrets.scan_secrets(docs).collect()}
    assert got == {1: f"linked_id:0:18,linked_endpoint:19:39,linked_token:40:{40 + size}", 2: ""}
    assert {r["doc_id"]: r["text"] for r in secrets.mask_documents(docs).collect()}[1] == "[SECRET] [SECRET] [SECRET]"


def test_masks_every_span(spark):
    rows = [(i, t) for i, t in enumerate(secret_texts())] + [(900, None), (901, "plain")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    spans = {r["doc_id"]: r["spans"] for r in secrets.scan_secrets(docs).collect()}
    got = {r["doc_id"]: r["text"] for r in secrets.mask_documents(docs).collect()}
    for i, t in rows:
        cover = sorted(tuple(map(int, s.split(":")[1:])) for s in spans[i].split(",") if s)
        out, at = "", 0
        merged = []
        for a, b in cover:
            if merged and a <= merged[-1][1]:
                merged[-1][1] = max(merged[-1][1], b)
            else:
                merged.append([a, b])
        for a, b in merged:
            out, at = out + t[at:a] + secrets.MASK, b
        assert got[i] == (t if t is None else out + t[at:])


def test_no_python_in_native_operators(spark):
    docs = spark.createDataFrame([(1, "token=abcdefgh12 a@b.example")], "doc_id long, text string")
    for df in (secrets.scan_secrets(docs), surrogates.replace_in_documents(docs)):
        assert not re.search("Python|Arrow|Pandas", df._jdf.queryExecution().toString())


def test_surrogates_keep_type_identity_and_format(spark):
    text = "Mr. John Smith, Mrs. Anna Smith and MR. SMITH? Mr. Smith 4111111111111111 tel (017) 555-7713, 017 555 7713, 10.2.3.4, a.b1@c.example A.B1@C.example"
    docs = spark.createDataFrame([(1, text, "f"), (2, None, "f"), (3, "no data", "f"), (1, "ask Mr. Smith", "f")], "doc_id long, text string, kind string")
    got = surrogates.replace_in_documents(docs).collect()
    assert len(got) == 4
    by = {(r["doc_id"], r["n_replaced"]): r["text"] for r in got}
    assert by[2, 0] is None and by[3, 0] == "no data"
    new = next(t for (i, n), t in by.items() if i == 1 and n > 3)
    assert not re.search("John|Smith|Anna|555-7713|10.2.3.4|a.b1@c|4111111111111111", new)
    surname = re.search(r"Mr\. (\S+) (\w+),", new)[2]
    assert new.count(surname) >= 3 and surname in next(t for (i, n), t in by.items() if i == 1 and n == 1)
    phones = re.findall(r"\((\d{3})\) (\d{3})-(\d{4}), (\d{3}) (\d{3}) (\d{4})", new)[0]
    assert phones[:3] == phones[3:]
    card = re.search(r"\b\d{16}\b", new)[0]
    assert sum(sum(divmod(int(c) * (2 if i % 2 == 0 else 1), 10)) for i, c in enumerate(card)) % 10 == 0
    mails = re.findall(r"\S+@\S+", new)
    assert len(mails) == 2 and mails[0] == mails[1]


def test_surrogates_of_grouped_numbers(spark):
    text = "card 4111 1111 1111 1111 or 4111111111111111 or 4111-1111-1111-1111, 123-45-6789, +49 30 1234567, DE89 3704 0044 0532 0130 00."
    new = surrogates.replace_in_documents(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()["text"]
    assert re.fullmatch(r"card (\d{4}) (\d{4}) (\d{4}) (\d{4}) or \1\2\3\4 or \1-\2-\3-\4, \d{3}-\d\d-\d{4}, \+\d\d \d\d \d{7}, DE\d\d( \d{4}){4} \d\d\.", new)
    assert not re.search("1111|6789|123-|1234567|3704|0532", new)


def test_surrogates_of_distinct_people_stay_distinct(spark):
    names = [f"Mr. {a}{b}{c}" for a in "BCDFGHKLMN" for b in ("ab", "eb", "ib", "ob", "ub") for c in "abcdefghij"]
    docs = spark.createDataFrame([(i, f"met {n} today") for i, n in enumerate(names)], "doc_id long, text string")
    new = {r["text"] for r in surrogates.replace_in_documents(docs).collect()}
    assert len(new) == len(names)


def test_people_are_followed_through_a_text(spark):
    rows = [
        (1, "Mr. John Smith met Mrs. Anna Müller-Schmidt and Mr. O'Neil. Later Smith said, John Smith left. SMITH came, Schmidt did not, nor O'Neil. A smithy stands."),
        (2, "Dr. John Smith, (017) 555-7713 and 0175557713"),
        (3, "Smith without a title is no find here"),
    ]
    got = {r["doc_id"]: r["text"] for r in surrogates.replace_in_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    m = re.fullmatch(r"Mr\. (\w+) (\w+) met Mrs\. (\w+) (\w+)-(\w+) and Mr\. (\w+)\. Later (\w+) said, (\w+) (\w+) left\. (\w+) came, (\w+) did not, nor (\w+)\. A smithy stands\.", got[1])
    given, family, _, _, second, third, *later = m.groups()
    assert later == [family, given, family, family.upper(), second, third]
    n = re.fullmatch(r"Dr\. (\w+) (\w+), \((\d{3})\) (\d{3})-(\d{4}) and (\d{10})", got[2])
    assert (n[1], n[2]) == (given, family) and n[3] + n[4] + n[5] == n[6]
    assert got[3] == rows[2][1] and not re.search("John|Anna|Neil|Müller", got[1])
    male = surrogates.GIVEN["m", "latin"].split()
    assert any(given.startswith(x) for x in male)  # Mr. tells, Dr. does not


def account_rest(account):
    return int("".join(str(int(c, 36)) for c in account[4:] + account[:4])) % 97


def test_surrogates_of_a_corpus_equal_a_plain_reading(spark):
    """Distinct, coreferent, of one format, and never an original, over whole tables and many made-up finds."""
    import regex

    rng = random.Random(9)
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    for i in range(400):
        body = digits(18)
        account = "DE" + f"{98 - account_rest('DE00' + body):02d}" + body
        made = [f"Herr {rng.choice('ABCDEFG')}{rng.choice(['ort', 'elk', 'umm'])}{rng.choice('abcdefgh')}a", f"{digits(3)} {digits(3)} {digits(4)}", account, f"u{digits(3)}@mail.example", digits(rng.choice([9, 12, 16]))]
        rows.append((10**6 + i, " and ".join(rng.sample(made, 4)) + "."))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    new = {(r["doc_id"]): r["text"] for r in surrogates.replace_in_documents(docs).collect()}
    assert len(new) == len(rows)
    found, seen = regex.compile(surrogates.FOUND), {}
    for i, text in rows:
        if not found.search(text or ""):
            assert new[i] == text
            continue
        names = {w for n in found.findall(text) if regex.match(surrogates.TITLE, n) for x in regex.sub(surrogates.TITLE, "", n).split(" ") for w in [x, *x.split("-")]}
        forms = sorted({f for w in names for f in (w, w.title(), w.upper()) if len(w) > 1}, key=lambda w: (-len(w), w))
        pattern = regex.compile(surrogates.FOUND + (r"|(?<![\p{L}'’-])(?:" + "|".join(map(regex.escape, forms)) + r")(?!\p{L})" if forms else ""))
        at, place = 0, 0
        for m in pattern.finditer(text):
            gap, find = text[at : m.start()], m[0]
            assert new[i][place : place + len(gap)] == gap
            place += len(gap)
            at = m.end()
            if regex.match(r"[\p{L}'’. -]+$", find):  # a name: as long as its letters go
                size = regex.match(r"(?:(?:Mrs|Ms|Miss|Frau|Mme|Mlle|Sra|Señora|Г-жа|Κα|Mr|Herr|Sr|Señor|Г-н|Κος|Dr|Prof)\.?\x20)?[\p{L}'’-]+(?: [\p{L}'’-]+)?" if " " in regex.sub(surrogates.TITLE, "", find) else r"(?:(?:Mrs|Ms|Miss|Frau|Mme|Mlle|Sra|Señora|Г-жа|Κα|Mr|Herr|Sr|Señor|Г-н|Κος|Dr|Prof)\.?\x20)?[\p{L}'’-]+", new[i][place:]).end()
                a, b = regex.sub(surrogates.TITLE, "", find), regex.sub(surrogates.TITLE, "", new[i][place : place + size])
                pairs = [("surname", x, y) for x, y in zip(a.split(" ")[-1].split("-"), b.split(" ")[-1].split("-"), strict=True)] if regex.match(surrogates.TITLE, find) else []
            elif "@" in find:
                size = regex.match(r"[a-z0-9._%+-]+@m\w{6}\.example", new[i][place:], regex.I).end()
                pairs = [("mail", find, new[i][place : place + size])]
            elif regex.fullmatch(r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}", find):
                size = regex.match(r"[0-9]+(?:\.[0-9]+){3}", new[i][place:]).end()
                pairs = [("address", find, new[i][place : place + size])]
            else:
                size = len(find)
                b = new[i][place : place + size]
                assert regex.sub("[0-9]", "0", find) == regex.sub("[0-9]", "0", b)
                kind = "account" if find[0].isalpha() else "number"
                pairs = [(kind, regex.sub("[^A-Z0-9]", "", find) if kind == "account" else regex.sub("[^0-9]", "", find), regex.sub("[^A-Z0-9]", "", b) if kind == "account" else regex.sub("[^0-9]", "", b))]
                if kind == "account" and account_rest(pairs[0][1]) == 1:
                    assert account_rest(pairs[0][2]) == 1
            place += size
            for kind, a, b in pairs:
                assert seen.setdefault((kind, a.lower()), b.lower()) == b.lower()
        assert new[i][place:] == text[at:]
    for kind in {k for k, _ in seen}:
        mine = {a: b for (k, a), b in seen.items() if k == kind}
        assert len(set(mine.values())) == len(mine) and not set(mine) & set(mine.values())
    assert len(seen) > 1000


def test_surrogates_of_degenerate_tables(spark):
    rows = [(1, "x" * 200_000 + " a@b.example " + "y" * 200_000, 5, 6), (None, "call 0175557713", 5, 6), (None, "call 0175557713", 5, 6), (2, None, 5, 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_replaced long, kind int")
    out = surrogates.replace_in_documents(docs)
    got = out.collect()
    assert out.columns == [*docs.columns, "n_replaced_1"] and sorted(r["n_replaced_1"] for r in got) == [0, 1, 1, 1] and {r["n_replaced"] for r in got} == {5}
    assert len({r["text"] for r in got if r["doc_id"] is None and r["text"]}) == 1
    assert surrogates.replace_in_documents(docs.limit(0)).count() == 0


def test_text_statistics_equal_a_plain_count():
    rng = random.Random(7)
    for _ in range(200):
        text = "".join(rng.choice(["a", "b", " ", "\n", "\t", "é", "#", "a b a b ", "\x0b", " ", "$"]) for _ in range(rng.randrange(80)))
        words = [w for w in re.split(r"[\x20\x09-\x0D]+", text) if w]
        grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
        covered = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(3)}
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered))
        assert hostrules.text_stats(text) == want
    assert hostrules.text_stats(None) == hostrules.text_stats("") == (0,) * 5


def test_a_bad_host_is_condemned_and_a_good_one_is_not(spark):
    good, bad = " ".join(f"w{i}" for i in range(60)), "too short"
    rows = [(i, good if i % 10 else bad, "fine", 0) for i in range(200)] + [(1000 + i, bad if i % 10 else good, "farm", 0) for i in range(200)]
    rows += [(3000, good, None, 0), (3001, None, "fine", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, host int")
    kept = {r["doc_id"]: r["kept"] for r in hostrules.host_rules(docs).collect()}
    assert all(kept[i] == bool(i % 10) for i in range(200)) and not any(kept[1000 + i] for i in range(200)) and kept[3000] and not kept[3001]
    left = hostrules.filter_documents(docs)
    assert {r["doc_id"] for r in left.collect()} == {i for i, k in kept.items() if k} and left.columns == docs.columns
    assert hostrules.host_rules(docs.limit(0)).count() == 0


def test_soft_rules_hold_where_hosts_break_them(spark):
    good = " ".join(f"word{i}" for i in range(60))
    odd = good + " $" * 20
    rows = [(i, odd if i % 5 == 0 else good, "noisy", 1) for i in range(200)] + [(1000 + i, odd if i % 100 == 0 else good, "calm", 1) for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, rule_failed int")
    got = {r["doc_id"]: r for r in hostrules.host_rules(docs).collect()}
    assert not any(r["host_failed"] or r["base_failed"] for r in got.values())
    assert {i for i, r in got.items() if not r["kept"]} == {i for i in range(200) if i % 5 == 0}
    left = hostrules.filter_documents(docs)
    assert {r["doc_id"] for r in left.collect()} == {i for i, r in got.items() if r["kept"]} and left.columns == docs.columns


def near_corpus(seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    docs = []
    for g in range(12):
        base = [rng.choice(vocabulary) for _ in range(rng.choice([3, 6, 30, 120]))]
        for _ in range(rng.randrange(1, 14)):
            t = list(base)
            for _ in range(rng.randrange(0, 1 + len(t) // 12)):
                t[rng.randrange(len(t))] = rng.choice(vocabulary)
            docs.append(" ".join(t).upper() if g % 3 == 0 else " ".join(t))
    docs += ["", "  \n ", None, "one", "One", "one two", docs[0], docs[0]]
    rng.shuffle(docs)
    return list(enumerate(docs))


def exact_components(docs):
    sets = {}
    for i, t in docs:
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if x]
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {i: i for i, _ in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in root:
        for b in root:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in root}


@pytest.mark.parametrize("seed", [1, 2])
def test_near_duplicates_equal_all_pairs(spark, seed):
    docs = near_corpus(seed)
    df = spark.createDataFrame([(i, t, "n") for i, t in docs], "doc_id long, text string, bucket string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in neardup.near_duplicates(df).collect()}
    assert got == exact_components(docs)
    left = neardup.keep_one(df).collect()
    assert sorted(r["doc_id"] for r in left) == sorted(i for i, (_, c) in got.items() if i == c)


def test_near_duplicates_of_repeated_rows(spark):
    df = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (2, "a b c d e f"), (5, None)], "doc_id long, text string")
    assert sorted(tuple(r) for r in neardup.near_duplicates(df).collect()) == [(1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False), (5, 0, 5, True)]
    assert sorted(r["doc_id"] for r in neardup.keep_one(df).collect()) == [1, 5]
    assert neardup.near_duplicates(df.limit(0)).count() == 0


def test_one_row_of_a_group_stays_whatever_its_id(spark):
    a, b = "one two three four five six", "quite other words that nobody else has here"
    rows = [(3, a, 1), (7, a, 2), (7, b, 3), (None, a, 4), (None, "all alone without any id at all", 5), (None, "all alone without any id at all", 6), (9, "", 7), (9, "", 8), (9, None, 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, digest int")
    left = neardup.keep_one(df)
    got = sorted(r["digest"] for r in left.collect())
    assert got in ([1, 3, 5, 7, 8, 9], [1, 3, 6, 7, 8, 9]) and left.columns == df.columns


def test_links_of_rows_without_ids(spark):
    words = [f"w{i}" for i in range(60)]
    rows = [(None, " ".join(words)), (None, " ".join(words[:-1])), (4, "something else altogether is here")]
    left = neardup.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(left) == 2


def test_every_class_of_a_torn_bucket_has_its_turn(spark, monkeypatch):
    from pyspark.sql import functions as F

    monkeypatch.setattr(neardup, "CENTRES", 2)
    rng = random.Random(5)
    docs = []
    for size in (2, 5, 3, 4, 2, 6):  # chains: a document is near the next one, and less so those behind
        t = [f"w{rng.randrange(10**6)}" for _ in range(150)]
        for _ in range(size):
            docs.append(" ".join(t))
            t = t[9:] + [f"w{rng.randrange(10**6)}" for _ in range(9)]
    docs = list(enumerate(docs))
    df = spark.createDataFrame(docs, "doc_id long, text string")
    one = neardup.stage(neardup.sketches(df).select("digest", "n", F.col("doc_id").alias("first_id"), F.array(F.lit(1).cast("long")).alias("bands")), "one")
    ids = {bytes(r["digest"]): r["first_id"] for r in one.collect()}
    groups = {}
    for r in neardup.class_links(one, df).collect():
        groups.setdefault(bytes(r["root"]), set()).add(ids[bytes(r["node"])])
    want = {}
    for i, (_, c) in exact_components(docs).items():
        want.setdefault(c, set()).add(i)
    assert sorted(map(sorted, groups.values())) == sorted(sorted(g) for g in want.values() if len(g) > 1)


def test_far_edits_are_compared_where_words_are_shared():
    rng = np.random.default_rng(0)
    a = np.unique(rng.integers(0, 1 << 62, 500).astype(np.uint64))
    b = a[: len(a) * 4 // 5]
    assert len(set(neardup.bands(a).tolist()) & set(neardup.bands(b).tolist())) >= 2


def toxic_tables(spark):
    rng = random.Random(11)
    words, insults = [f"w{i}" for i in range(300)], ["idiot", "moron", "scum"]
    docs, labels = [], []
    for i in range(1500):
        t = [rng.choice(words) for _ in range(rng.randrange(5, 60))]
        toxic = int(rng.random() < 0.3)
        if toxic:
            t[rng.randrange(len(t))] = rng.choice(insults)
            if rng.random() < 0.5:
                t[rng.randrange(len(t))] = "muslims"
        t = [*t, "idiot"] if toxic and not set(t) & set(insults) else t
        docs.append((i, " ".join(t), "s"))
        labels.append((i, 1, toxic))
    docs += [(9000, None, "s"), (9001, "", "s"), (9002, "muslims met friends", "s"), (9003, "christians met friends", "s")]
    labels += [(9002, None, None)]
    return spark.createDataFrame(docs, "doc_id long, text string, label string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_toxicity_held_out_and_counterfactual(spark):
    import zlib

    docs, labels = toxic_tables(spark)
    got = {r["doc_id"]: r for r in toxicity.toxicity(docs, labels).collect()}
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in got.items())
    held = [i for i in got if got[i]["held_out"] and truth.get(i) is not None]
    assert np.mean([got[i]["predicted"] == truth[i] for i in held]) > 0.97
    assert got[9000]["score"] == got[9001]["score"] and 0 <= got[9000]["score"] <= 1
    plain, fair = toxicity.train(docs, labels, weight=0.0), toxicity.train(docs, labels, weight=5.0)
    gap = lambda m: abs(m.score("muslims met friends") - m.score("people met friends"))
    assert gap(fair) < gap(plain) and got[9002]["predicted"] == 0
    empty = toxicity.toxicity(docs, labels.limit(0))
    assert max(r["score"] for r in empty.collect()) < 1e-9


def test_counterfactuals_of_a_text():
    words = sorted([*toxicity.CATEGORY, b"people", b"met"])
    at = {w: i for i, w in enumerate(words)}
    pairs = toxicity.swaps([[at[b"gay"], at[b"queer"], at[b"met"]]], words)
    gay = [m for f, m in pairs if f == at[b"gay"]]
    assert len(gay) == 7 and gay.count(-1) == 1 and at[b"queer"] not in gay and at[b"people"] in gay
    assert {f for f, _ in pairs} == {at[b"gay"], at[b"queer"]}


def test_neutral_mentions_of_held_out_texts_are_not_taken_for_toxic(spark):
    """The aim of the penalty: fewer false positives than the plain fit, at no loss on the rest."""
    rng = random.Random(12)
    words = [f"w{i}" for i in range(200)]
    rows, toxic = [], []
    for _ in range(1200):
        t = [rng.choice(words) for _ in range(15)]
        bad = rng.random() < 0.4
        if bad:
            t += [rng.choice(["scum", "vermin"])] if rng.random() < 0.6 else []
            t += ["muslims"] if rng.random() < 0.8 else []
        elif rng.random() < 0.03:
            t += ["muslims"]
        rows.append(t)
        toxic.append(float(bad))
    vocabulary = sorted({w.encode() for t in rows for w in t} | set(toxicity.CATEGORY))
    place = {w: i for i, w in enumerate(vocabulary)}
    features = [sorted({place[w.encode()] for w in t}) for t in rows]
    neutral = [" ".join([*(rng.choice(words) for _ in range(15)), "muslims"]) for _ in range(300)]
    insults = [" ".join([*(rng.choice(words) for _ in range(15)), "vermin"]) for _ in range(300)]
    share = {}
    for weight in (0.0, 5.0):
        m = toxicity.fit(features, np.array(toxic), vocabulary, weight)
        share[weight] = [np.mean([m.score(t) >= 0.5 for t in texts]) for texts in (neutral, insults)]
        one = m.bias + sum(m.weights.get(w.encode(), 0.0) for w in set(neutral[0].split()))
        assert abs(m.score(neutral[0]) - 1 / (1 + math.exp(-one))) < 1e-12
    assert share[0.0][0] > 0.5 and share[5.0][0] < 0.2 and share[5.0][1] > 0.9


def test_toxicity_of_degenerate_tables(spark):
    docs = spark.createDataFrame([(5, "a b", "x"), (5, "a b", "x"), (None, "w " * 100_000, "x")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(5, 0, 1, 9)], "doc_id long, quality int, toxic int, text int")
    got = toxicity.toxicity(docs, labels).collect()
    assert len(got) == 3 and len({r["score"] for r in got if r["doc_id"] == 5}) == 1
    assert toxicity.toxicity(docs.limit(0), labels).count() == 0
