"""Keyed surrogates for personal data, in DataFrame functions only.

One pattern finds mail addresses, IPv4 addresses, titled names, bank accounts, cards, telephone and social security
numbers, and long numbers. Names found in a text are then looked for in it without their title, whole or in part. A find is made of units: the
parts of a name's words, else the find itself. Equal units, whatever their case or punctuation, get one surrogate in the whole
corpus, made from HMAC-like digests of a key: digits for digits, letters for letters; a number that passes the Luhn
test gives one that does, an account number with right check digits one with right check digits. A given name's
surrogate has the gender that the titles beside it tell in the corpus (neither, if they disagree), a
name's the script of the original. Each unit's surrogate is then laid into the find's own format.

Surrogates are checked against each other and against all originals of their kind; where two collide, all but one are
made anew with the next attempt number, until none do. Each attempt makes names a syllable longer, so no corpus is too large for
the lists. Only distinct units take part in that, and texts without finds pass without a shuffle.

Defined results: null and empty texts stay as they are; rows that repeat a doc_id are told apart by their text; extra columns
are carried by `replace_in_documents`, whose count is n_replaced, or n_replaced_1 and so on where that name is taken;
no documents give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, stage

KEY_TEXT = "mirrorgraph-demo-key"  # the default of a parameter: a corpus is released under a key of its own
ATTEMPTS = 20

# Titles by gender, patterns, and names by gender and script.
FEMALE = r"Mrs|Ms|Miss|Frau|Mme|Mlle|Sra|Señora|Г-жа|Κα"
MALE = r"Mr|Herr|Sr|Señor|Г-н|Κος"
NEITHER = r"Dr|Prof"
MAIL = r"(?<![A-Za-z0-9])[A-Za-z0-9][A-Za-z0-9._%+-]*+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"
ADDRESS = r"(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?![0-9]|\.[0-9])"
WORD = r"\p{Lu}(?:\p{L}|['’](?=\p{Lu})|-(?=\p{L}))+"
NAME = rf"(?<!\p{{L}})(?:{FEMALE}|{MALE}|{NEITHER})\.?\x20{WORD}(?:\x20{WORD})?"
CARD = r"(?<![0-9])[0-9]{4}(?:[\x20-][0-9]{4}){3}(?![0-9])"
ACCOUNT = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[0-9]{4}){3,6}(?:\x20?[0-9]{1,3})?(?![0-9])"
ABROAD = r"\+[0-9]{1,3}(?:[\x20.-]?[0-9]{2,4}){2,4}(?![0-9])"
PHONE = r"(?:\+[0-9]{1,3}[\x20.-]?)?(?:\([0-9]{2,4}\)|(?<![0-9])[0-9]{2,4})[\x20.-][0-9]{3,4}[\x20.-][0-9]{3,4}(?![0-9])"
SOCIAL = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
NUMBER = r"(?<![0-9])[0-9]{9,19}(?![0-9])"
FOUND = "|".join((MAIL, ADDRESS, NAME, ACCOUNT, CARD, PHONE, ABROAD, SOCIAL, NUMBER))
GIVEN = {
    ("f", "latin"): "Alma Berta Clara Dora Edith Frieda Greta Hanna Ines Jutta Karla Lena Marta Nora Olga Paula",
    ("m", "latin"): "Anton Bruno Carl David Emil Felix Georg Hugo Ivo Jonas Konrad Lukas Martin Nils Oskar Paul",
    ("n", "latin"): "Alex Chris Dana Eden Kim Jamie Luca Mika Noa Robin Sascha Toni Uli Vanja Wren Yuki",
    ("f", "cyrillic"): "Анна Вера Галина Дарья Елена Жанна Зоя Инна Кира Лидия Марина Нина",
    ("m", "cyrillic"): "Антон Борис Виктор Глеб Денис Егор Захар Игорь Кирилл Лев Марк Олег",
    ("n", "cyrillic"): "Саша Женя Валя Слава Шура Тоня",
    ("f", "greek"): "Αννα Δαφνη Ελενη Ζωη Ιρις Μαρια",
    ("m", "greek"): "Αλεξης Γιωργος Νικος Παυλος Σταυρος Φωτης",
    ("n", "greek"): "Αλεξ Κυρ Φως Νεφ Λιν Ρεα",
}
STEMS = {
    "latin": "Adler Bauer Conrad Dahl Ebner Falk Graf Hagen Immel Jahn Keller Lorenz Moser Nagel Ott Pohl",
    "cyrillic": "Азаров Белов Волков Громов Дёмин Ершов Жуков Зимин Котов Лапин Мохов Носов",
    "greek": "Αργυρης Βλαχος Δημος Ζερβας Καλλας Λιβας",
}
ENDS = {"latin": "berg dorf feld hof mann stein thal wald", "cyrillic": "ский ин ев ко", "greek": "ιδης ακης ου ας"}
SYLLABLES = {
    "latin": "an el ir om us ar en il or un at ek in ot ul ed",
    "cyrillic": "ан ел ир ом ус ар ен ил",
    "greek": "αν ελ ιρ ομ υσ αρ εν ιλ",
}

KEY = ["__key_id", "__key_text", "__key_length"]


def _key() -> list[Column]:
    text = F.coalesce(F.col("text"), F.lit(""))
    return [
        F.coalesce(F.col("doc_id"), F.lit(-(1 << 63))).alias("__key_id"),
        F.xxhash64(text).alias("__key_text"),
        F.length(text).alias("__key_length"),
    ]


def _digest(key: str, *parts: Column) -> Column:
    inner = F.sha2(F.concat_ws("\x1f", F.lit(key), *parts), 256)
    return F.concat(inner, F.sha2(F.concat(F.lit(key), inner), 256))


def _number(digest: Column, at: int) -> Column:
    """A whole number from 12 hexadecimal digits."""
    return F.conv(F.substring(digest, at, 12), 16, 10).cast("long")


def _pick(words: str, n: Column) -> Column:
    names = words.split()
    return F.element_at(F.array(*map(F.lit, names)), (F.pmod(n, F.lit(len(names))) + 1).cast("int"))


def _script(word: Column) -> Column:
    return F.when(word.rlike(r"\p{IsCyrillic}"), "cyrillic").when(word.rlike(r"\p{IsGreek}"), "greek").otherwise("latin")


TITLE = rf"^(?:{FEMALE}|{MALE}|{NEITHER})\.?\x20"


def _kind(find: Column) -> Column:
    return (
        F.when(find.contains("@"), "mail")
        .when(find.rlike(TITLE), "name")
        .when(find.rlike(r"^\p{L}[^0-9]*$"), "mention")
        .when(find.rlike(r"^[A-Z]{2}[0-9]{2}"), "account")
        .when(find.rlike(r"^[0-9]{1,3}(?:\.[0-9]{1,3}){3}$"), "address")
        .otherwise("number")
    )


def _words(name: Column) -> Column:
    """The words of a titled name."""
    return F.filter(F.split(F.regexp_replace(name, TITLE, ""), " "), lambda w: w != "")


def _names_in(text: Column) -> Column:
    """words: those of the titled names in a text, their parts, and their forms; surnames: parts of the last words."""
    names = F.regexp_extract_all(text, F.lit(NAME), F.lit(0))
    words = F.flatten(F.transform(names, _words))
    parts = F.array_union(words, F.flatten(F.transform(words, lambda w: F.split(w, "-"))))
    forms = F.flatten(F.transform(parts, lambda w: F.array(w, F.initcap(w), F.upper(w))))
    last = F.flatten(F.transform(names, lambda n: F.split(F.lower(F.element_at(_words(n), -1)), "-")))
    return F.struct(F.array_distinct(F.filter(forms, lambda w: F.length(w) > 1)).alias("words"), F.array_distinct(last).alias("surnames"))


def _pattern(names: Column) -> Column:
    """FOUND, and the names of this text wherever they stand; longer ones first."""
    ordered = F.transform(F.sort_array(F.transform(names["words"], lambda w: F.struct(F.length(w), w.alias("w"))), asc=False), lambda s: s["w"])
    mine = F.array_join(F.transform(ordered, lambda w: F.concat(F.lit("\\Q"), w, F.lit("\\E"))), "|")
    plain = F.concat(F.lit(r"|(?<![\p{L}'’-])(?:"), mine, F.lit(r")(?!\p{L})"))
    return F.concat(F.lit(FOUND), F.when(F.size(names["words"]) > 0, plain).otherwise(F.lit("")))


def _units(find: Column, kind: Column, surnames: Column) -> Column:
    """kind, norm (what makes finds equal), raw, gender, and the text before it, of each unit of a find."""
    gender = F.when(find.rlike(f"^(?:{FEMALE})\\b"), "f").when(find.rlike(f"^(?:{MALE})\\b"), "m").otherwise("n")

    def one(k: Column, norm: Column, raw: Column, before: Column, g: Column) -> Column:
        return F.struct(k.alias("kind"), norm.alias("norm"), raw.alias("raw"), before.alias("before"), g.alias("gender"))

    def parts(word: Column, last: Column | None, before: Column) -> Column:
        def part(w: Column, i: Column) -> Column:
            family = F.array_contains(surnames, F.lower(w)) if last is None else last
            k = F.concat_ws(":", F.when(family, "surname").otherwise("given"), _script(w))
            return one(k, F.lower(w), w, F.when(i == 0, before).otherwise(F.lit("-")), gender)

        return F.transform(F.split(word, "-"), part)

    words = _words(find)
    names = F.flatten(F.transform(words, lambda w, i: parts(w, i == F.size(words) - 1, F.when(i == 0, F.regexp_extract(find, TITLE, 0)).otherwise(F.lit(" ")))))
    norm = F.when(kind == "number", F.regexp_replace(find, "[^0-9]", "")).when(kind == "account", F.regexp_replace(find, " ", "")).otherwise(F.lower(find))
    none = F.lit("")
    return F.when(kind == "name", names).when(kind == "mention", parts(find, None, none)).otherwise(F.array(one(kind, norm, find, none, F.lit("n"))))


def _mod97(account: Column) -> Column:
    """The remainder of an account number's check: 1 if its check digits are right."""
    moved = F.concat(F.substring(account, 5, 40), F.substring(account, 1, 4))
    return F.aggregate(
        F.split(moved, ""),
        F.lit(0),
        lambda r, c: F.when(c.rlike("[0-9]"), (r * 10 + c.cast("int")) % 97).when(c == "", r).otherwise((r * 100 + F.ascii(c) - 55) % 97).cast("int"),
    )


def _luhn(digits: Column) -> Column:
    """Sum of the Luhn test over a string of digits."""
    n = F.length(digits)
    values = F.transform(
        F.sequence(F.lit(1), n),
        lambda i: F.when((n - i) % 2 == 1, F.substring(digits, i, F.lit(1)).cast("int") * 2).otherwise(F.substring(digits, i, F.lit(1)).cast("int")),
    )
    return F.aggregate(values, F.lit(0), lambda s, v: s + F.when(v > 9, v - 9).otherwise(v))


def _classes(norm: Column) -> Column:
    """norm with each digit and small letter replaced by another of its class."""
    digits, letters = F.col("__digits"), F.col("__letters")
    at = lambda s, i: F.substring(s, (i % 128 + 1).cast("int"), F.lit(1))
    new = F.transform(
        F.split(norm, ""),
        lambda c, i: F.when(c.rlike("^[0-9]$"), at(digits, i)).when(c.rlike("^[a-z]$"), at(letters, i)).otherwise(c),
    )
    return F.array_join(new, "")


def _with_surrogate(units: DataFrame, key: str) -> DataFrame:
    """units (kind, norm, gender, attempt) with the surrogate of each at its attempt. Digests are columns of their own, made
    once a row, and rows are dealt evenly: there may be few bytes of them and much work."""
    digest = _digest(key, F.col("kind"), F.col("norm"), F.col("attempt").cast("string"))
    dealt = units.repartition(partitions(units.sparkSession), "kind", "norm").withColumn("__digest", digest)
    strings = dealt.withColumns({"__digits": F.translate("__digest", "abcdef", "012345"), "__letters": F.translate("__digest", "0123456789", "ghijkmnpqr")})
    return strings.withColumn("surrogate", _surrogate()).drop("__digest", "__digits", "__letters")


def _longer(syllables: str, digest: Column) -> Column:
    """As many syllables as there were attempts."""
    number = lambda i: F.conv(F.substring(digest, i + 30, F.lit(1)), 16, 10).cast("long")
    words = F.transform(F.sequence(F.lit(1), F.col("attempt")), lambda i: _pick(syllables, number(i)))
    return F.when(F.col("attempt") > 0, F.array_join(words, "")).otherwise(F.lit(""))


def _surrogate() -> Column:
    kind, norm, d, gender = F.col("kind"), F.col("norm"), F.col("__digest"), F.col("gender")
    n = _number(d, 1)
    octets = F.concat_ws(".", *((F.pmod(_number(d, 13 + 12 * i), F.lit(254)) + 1).cast("string") for i in range(4)))
    digits = _classes(norm)
    nonzero = F.when(~norm.startswith("0") & digits.startswith("0"), F.concat(F.lit("7"), F.substring(digits, 2, 40))).otherwise(digits)
    body = F.substring(nonzero, F.lit(1), F.length(nonzero) - 1)
    check = F.pmod(-_luhn(F.concat(body, F.lit("0"))), F.lit(10)).cast("string")
    number = F.when(_luhn(norm) % 10 == 0, F.concat(body, check)).otherwise(nonzero)
    country, rest = F.substring(norm, 1, 2), F.substring(digits, 5, 40)
    right = F.concat(country, F.lpad((98 - _mod97(F.concat(country, F.lit("00"), rest))).cast("string"), 2, "0"), rest)
    account = F.when(_mod97(norm) == 1, right).otherwise(digits)
    # A mail address keeps the form of its name; its domain becomes one that no one can own.
    mail = F.concat(_classes(F.regexp_extract(norm, "^[^@]+", 0)), F.lit("@"), F.concat(F.lit("m"), F.substring(d, 70, 6)), F.lit(".example"))
    out = F.when(kind == "address", octets).when(kind == "number", number).when(kind == "account", account).when(kind == "mail", mail)
    for script, syllables in SYLLABLES.items():
        more = _longer(syllables, d)
        for g in "fmn":
            out = out.when((kind == f"given:{script}") & (gender == g), F.concat(_pick(GIVEN[g, script], n), more))
        out = out.when(kind == f"surname:{script}", F.concat(_pick(STEMS[script], n), more, _pick(ENDS[script], _number(d, 13))))
    return out


def surrogate_map(units: DataFrame, key: str = KEY_TEXT, attempts: int = ATTEMPTS) -> DataFrame:
    """kind, norm, surrogate for the distinct units; no two of a kind share one, and none is an original of its kind."""
    told = lambda g: F.max(F.col("gender") == g)
    gender = F.when(told("f") & ~told("m"), "f").when(told("m") & ~told("f"), "m").otherwise("n").alias("gender")
    originals = stage(units.groupBy("kind", "norm").agg(gender).withColumn("attempt", F.lit(0)), "units")
    now = stage(_with_surrogate(originals, key), "surrogates")
    taken = originals.select("kind", F.col("norm").alias("low"), F.lit(True).alias("original"))
    for attempt in range(1, attempts + 1):
        lowered = now.withColumn("low", F.lower("surrogate"))
        # Settled ones go first, so that only later ones move.
        order = Window.partitionBy("kind", "low").orderBy("attempt", "norm")
        marked = lowered.withColumn("place", F.row_number().over(order)).join(taken, ["kind", "low"], "left")
        marked = stage(marked.withColumn("bad", (F.col("place") > 1) | F.coalesce("original", F.lit(False))), "marked")
        if marked.where("bad").isEmpty():
            return now.select("kind", "norm", "surrogate")
        again = _with_surrogate(marked.where("bad").select("kind", "norm", "gender", F.lit(attempt).alias("attempt")), key)
        now = stage(marked.where("not bad").select("kind", "norm", "gender", "attempt", "surrogate").unionByName(again.select("kind", "norm", "gender", "attempt", "surrogate")), "surrogates")
    raise ValueError(f"surrogates still collide after {attempts} attempts")  # as many numbers of one length as there are


def _laid(raw: Column, kind: Column, surrogate: Column) -> Column:
    """The surrogate in the format of the find: its punctuation, and a name's capitals."""
    digits = F.regexp_replace(surrogate, "[^0-9]", "")
    fill = F.aggregate(
        F.split(raw, ""),
        F.struct(F.lit("").alias("out"), F.lit(1).alias("at")),
        lambda acc, c: F.when(
            c.rlike("^[0-9]$"), F.struct(F.concat(acc["out"], F.substring(digits, acc["at"], F.lit(1))).alias("out"), (acc["at"] + 1).alias("at"))
        ).otherwise(F.struct(F.concat(acc["out"], c).alias("out"), acc["at"].alias("at"))),
    )["out"]
    capitals = F.when((F.upper(raw) == raw) & (F.length(raw) > 1), F.upper(surrogate)).otherwise(surrogate)
    return F.when(kind.isin("number", "account"), fill).otherwise(capitals)


def replace_in_documents(documents: DataFrame, key: str = KEY_TEXT) -> DataFrame:
    """The documents with surrogates in their texts, and how many finds were replaced, in a last column."""
    count = next(n for i in range(len(documents.columns) + 1) if (n := "n_replaced" + f"_{i}" * (i > 0)) not in documents.columns)
    has = F.coalesce(F.col("text").rlike(FOUND), F.lit(False))
    names = documents.where(has).withColumn("__names", _names_in(F.col("text")))
    some = stage(names.withColumn("__pattern", _pattern(F.col("__names"))), "personal")
    finds = some.select(*_key(), F.col("__names.surnames").alias("surnames"), F.regexp_extract_all("text", F.col("__pattern"), F.lit(0)).alias("finds")).dropDuplicates(KEY)
    rows = finds.select(*KEY, "surnames", F.posexplode("finds").alias("pos", "find")).withColumn("find_kind", _kind(F.col("find")))
    units = rows.select(*KEY, "pos", F.posexplode(_units(F.col("find"), F.col("find_kind"), F.col("surnames"))).alias("part", "u"))
    units = stage(units.select(*KEY, "pos", "part", "u.*"), "finds")
    made = surrogate_map(units, key)
    laid = units.join(made, ["kind", "norm"]).withColumn("laid", F.concat("before", _laid(F.col("raw"), F.col("kind"), F.col("surrogate"))))
    per_find = laid.groupBy(*KEY, "pos").agg(F.sort_array(F.collect_list(F.struct("part", "laid"))).alias("parts"))
    new = F.array_join(F.transform("parts", lambda p: p["laid"]), "")
    per_text = per_find.groupBy(*KEY).agg(F.sort_array(F.collect_list(F.struct("pos", new.alias("new")))).alias("__new"))
    joined = some.select(*documents.columns, "__pattern", *_key()).join(per_text, KEY, "left")
    gaps = F.split("text", F.col("__pattern"), -1)
    text = F.array_join(F.zip_with(gaps, F.col("__new"), lambda g, n: F.concat(g, F.coalesce(n["new"], F.lit("")))), "")
    replaced = joined.withColumn("text", text).withColumn(count, F.size("__new").cast("long"))
    clean = documents.where(~has).withColumn(count, F.lit(0).cast("long"))
    return clean.unionByName(replaced.select(*documents.columns, count))
