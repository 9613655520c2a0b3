"""Secret scanning with multipart linking, in DataFrame functions only.

Base finds stand on their own. Weak candidates (identifiers, bare tokens, endpoints) mean nothing alone; an interval
join inside each document brings together parts that lie within `SCOPE` code points, and a weak candidate is reported
only where its complement is in scope: an identifier needs a secret, a bare token an identifier, an endpoint both.
A bare token is a run of 40 characters or more, of any length: what guards against false finds is the complement.

A pattern's places come from its matches and the pieces between them, as running sums of their lengths; no text
travels past the scan. Parts meet by document and by bins of `SCOPE` code points, so a document with very many parts
makes pairs only inside a scope.

Defined results: null text is empty; documents without finds give zero counts and empty strings; rows that repeat a
doc_id are told apart by their text, equal rows get equal results; columns besides doc_id and text are ignored here
and carried by `mask_documents`.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stage

SCOPE = 400
MASK = "[SECRET]"

# The patterns of the base kinds and of the weak candidates.
KEYWORD = r"(?i:password|passwd|secret|token|api_?key)"
ASSIGN = KEYWORD + r"""["']?\x20*[:=]\x20*["']?"""
VALUE = r"[A-Za-z0-9+/_.=-]+"
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
WEAK_ID = r"""(?i:client_?id|access_?key_?id|account_?id|user_?name|login)["']?\x20*[:=]\x20*["']?[A-Za-z0-9_.@-]{4,}"""
WEAK_TOKEN = r"[A-Za-z0-9+/]{40,}={0,2}"
ENDPOINT = r"(?i:https?|amqps?|postgres|mysql|mongodb|redis|ftp)://[A-Za-z0-9._~:/?#@!$&'()*+,;=%-]+"

# kind -> (pattern, role, rank in reports, least length of the match, exact length, gate)
KINDS = {
    "assign": (ASSIGN + VALUE, "secret", 0),
    "access": (ACCESS, "id", 1),
    "hex": (HEX, "secret", 2),
    "linked_id": (WEAK_ID, "id", 3),
    "linked_token": (WEAK_TOKEN, "secret", 4),
    "linked_endpoint": (ENDPOINT, "endpoint", 5),
}
BASE = ("assign", "access", "hex")


def _gate(kind: str, text: Column) -> Column:
    """Cheap and never false where the kind has a match that counts."""
    return {
        "assign": text.rlike(KEYWORD),
        "access": text.contains("AKIA"),
        "hex": text.rlike("[0-9a-f]{32}"),
        "linked_id": text.rlike(r"(?i:client_?id|access_?key_?id|account_?id|user_?name|login)[\"']?\x20*[:=]"),
        "linked_token": text.rlike("[A-Za-z0-9+/]{40}"),
        "linked_endpoint": text.contains("://"),
    }[kind]


def _lengths(kind: str, text: Column) -> Column:
    """Per match: length of the piece before it, its own, and its value's."""
    pattern = F.lit(KINDS[kind][0])
    value = (lambda m: F.length(F.regexp_replace(m, "^" + ASSIGN, ""))) if kind == "assign" else F.length
    matches = F.regexp_extract_all(text, pattern, F.lit(0))
    gaps = F.slice(F.split(text, KINDS[kind][0], -1), F.lit(1), F.size(matches))
    return F.zip_with(
        gaps, matches, lambda g, m: F.struct(F.length(g).alias("gap"), F.length(m).alias("len"), value(m).alias("val"))
    )


def _counts(kind: str) -> Column:
    return {
        "assign": F.col("val") >= 8,
        "access": F.col("len") >= 16,
        "hex": F.col("len") >= 32,
    }.get(kind, F.lit(True))


def _scan(documents: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    """doc_id, key, and for each kind the lengths of its matches (null: none)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    nothing = F.lit(None).cast("array<struct<gap:int,len:int,val:int>>")
    found = [F.when(_gate(k, text), _lengths(k, text)).otherwise(nothing).alias(k) for k in kinds]
    return documents.select("doc_id", *_key(), *found)


def _key() -> list[Column]:
    """Tells rows apart, for joins back to them."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return [
        F.coalesce(F.col("doc_id"), F.lit(-(1 << 63))).alias("__key_id"),
        F.xxhash64(text).alias("__key_text"),
        F.length(text).alias("__key_length"),
    ]


KEY = ["__key_id", "__key_text", "__key_length"]


def _places(scanned: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    """KEY, kind, role, rank, start, end of every match that counts."""
    order = Window.partitionBy(*KEY).orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    one = []
    for k in kinds:
        rows = scanned.where(F.size(k) > 0).select(*KEY, F.posexplode(k).alias("pos", "m")).select(*KEY, "pos", "m.*")
        rows = rows.withColumn("end", F.sum(F.col("gap") + F.col("len")).over(order)).where(_counts(k))
        one.append(
            rows.select(
                *KEY,
                F.lit(k).alias("kind"),
                F.lit(KINDS[k][1]).alias("role"),
                F.lit(KINDS[k][2]).alias("rank"),
                (F.col("end") - F.col("len")).alias("start"),
                "end",
            )
        )
    return reduce(DataFrame.unionByName, one)


def _linked(parts: DataFrame) -> DataFrame:
    """The weak parts whose complement lies in scope."""
    weak = parts.where(F.col("rank") > 2)
    bins = lambda lo, hi: F.explode(F.sequence(F.floor(lo / SCOPE), F.floor(hi / SCOPE)))
    around = weak.withColumn("bin", bins(F.col("start") - SCOPE, F.col("end") + SCOPE))
    near = parts.select(
        *KEY, F.col("role").alias("role2"), F.col("rank").alias("rank2"), F.col("start").alias("start2"), F.col("end").alias("end2")
    ).withColumn("bin", bins(F.col("start2"), F.col("end2")))
    met = around.join(near, [*KEY, "bin"]).where(
        (F.col("start2") <= F.col("end") + SCOPE) & (F.col("end2") >= F.col("start") - SCOPE)
    )
    own = ["kind", "role", "rank", "start", "end"]
    overlaps = (F.col("rank2") <= 2) & (F.col("start2") < F.col("end")) & (F.col("end2") > F.col("start"))
    roles = met.groupBy(*KEY, *own).agg(
        F.max(F.col("role2") == "id").alias("with_id"),
        F.max(F.col("role2") == "secret").alias("with_secret"),
        F.max(overlaps).alias("known"),
    )
    complete = (
        F.when(F.col("role") == "id", F.col("with_secret"))
        .when(F.col("role") == "secret", F.col("with_id"))
        .otherwise(F.col("with_id") & F.col("with_secret"))
    )
    return roles.where(complete & ~F.col("known")).select(*KEY, *own)


def _spans(scanned: DataFrame) -> DataFrame:
    """Every reported span of every document with finds, once for equal rows."""
    kinds = tuple(KINDS)
    parts = stage(_places(scanned.dropDuplicates(KEY), kinds), "parts")
    return parts.where(F.col("rank") <= 2).unionByName(_linked(parts))


def _any(names: tuple[str, ...]) -> Column:
    return reduce(lambda a, b: a | b, [F.size(k) > 0 for k in names])


def scan_secrets(documents: DataFrame) -> DataFrame:
    """Per row: doc_id, n_assign, n_access, n_hex, base_sha256, spans."""
    scanned = stage(_scan(documents, tuple(KINDS)), "scanned")
    shown = F.concat_ws(":", "kind", F.col("start").cast("string"), F.col("end").cast("string"))
    per = (
        _spans(scanned)
        .groupBy(*KEY)
        .agg(
            *(F.count_if(F.col("kind") == k).alias(f"n_{k}") for k in BASE),
            F.sort_array(F.collect_list(F.struct("start", "rank", shown.alias("shown")))).alias("all"),
        )
    )
    joined = scanned.select("doc_id", *KEY).join(per, KEY, "left")
    texts = lambda x: F.array_join(F.transform(x, lambda s: s["shown"]), ",")
    base = texts(F.filter("all", lambda s: s["rank"] <= 2))
    return joined.select(
        "doc_id",
        *(F.coalesce(F.col(f"n_{k}"), F.lit(0)).cast("long").alias(f"n_{k}") for k in BASE),
        F.sha2(F.coalesce(base, F.lit("")), 256).alias("base_sha256"),
        F.coalesce(texts(F.col("all")), F.lit("")).alias("spans"),
    )


def mask_documents(documents: DataFrame) -> DataFrame:
    """The documents with every reported span replaced by MASK. Texts without any candidate pass without a shuffle."""
    text = F.coalesce(F.col("text"), F.lit(""))
    suspect = reduce(lambda a, b: a | b, [_gate(k, text) for k in ("assign", "access", "hex", "linked_id")])
    some = stage(documents.where(suspect), "suspect")
    spans = _spans(_scan(some, tuple(KINDS)).where(_any(tuple(KINDS))))
    before = Window.partitionBy(*KEY).orderBy("start", "end").rowsBetween(Window.unboundedPreceding, -1)
    upto = Window.partitionBy(*KEY).orderBy("start", "end")
    merged = (
        spans.withColumn("new", (F.col("start") > F.coalesce(F.max("end").over(before), F.lit(-1))).cast("int"))
        .withColumn("run", F.sum("new").over(upto))
        .groupBy(*KEY, "run")
        .agg(F.min("start").alias("start"), F.max("end").alias("end"))
        .groupBy(*KEY)
        .agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias("cuts"))
    )
    keyed = some.select(*(F.col(c) for c in documents.columns), *_key())
    cuts = F.col("__cuts")
    last = F.size(cuts)
    pieces = F.transform(
        F.sequence(F.lit(0), last),
        lambda i: F.substring(
            F.col("text"),
            F.when(i == 0, F.lit(1)).otherwise(F.get(cuts, i - 1)["end"] + 1).cast("int"),
            (
                F.when(i == last, F.col("__key_length")).otherwise(F.get(cuts, i)["start"])
                - F.when(i == 0, F.lit(0)).otherwise(F.get(cuts, i - 1)["end"])
            ).cast("int"),
        ),
    )
    masked = keyed.join(merged.withColumnRenamed("cuts", "__cuts"), KEY, "left").withColumn(
        "text", F.when(cuts.isNull(), F.col("text")).otherwise(F.array_join(pieces, MASK))
    )
    return documents.where(~suspect).unionByName(masked.select(*documents.columns))
