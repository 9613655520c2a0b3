"""Host-level quality rules.

Every document is judged by document rules; failures of each rule are summed by host, and each host's failure rates are shrunk
towards the corpus with beta priors fitted by moments over the hosts. The hosts' verdicts go back to their documents:

* base rules (too few words, too many repeated ones) always hold; a host is condemned when even the optimistic end of
  its shrunken rate of base failures is above `max_rate`, so that a few bad documents never take a host's clean ones with them;
* soft rules (symbols, repeated lines, lengths of words) have exceptions: a host's documents are held to one only where the host's shrunken
  rate of failing it is above `strict_rate`. Elsewhere a failure is taken for an accident and forgiven.

Defined results: null text counts as no words (fails); null host is a host of its own; no documents give no rows;
repeated rows are judged one by one; other columns are carried only by `filter_documents`.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import batch_rows, join_keys, lean, stage

SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
MAX_RATE = 0.5
STRICT_RATE = 0.05
Z = 3.0
SOFT = ("symbols", "lines", "lengths")
FAILED, HOST, HELD = "__failed", "__host", "__held"  # names that no input column has
STATS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


def repeated_words(words: list) -> int:
    """Words inside a 3-word window that occurs twice or more."""
    if len(words) < 4:
        return 0
    grams = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(grams)) == len(grams):
        return 0
    seen: set = set()
    twice = {g for g in grams if g in seen or seen.add(g)}
    covered, reach = 0, 0
    for i, g in enumerate(grams):
        if g in twice:
            covered += i + 3 - max(i, reach)
            reach = i + 3
    return covered


def text_stats(text: str | None) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of one whole text."""
    if not text:
        return 0, 0, 0, 0, 0
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    chars = len(text) - (len(raw) - sum(map(len, words)))
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    return len(words), chars, sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeated_words(words)


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in lean(batches):
        columns = list(zip(*map(text_stats, (x.as_py() for x in batch.column(0))), strict=True)) or [[]] * 5
        yield pa.RecordBatch.from_arrays(
            [*batch.columns[1:], *(pa.array(c, pa.int64()) for c in columns)],
            names=[*batch.schema.names[1:], "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"],
        )


def document_stats(documents: DataFrame, keep: list[str]) -> DataFrame:
    """The columns `keep` of each document with its statistics."""
    batch_rows(documents.sparkSession, 1000)
    source = documents.select("text", *keep)
    carried = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[1:])
    return source.mapInArrow(_scan, f"{carried}, {STATS}")


def with_base_verdict(stats: DataFrame) -> DataFrame:
    """stats with base_failed and <rule>_failed of the soft rules."""
    n = F.col("n_words")
    return stats.withColumns(
        {
            "base_failed": (n < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * n),
            "symbols_failed": 10 * F.col("n_symbols") > n,
            "lines_failed": 100 * F.col("n_dup_lines") > 3 * n,
            "lengths_failed": (F.col("word_chars") < 2 * n) | (F.col("word_chars") > 30 * n),
        }
    )


def host_verdicts(judged: DataFrame, host: str = "source", max_rate: float = MAX_RATE, strict_rate: float = STRICT_RATE) -> DataFrame:
    """One row per host: documents, base failures, their shrunken rate and its optimistic end, condemned or not; of each
    soft rule <rule>_rate and <rule>_strict.

    A rule's beta prior has the hosts' mean rate and, beyond binomial noise, their variance (method of moments); where
    the hosts vary no more than chance, the prior's strength is at its upper bound of 10**6 documents.
    """
    rules = ("base", *SOFT)
    counts = judged.groupBy(F.col(host).alias("host")).agg(
        F.count(F.lit(1)).alias("n_docs"), *(F.sum(F.col(f"{r}_failed").cast("long")).alias(f"n_{r}") for r in rules)
    )
    rate = lambda r: F.col(f"n_{r}") / F.col("n_docs")
    moments = counts.agg(
        F.avg(1.0 / F.col("n_docs")).alias("inv_n"),
        *(F.struct((F.sum(f"n_{r}") / F.sum("n_docs")).alias("mean"), F.avg(rate(r) * rate(r)).alias("square"), F.avg(rate(r)).alias("plain")).alias(r) for r in rules),
    ).first()  # a few numbers, whatever the input
    inv_n = moments["inv_n"] or 0.0
    shrunk = counts
    for r in rules:
        mean, square, plain = (x or 0.0 for x in moments[r])
        spread = square - 2 * plain * mean + mean * mean
        noise = mean * (1 - mean)
        strength = max(noise / max(spread - noise * inv_n, noise / 1e6) - 1, 1e-3) if noise > 0 else 1.0
        total = F.col("n_docs") + F.lit(strength)
        shrunk = shrunk.withColumn(f"{r}_rate", (F.col(f"n_{r}") + F.lit(mean * strength)) / total)
        if r == "base":
            deviation = F.sqrt(F.col("base_rate") * (1 - F.col("base_rate")) / (total + 1))
            shrunk = shrunk.withColumn("host_rate_low", F.col("base_rate") - Z * deviation)
    return shrunk.select(
        "host",
        "n_docs",
        F.col("n_base").alias("n_failed"),
        F.col("base_rate").alias("host_rate"),
        "host_rate_low",
        (F.col("host_rate_low") > max_rate).alias("host_failed"),
        *(c for r in SOFT for c in (F.col(f"{r}_rate"), (F.col(f"{r}_rate") > strict_rate).alias(f"{r}_strict"))),
    )


def join_verdicts(judged: DataFrame, verdicts: DataFrame, host: str = "source") -> DataFrame:
    """judged with the host's verdicts, `rule_failed` (a soft rule that the host is held to) and `kept`. The join is left to
    Spark: hosts are few per document, and hot hosts are split by adaptive execution."""
    strict = [f"{r}_strict" for r in SOFT]
    v = verdicts.select(F.col("host").alias(HOST), "host_rate", "host_failed", *strict)
    joined = judged.join(v, judged[host].eqNullSafe(v[HOST]), "left").drop(HOST)
    broken = reduce(lambda a, b: a | b, (F.col(f"{r}_failed") & F.coalesce(F.col(f"{r}_strict"), F.lit(False)) for r in SOFT))
    condemned = F.coalesce(F.col("host_failed"), F.lit(False))
    out = joined.withColumn("rule_failed", broken).withColumn("kept", ~F.col("base_failed") & ~condemned & ~F.col("rule_failed"))
    return out.drop(*strict)


def host_rules(documents: DataFrame) -> DataFrame:
    """Per document: statistics, base verdict, host verdict."""
    judged = stage(with_base_verdict(document_stats(documents, ["doc_id", "source"])), "hostrules")
    return join_verdicts(judged, host_verdicts(judged))


def filter_documents(documents: DataFrame) -> DataFrame:
    """The documents that the rules keep, with all their columns. What each fails is one number, its bits the rules."""
    judged = with_base_verdict(document_stats(documents.select("text", "source"), ["source"]))
    bits = reduce(lambda a, b: a + b, (F.col(f"{r}_strict").cast("int") * (2 << i) for i, r in enumerate(SOFT)))
    found = host_verdicts(judged).select(F.col("host").alias(HOST), (bits + F.col("host_failed").cast("int")).alias(HELD))
    held = stage(found.where(f"{HELD} > 0"), "held-hosts")
    schema = T.StructType([*documents.schema.fields, T.StructField(FAILED, T.IntegerType())])
    flagged = documents.mapInArrow(_flag(documents.columns.index("text")), schema).where(F.col(FAILED) % 2 == 0)
    joined = join_keys(flagged, held, F.col("source").eqNullSafe(F.col(HOST)), "left")
    held_to = F.coalesce(F.col(HELD), F.lit(0))
    return joined.where((held_to % 2 == 0) & (held_to.bitwiseAND(F.col(FAILED)) == 0)).select(documents.columns)


def _flag(at: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in lean(batches):
            failed = []
            for x in batch.column(at):
                n, chars, symbols, lines, repeat = text_stats(x.as_py())
                base = n < MIN_WORDS or 100 * repeat > 50 * n
                failed.append(base + 2 * (10 * symbols > n) + 4 * (100 * lines > 3 * n) + 8 * (chars < 2 * n or chars > 30 * n))
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(failed, pa.int32())], names=[*batch.schema.names, FAILED]
            )

    return scan
