"""Publishing vertex content: screened, detached, and by groups of k or more."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .ranks import global_rank

# What screening removes, and what it leaves instead.
RULES = [
    (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "[mail]"),
    (r"\b[0-9]{1,3}(?:\.[0-9]{1,3}){3}\b", "[address]"),
    (r"[0-9]{7,}", "[number]"),
]


def screened(text: Column, rules: list[tuple[str, str]] = RULES) -> Column:
    for pattern, mark in rules:
        text = F.regexp_replace(text, pattern, mark)
    return text


def screen(df: DataFrame, columns: list[str], rules: list[tuple[str, str]] = RULES, dictionary: list[str] | None = None) -> DataFrame:
    """df with the columns screened; words of the dictionary (names that are known, whole and in any case) go as well. It
    is one pattern in the plan, so it is meant for thousands of words and not for millions."""
    if dictionary:
        words = "|".join("\\Q" + w.replace("\\E", "") + "\\E" for w in sorted(dictionary, key=len, reverse=True))
        rules = [*rules, (rf"(?iu)(?<!\p{{L}})(?:{words})(?!\p{{L}})", "[name]")]
    return df.withColumns({c: screened(F.col(c), rules) for c in columns})


def groups(vertices: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """(vid, group_id): k vertices to a group in order of a seeded hash; a last group under k joins the one before."""
    keyed = vertices.select("vid").withColumn("h", F.md5(F.concat_ws(":", F.lit(seed), "vid")))
    ranked = global_rank(keyed, [F.col("h"), F.col("vid")], "r")
    last = max(vertices.count() // k - 1, 0)
    return ranked.select("vid", F.least(F.floor(F.col("r") / k), F.lit(last)).cast("long").alias("group_id"))


def publish_grouped(contents: DataFrame, k: int, seed: int = 0, shuffle_contents: bool = True) -> DataFrame:
    """(group_id, members, contents) of (vid, content): the members' contents in an order that tells nothing of them."""
    own = contents.join(groups(contents.select("vid").distinct(), k, seed), "vid")
    order = F.md5(F.concat_ws(":", F.lit(seed), F.lit("content"), F.col("content").cast("string"))) if shuffle_contents else F.col("vid").cast("string")
    listed = own.groupBy("group_id").agg(
        F.sort_array(F.collect_set("vid")).alias("members"), F.sort_array(F.collect_list(F.struct(order.alias("o"), "content"))).alias("c")
    )
    return listed.select("group_id", "members", F.transform("c", lambda x: x["content"]).alias("contents"))
