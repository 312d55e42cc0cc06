"""Preparation of attributes: bands, majority categories, free text to categories, induced networks."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierules.model import Network
from tierules.sources.networks import bands, mirror_undirected, strength  # noqa: F401

# The age bands.
AGE_CUTS = [7, 14, 18, 25, 35, 45, 55, 65, 80]
AGE_LABELS = ["0-6", "7-13", "14-17", "18-24", "25-34", "35-44", "45-54", "55-64", "65-79", "80+"]


def age_band(age: Column) -> Column:
    return bands(age, AGE_CUTS, AGE_LABELS)


def majority(df: DataFrame, key: str, category: str) -> DataFrame:
    """The most frequent category of each key; ties go to the smallest text. Nulls don't count."""
    counts = df.where(F.col(category).isNotNull()).groupBy(key, category).agg(F.count("*").alias("n"))
    return counts.groupBy(key).agg(F.min(F.struct((-F.col("n")).alias("m"), F.col(category).alias("c")))["c"].alias(category))


def prefer_listed(listed: Column, free_text: Column) -> Column:
    """The value chosen from a list where there is one, else what the free text gave."""
    return F.coalesce(F.when(F.trim(listed) != "", listed), free_text)


def text_category(
    df: DataFrame, key: str, col: str, min_profiles: int = 200, pick: str = "frequent", levels: list[str] | None = None, synonyms: dict[str, str] | None = None, stop_words=(),
    drop_invalid: bool = False, stemmed: bool = False,
) -> DataFrame:
    """One category word for each key's free text: words that more than min_profiles keys use, then their synonyms.

    pick is "frequent" (the word most keys use; ties to the smallest) or "highest" (latest in levels). Keys without
    a valid word get null, or go if drop_invalid.
    """
    words = df.select(F.col(key), F.explode(F.array_distinct(F.split(F.regexp_replace(F.lower(F.coalesce(F.col(col), F.lit(""))), "[^a-z]+", " "), " "))).alias("word")).where(F.length("word") > 0)
    if stop_words:
        words = words.where(~F.col("word").isin(*stop_words))
    if stemmed:
        words = words.withColumn("word", stem_words(F.col("word"))).distinct()
    # words are counted as they are written; rare ones are invalid whatever they mean
    valid = words.join(words.groupBy("word").agg(F.count("*").alias("profiles")).where(F.col("profiles") > min_profiles).select("word"), "word", "left_semi")
    if synonyms:
        known = df.sparkSession.createDataFrame(list(synonyms.items()), "word string, meant string")
        valid = valid.join(known, "word", "left").select(key, F.coalesce("meant", "word").alias("word")).distinct()
    valid = valid.join(valid.groupBy("word").agg(F.count("*").alias("profiles")), "word")
    if pick == "highest":
        order = df.sparkSession.createDataFrame([(w, i) for i, w in enumerate(levels or [])], "word string, level int")
        best = valid.join(order, "word").groupBy(key).agg(F.max_by("word", "level").alias("category"))
    else:
        best = valid.groupBy(key).agg(F.min(F.struct((-F.col("profiles")).alias("m"), "word"))["word"].alias("category"))
    return df.select(key).distinct().join(best, key, "inner" if drop_invalid else "left")


def stem(w: str | None) -> str | None:
    """w without a common English ending, where three letters with a vowel stay."""
    import re

    for end in ("ational", "ization", "fulness", "ousness", "iveness", "ing", "edly", "ed", "ies", "es", "s", "ly") if w else ():
        if w.endswith(end) and len(w) - len(end) >= 3 and re.search("[aeiouy]", w[: -len(end)]):
            return w[: -len(end)] + ("y" if end == "ies" else "")
    return w


def stem_words(word: Column) -> Column:
    @F.pandas_udf("string")
    def run(words: pd.Series) -> pd.Series:
        return words.map(stem)

    return run(word)


def induce(net: Network, keep: DataFrame) -> tuple[Network, DataFrame]:
    """The part of net between kept nodes (a column node_id), and its share of nodes and edges."""
    kept = keep.select("node_id").distinct()
    nodes = net.nodes.join(kept, "node_id", "left_semi")
    edges = net.edges.join(kept.withColumnRenamed("node_id", "src"), "src", "left_semi").join(kept.withColumnRenamed("node_id", "dst"), "dst", "left_semi")
    counts = nodes.agg(F.count("*").alias("nodes_kept")).join(net.nodes.agg(F.count("*").alias("nodes_all"))).join(edges.agg(F.count("*").alias("edges_kept"))).join(net.edges.agg(F.count("*").alias("edges_all")))
    shares = counts.withColumns({"node_share": F.try_divide("nodes_kept", "nodes_all"), "edge_share": F.try_divide("edges_kept", "edges_all")})
    return Network(nodes, edges, net.spec), shares


def drop_isolated(net: Network) -> Network:
    """Without nodes that have no edge."""
    used = net.edges.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct()
    return Network(net.nodes.join(used, "node_id", "left_semi"), net.edges, net.spec)
