"""Benchmark decontamination: which words of the documents lie inside a window of a benchmark item.

The normalised windows of the benchmark (13 words, or a whole shorter item) form a sorted hash set that is
broadcast in blocks of bounded size. An Arrow function hashes the word windows of each document, looks them up,
verifies each hit against the words of the window and reports the hit positions. A benchmark of more windows than
fit into one block is scanned block by block and the sparse hits are merged per document; one item is never cut, so a
block holds at least one item.

Defined results: a null text has no words. An item without words has no window. Documents with no words are clean.
An item without id makes words hit but is no item of the list. Repeated rows give repeated results; repeated items
count by item_id. Empty tables give zero hits.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierules.llm.common import materialize
from tierules.llm.wordhash import ALNUM, batches, words

WINDOW = 13
BLOCK_WINDOWS = 2_000_000


def item_words(text: str | None) -> list[bytes]:
    if not text:
        return []
    w = words([text.encode()], ALNUM)
    raw = w.data.tobytes()
    return [raw[s:e] for s, e in zip(w.starts.tolist(), w.ends.tolist())]


@dataclass
class Index:
    """Windows by length: sorted hashes, and for each the distinct word sequences with their items."""

    by_length: dict[int, tuple[np.ndarray, list[list[tuple[bytes, tuple[str, ...]]]]]]

    @staticmethod
    def build(items: list[tuple[str, str | None]], window: int = WINDOW) -> Index:
        found: dict[int, dict[bytes, set[str]]] = defaultdict(lambda: defaultdict(set))
        for item_id, text in items:
            ws = item_words(text)
            n = min(window, len(ws))
            for k in range(len(ws) - n + 1 if n else 0):
                found[n][b" ".join(ws[k : k + n])].update(() if item_id is None else (str(item_id),))
        by_length = {}
        for n, sequences in found.items():
            hashed: dict[int, list[tuple[bytes, tuple[str, ...]]]] = defaultdict(list)
            for seq, ids in sequences.items():
                hashed[int(words([seq], ALNUM).windows(n)[1][0])].append((seq, tuple(sorted(ids))))
            keys = np.array(sorted(hashed), np.uint64)
            by_length[n] = (keys, [hashed[int(k)] for k in keys])
        return Index(by_length)

    def scan(self, texts: list[bytes]) -> Iterator[tuple[int, list[tuple[int, int, tuple[str, ...]]]]]:
        """For each text its number of words and its verified hits (first word, words, items)."""
        w = words(texts, ALNUM)
        raw = None
        hits: list[list] = [[] for _ in texts]
        for n, (keys, entries) in self.by_length.items():
            at, h = w.windows(n)
            if not len(at) or not len(keys):
                continue
            pos = np.searchsorted(keys, h)
            pos[pos == len(keys)] = 0
            for k in np.flatnonzero(keys[pos] == h).tolist():
                i = int(at[k])
                raw = w.data.tobytes() if raw is None else raw
                seq = b" ".join(raw[s:e] for s, e in zip(w.starts[i : i + n].tolist(), w.ends[i : i + n].tolist()))
                for known, ids in entries[int(pos[k])]:
                    if known == seq:
                        text_at = int(np.searchsorted(w.first, i, "right")) - 1
                        hits[text_at].append((i - int(w.first[text_at]), n, ids))
        yield from zip(np.diff(w.first).tolist(), hits)


def merge_hits(hits: list[tuple[int, int, tuple[str, ...]]]) -> tuple[list[tuple[int, int]], list[str]]:
    """Disjoint word spans [first, end) covered by the hits, and the items that occur."""
    spans: list[list[int]] = []
    for first, n in sorted({(f, n) for f, n, _ in hits}):
        if spans and first <= spans[-1][1]:
            spans[-1][1] = max(spans[-1][1], first + n)
        else:
            spans.append([first, first + n])
    return [(a, b) for a, b in spans], sorted({i for *_, ids in hits for i in ids})


SCHEMA = "n_words long, spans array<struct<first:long,end:long>>, items array<string>"
SPANS = "array<struct<first:bigint,end:bigint>>"


def _benchmark_blocks(benchmark: DataFrame, block: int) -> Iterator[list[tuple[str, str | None]]]:
    """The items in blocks of bounded size; each block is sent to the driver on its own."""
    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text"))
    sized = rows.agg(F.sum(F.octet_length("text")).alias("bytes")).first()["bytes"] or 0
    # an item has no more windows than half its bytes
    blocks = max(1, -(-int(sized) // (2 * block)))
    for k in range(blocks):
        part = rows if blocks == 1 else rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        yield [(r["item_id"], r["text"]) for r in part.toLocalIterator()]


def find_hits(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block: int = BLOCK_WINDOWS, text_col: str = "text") -> DataFrame:
    """docs with n_words, the covered word spans and the items that occur (columns of SCHEMA).

    Columns of docs with these names give way. Beyond one block, rows are numbered in a table in the shared folder and
    each block is a pass over its texts alone, which writes only the rows that are hit; so no worker ever holds more
    than one block, and hits are merged by row number.
    """
    spark = docs.sparkSession
    plain = docs.drop("n_words", "spans", "items")
    kept = [c for c in plain.columns if c != "_hits"]
    indexes = (spark.sparkContext.broadcast(Index.build(items, window)) for items in _benchmark_blocks(benchmark, block))
    text = F.coalesce(F.col(text_col), F.lit(""))
    first = next(indexes)
    second = next(indexes, None)
    if second is None:
        return plain.select(*kept, _scanner(first)(text).alias("_hits")).select(*kept, "_hits.*")
    row = "_row"
    while row in kept:
        row += "_"
    numbered = materialize(plain.select(*kept, F.monotonically_increasing_id().alias(row)), "numbered")
    scanned = materialize(numbered.select(row, _scanner(first)(text).alias("_hits")).select(row, "_hits.*"), "hits")
    hits = scanned.where(F.size("spans") > 0).select(row, "spans", "items")
    for index in chain([second], indexes):
        found = numbered.select(row, _scanner(index)(text).alias("_hits")).select(row, "_hits.spans", "_hits.items")
        hits = hits.unionByName(materialize(found.where(F.size("spans") > 0), "hits"))
        index.unpersist()
    merged = hits.groupBy(row).agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    spans, items = _joined_spans(F.coalesce("spans", F.array().cast(SPANS))), F.coalesce("items", F.array().cast("array<string>"))
    words_of = scanned.select(row, "n_words")
    return numbered.join(words_of, row).join(merged, row, "left").select(*kept, "n_words", spans.alias("spans"), items.alias("items"))


def _joined_spans(spans):
    """Sorted spans with those that overlap or touch as one."""

    def add(done, s):
        last = F.try_element_at(done, F.lit(-1))
        longer = F.struct(last["first"].alias("first"), F.greatest(last["end"], s["end"]).alias("end"))
        joined = F.concat(F.slice(done, F.lit(1), F.greatest(F.size(done) - 1, F.lit(0))), F.array(longer))
        return F.when((F.size(done) > 0) & (s["first"] <= last["end"]), joined).otherwise(F.concat(done, F.array(s)))

    return F.aggregate(spans, F.array().cast(SPANS), add)


def _scanner(index):
    @F.pandas_udf(SCHEMA)
    def scan(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for series in parts:
            rows = []
            for _, group in batches([t.encode() for t in series]):
                for n, hits in index.value.scan(group):
                    merged, names = merge_hits(hits)
                    rows.append((n, [{"first": a, "end": b} for a, b in merged], names))
            yield pd.DataFrame(rows, columns=["n_words", "spans", "items"])

    return scan


def decide(found: DataFrame, share: int = 20) -> DataFrame:
    """found with n_hit, n_items, items_sha256 and contaminated (n_hit > 0 and share * n_hit >= n_words)."""
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["first"])
    return (
        found.withColumn("n_hit", n_hit)
        .withColumn("n_items", F.size("items").cast("long"))
        .withColumn("items_sha256", F.sha2(F.concat_ws(",", "items"), 256))
        .withColumn("contaminated", (F.col("n_hit") > 0) & (F.col("n_hit") * share >= F.col("n_words")))
    )


def remove_spans(docs: DataFrame, benchmark: DataFrame, **how) -> DataFrame:
    """docs whose text has lost the covered words, each span with the separators inside it; the rest is unchanged."""
    found = find_hits(docs, benchmark, **how)

    @F.pandas_udf("string")
    def cut(text: pd.Series, spans: pd.Series) -> pd.Series:
        out = []
        for t, ss in zip(text, spans):
            if t is None or not len(ss):
                out.append(t)
                continue
            raw = t.encode()
            w = words([raw], ALNUM)
            kept, at = [], 0
            for s in ss:
                kept.append(raw[at : int(w.starts[s["first"]])])
                at = int(w.ends[s["end"] - 1])
            kept.append(raw[at:])
            out.append(b"".join(kept).decode())
        return pd.Series(out, dtype=object)

    return found.withColumn("text", cut("text", "spans")).select(*docs.columns)


def remove_documents(docs: DataFrame, benchmark: DataFrame, share: int = 20, **how) -> DataFrame:
    """docs without the contaminated ones; clean documents stay as they are."""
    return decide(find_hits(docs, benchmark, **how), share).where(~F.col("contaminated")).select(*docs.columns)
