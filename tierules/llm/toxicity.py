"""Toxicity: subword-bag embeddings averaged into a linear softmax, trained jointly in numpy.

A word is a run of letters, lower-cased. It is the mean of the vectors of its byte n-grams (3 to 5, with word ends
marked) and of itself, all hashed into one table, so an unseen misspelling shares most vectors with the word it
stands for. A window is the mean of its words; a linear softmax reads it. Embeddings and softmax are
trained together with Adam. The label belongs to the document, not to the window, so training alternates: fit on
chosen windows, then choose again the window of each document that the model finds most toxic, and make windows
shorter from round to round as the model learns where to look.

A trained model is linear all the way from n-gram to logit, so scoring needs one float per bucket: that table (half
a MB) is what goes to the workers. A document's score is the softmax of its most toxic window, over its whole text.

Training takes a bounded, documented sample of labelled rows (`most_positive`, `most_negative`; the rows with the
smallest hashes of doc_id; `most_bytes` of text in all). Only the text is an input of a score.

Defined results: null and empty texts have no words and get the score of the bias alone. Without any labelled rows
every score is 0. Repeated rows score alike; labels that disagree on a doc_id all count. An empty table gives an
empty table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tierules.llm.wordhash import Words, batches, byte_class, mix, words

BUCKETS = 1 << 17
SIZES = (3, 4, 5)
#: words a window in each round of training; the last one is the window of scoring
WINDOWS = (40, 12, 4, 2, 2)
DIM = 6
THRESHOLD = 0.7
LEAST_WORDS = 6
FLOOR = 1e-6
VOCABULARY_STEP = 1 << 13
MOST_POSITIVE, MOST_NEGATIVE, MOST_BYTES = 1500, 3000, 32 << 20

#: letters: a-z and every byte of a longer UTF-8 sequence
LETTERS = byte_class(bytes([*range(0x00, 0x61), *range(0x7B, 0x80)]))
_GRAM_VALUES = mix(np.arange(1, 256 * max(SIZES) + 1, dtype=np.uint64) * np.uint64(0x9FB21C651E98DF25)).reshape(max(SIZES), 256)


def letters(texts: list[str]) -> Words:
    return words([t.lower().encode() for t in texts], LETTERS)


def grams(w: Words) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each n-gram size and for whole words: (bucket of each gram, its word's first gram, its number of grams)."""
    size = w.ends - w.starts
    wide = size + 2
    begin = np.zeros(len(size) + 1, np.int64)
    np.cumsum(wide, out=begin[1:])
    total = int(begin[-1])
    at = np.arange(total) - np.repeat(begin[:-1], wide)
    last = np.repeat(wide - 1, wide)
    source = np.repeat(w.starts, wide) + at - 1
    source[(at == 0) | (at == last)] = 0
    marked = np.where(at == 0, np.uint8(60), np.where(at == last, np.uint8(62), w.data[source] if len(w.data) else np.uint8(0)))
    for n in SIZES:
        if total < n:
            continue
        h = _GRAM_VALUES[0][marked[: total - n + 1]].copy()
        for k in range(1, n):
            h += _GRAM_VALUES[k][marked[k : total - n + 1 + k]]
        inside = np.flatnonzero(at[: total - n + 1] + n - 1 <= last[: total - n + 1])
        bucket = (mix(h[inside] + np.uint64(n)) & np.uint64(BUCKETS - 1)).astype(np.int64)
        count = np.maximum(wide - n + 1, 0)
        first = np.zeros(len(count) + 1, np.int64)
        np.cumsum(count, out=first[1:])
        yield bucket, first[:-1], count
    yield (w.hashes & np.uint64(BUCKETS - 1)).astype(np.int64), np.arange(len(size)), np.ones(len(size), np.int64)


def word_means(w: Words, table: np.ndarray) -> np.ndarray:
    """The mean of table (floats by bucket) over the grams of each word."""
    total = np.zeros(len(w.hashes))
    number = np.zeros(len(w.hashes), np.int64)
    for bucket, first, count in grams(w):
        run = np.zeros(len(bucket) + 1)
        np.cumsum(table[bucket], out=run[1:])
        total += run[first + count] - run[first]
        number += count
    return total / np.maximum(number, 1)


@dataclass
class Model:
    table: np.ndarray  # logit of toxic against not, by bucket
    bias: float
    window: int = WINDOWS[-1]

    def logits(self, texts: list[str]) -> np.ndarray:
        w = letters(texts)
        return self.bias + window_max(word_means(w, self.table), w.first, self.window)[0]

    def scores(self, texts: list[str]) -> np.ndarray:
        return 1.0 / (1.0 + np.exp(-np.clip(self.logits(texts), -500, 500)))


def window_max(values: np.ndarray, first: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """The largest window mean of each text and where that window starts; 0 for texts without words."""
    n = np.diff(first)
    best, where = np.zeros(len(n)), first[:-1].copy()
    run = np.zeros(len(values) + 1)
    np.cumsum(values, out=run[1:])
    short = np.flatnonzero((n > 0) & (n < window))
    best[short] = (run[first[short + 1]] - run[first[short]]) / n[short]
    for k in np.flatnonzero(n >= window).tolist():
        a, b = first[k], first[k + 1]
        means = run[a + window : b + 1] - run[a : b + 1 - window]
        i = int(np.argmax(means))
        best[k], where[k] = means[i] / window, a + i
    return best, where


def gathered_sums(rows: np.ndarray, index: np.ndarray, starts: np.ndarray, most: int = 1 << 18) -> np.ndarray:
    """Sums of rows[index] from each start to the next one, with about `most` gathered rows at a time."""
    out = np.empty((len(starts), rows.shape[1]), rows.dtype)
    ends = np.append(starts, len(index))
    a = 0
    while a < len(starts):
        b = max(a + 1, int(np.searchsorted(ends, ends[a] + most, "right")) - 1)
        out[a:b] = np.add.reduceat(rows[index[ends[a] : ends[b]]], starts[a:b] - ends[a], axis=0)
        a = b
    return out


def train(texts: list[str], labels: list[int], windows: tuple[int, ...] = WINDOWS, epochs: int = 30, seed: int = 7) -> Model:
    """Fit on whole texts with one label each."""
    y_doc = np.asarray(labels, np.int64)
    if not len(texts) or y_doc.min() == y_doc.max():
        sure = -30.0 if not len(texts) or not y_doc.max() else 30.0
        return Model(np.zeros(BUCKETS, np.float32), sure)
    rng = np.random.default_rng(seed)
    # distinct words of the sample, and the sample as positions in them; batch by batch to bound memory
    seen: dict[int, int] = {}
    spelled: list[bytes] = []
    parts, sizes = [], []
    for _, group in batches(texts):
        w = letters(group)
        hashes, one, back = np.unique(w.hashes, return_index=True, return_inverse=True)
        raw = w.data.tobytes()
        place = np.empty(len(hashes), np.int32)
        for k, (h, s, e) in enumerate(zip(hashes.tolist(), w.starts[one].tolist(), w.ends[one].tolist())):
            at = seen.setdefault(h, len(spelled))
            if at == len(spelled):
                spelled.append(raw[s:e])
            place[k] = at
        parts.append(place[back])
        sizes.append(np.diff(w.first))
    word_of, n = np.concatenate(parts), np.concatenate(sizes)
    first = np.append(0, np.cumsum(n))
    del seen, parts
    if not len(spelled):
        return Model(np.zeros(BUCKETS, np.float32), 0.0)
    # the grams' buckets word by word; some thousand words at a time to bound memory
    times = np.bincount(word_of, minlength=len(spelled))
    steps = [slice(k, min(k + VOCABULARY_STEP, len(spelled))) for k in range(0, len(spelled), VOCABULARY_STEP)]
    buckets, per_word, seen_grams = [], [], np.zeros(BUCKETS)
    for step in steps:
        some = spelled[step]
        of_word, of_gram = [], []
        for b, _, count in grams(words([b" ".join(some)], LETTERS)):
            of_word.append(np.repeat(np.arange(len(some)), count))
            of_gram.append(b)
        of_word, of_gram = np.concatenate(of_word), np.concatenate(of_gram)
        seen_grams += np.bincount(of_gram, weights=times[step][of_word], minlength=BUCKETS)
        buckets.append(of_gram[np.argsort(of_word, kind="stable")].astype(np.int32))
        per_word.append(np.bincount(of_word, minlength=len(some)))
    bucket, gram_first = np.concatenate(buckets), np.append(0, np.cumsum(np.concatenate(per_word)))
    del spelled, buckets, of_word, of_gram
    # grams of fewer than LEAST_WORDS occurrences in the sample can't be told from chance; they stay at zero
    known = seen_grams >= LEAST_WORDS

    def by_word(flat: np.ndarray) -> np.ndarray:
        """The mean of flat over the grams of each word."""
        parts = [np.add.reduceat(flat[bucket[gram_first[s.start] : gram_first[s.stop]]], gram_first[s] - gram_first[s.start]) for s in steps]
        return np.concatenate(parts) / np.diff(gram_first)

    # grams that training never meets stay at zero and so say nothing
    embed = np.zeros((BUCKETS, DIM), np.float32)
    head, bias = rng.normal(0, 1.0, (DIM, 2)).astype(np.float32), np.zeros(2, np.float32)
    state = [(np.zeros_like(p), np.zeros_like(p)) for p in (embed, head, bias)]
    step = 0
    usable = np.flatnonzero(n > 0)
    share = np.bincount(y_doc[usable], minlength=2) / max(len(usable), 1)

    def windows_at(starts: np.ndarray, docs: np.ndarray) -> list[np.ndarray]:
        return [word_of[s : min(s + window, first[d + 1])] for s, d in zip(starts.tolist(), docs.tolist())]

    def random_starts(docs: np.ndarray) -> np.ndarray:
        return first[docs] + (rng.random(len(docs)) * np.maximum(n[docs] - window + 1, 1)).astype(np.int64)

    where = None
    for r, window in enumerate(windows):
        if where is None:
            docs = np.concatenate([usable, usable, usable])
            chosen = windows_at(random_starts(docs), docs)
        else:
            clean = usable[y_doc[usable] == 0]
            docs = np.concatenate([usable, clean])
            chosen = windows_at(np.concatenate([where[usable], random_starts(clean)]), docs)
        y = y_doc[docs]
        size = np.array([len(c) for c in chosen])
        tokens = np.concatenate(chosen)
        inst_first = np.append(0, np.cumsum(size))
        inst_of = np.repeat(np.arange(len(size)), size)
        used, token = np.unique(tokens, return_inverse=True)
        counts = np.diff(gram_first)[used]
        pick = np.repeat(gram_first[used] - np.append(0, np.cumsum(counts)[:-1]), counts) + np.arange(counts.sum())
        grams_used = bucket[pick]
        word_first = np.append(0, np.cumsum(counts))[:-1]
        by_token = np.argsort(token, kind="stable")
        token_first = np.searchsorted(token[by_token], np.arange(len(used)))
        by_gram = np.argsort(grams_used, kind="stable")
        live, live_first = np.unique(grams_used[by_gram], return_index=True)
        word_of_gram = np.repeat(np.arange(len(used), dtype=np.int32), counts)[by_gram]
        del pick, by_gram
        weight = np.where(y == 1, 0.5 / max((y == 1).sum(), 1), 0.5 / max((y == 0).sum(), 1)).astype(np.float32)
        for _ in range(epochs):
            vec = gathered_sums(embed, grams_used, word_first) / counts[:, None].astype(np.float32)
            doc = np.add.reduceat(vec[token], inst_first[:-1], axis=0) / size[:, None].astype(np.float32)
            z = doc @ head + bias
            z -= z.max(axis=1, keepdims=True)
            p = np.exp(z)
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(y)), y] -= 1
            p *= weight[:, None]
            g_head, g_bias = doc.T @ p, p.sum(axis=0)
            g_doc = (p @ head.T) / size[:, None].astype(np.float32)
            g_vec = np.add.reduceat(g_doc[inst_of[by_token]], token_first, axis=0) / counts[:, None].astype(np.float32)
            g_embed = gathered_sums(g_vec, word_of_gram, live_first)
            g_embed[~known[live]] = 0
            step += 1
            pace = 0.05 * (1 - 0.9 * step / (len(windows) * epochs))
            for part, grad, (m, v), rows in ((embed, g_embed, state[0], live), (head, g_head, state[1], slice(None)), (bias, g_bias, state[2], slice(None))):
                m[rows] = 0.9 * m[rows] + 0.1 * grad
                v[rows] = 0.99 * v[rows] + 0.01 * grad * grad
                part[rows] -= pace * (m[rows] / (1 - 0.9**step)) / (np.sqrt(v[rows] / (1 - 0.99**step)) + FLOOR)
        toward = head[:, 1] - head[:, 0]
        flat = (embed @ toward).astype(np.float64)
        best, where = window_max(by_word(flat)[word_of], first, windows[min(r + 1, len(windows) - 1)])
    model = Model((embed @ toward).astype(np.float32), 0.0, windows[-1])
    return _calibrate(model, best[usable], y_doc[usable])


def _calibrate(model: Model, best: np.ndarray, y: np.ndarray) -> Model:
    """Scale and shift the logits of the chosen windows by a one-variable logistic fit (balanced classes)."""
    a, c = 1.0, 0.0
    mean, spread = best.mean(), best.std() + 1e-9
    x = (best - mean) / spread
    weight = np.where(y == 1, 0.5 / max((y == 1).sum(), 1), 0.5 / max((y == 0).sum(), 1))
    for _ in range(200):
        p = 1 / (1 + np.exp(-np.clip(a * x + c, -500, 500)))
        g, h = weight * (p - y), weight * p * (1 - p) + 1e-12
        ga, gc = (g * x).sum() + 1e-3 * a, g.sum()
        haa, hac, hcc = (h * x * x).sum() + 1e-3, (h * x).sum(), h.sum() + 1e-9
        det = haa * hcc - hac * hac
        a, c = a - (hcc * ga - hac * gc) / det, c - (haa * gc - hac * ga) / det
    return Model((model.table * (a / spread)).astype(np.float32), float(c - a * mean / spread), model.window)


def held_out(doc_id):
    """Rows whose labels must not be learned from."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 3 == 1, F.lit(False))


def training_sample(
    docs: DataFrame, labels: DataFrame, most_positive: int = MOST_POSITIVE, most_negative: int = MOST_NEGATIVE, most_bytes: int = MOST_BYTES
) -> tuple[list[str], list[int]]:
    """Whole texts and labels of a sample bounded in rows and bytes; only its ids and then its rows come to the driver.

    Rows go in by the hash of doc_id, those of more than a hundredth of most_bytes last, while the bytes last.
    """
    marked = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out("doc_id")).select(F.col("doc_id").alias("label_id"), F.col("toxic").cast("int").alias("label"))
    ids = None
    for label, most in ((1, most_positive), (0, most_negative)):
        part = marked.where(F.col("label") == label).orderBy(F.xxhash64("label_id"), "label_id").limit(most)
        ids = part if ids is None else ids.unionByName(part)
    chosen = docs.select("doc_id", F.col("text").alias("sample_text")).join(F.broadcast(ids), F.col("doc_id") == F.col("label_id")).where(F.col("sample_text").isNotNull())
    size = F.octet_length("sample_text")
    order = (size > most_bytes // 100, F.xxhash64("doc_id"), F.xxhash64("sample_text"))
    # a doc_id that repeats without bound still gives a bounded sample; the window has at most its rows
    sized = chosen.select("label", "sample_text", size.alias("size"), F.struct(*order).alias("place")).orderBy("place").limit(most_positive + most_negative)
    taken = sized.withColumn("sum", F.sum("size").over(Window.partitionBy(F.lit(0)).orderBy("place").rowsBetween(Window.unboundedPreceding, 0)))
    rows = taken.where(F.col("sum") <= most_bytes).select("sample_text", "label").collect()
    return [r["sample_text"] for r in rows], [r["label"] for r in rows]


def fit(docs: DataFrame, labels: DataFrame, **sample) -> Model:
    return train(*training_sample(docs, labels, **sample))


def score(docs: DataFrame, model: Model, text_col: str = "text", out: str = "score") -> DataFrame:
    """docs with the score of each whole text."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in parts:
            got = np.zeros(len(texts))
            values = texts.tolist()
            for first, group in batches(values):
                got[first : first + len(group)] = sent.value.scores(group)
            yield pd.Series(got)

    return docs.withColumn(out, run(F.coalesce(F.col(text_col), F.lit(""))))
