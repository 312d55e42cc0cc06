"""Token counts and token ids of whole texts.

Batches of texts go through an Arrow function. Inside it, texts are grouped into sub-batches of about equal
bytes, long texts are cut at places where the tokenizer's pre-tokenizer always cuts as well, and each sub-batch
is encoded as one. Only lengths (or packed ids) leave the worker.

Safe boundary of a byte-level BPE with the usual contraction/letters/numbers/other/space pattern: the position
before a single space that is followed by a non-space character. A token of that pattern takes a space only as
its first character, and a run of white space gives up its last space to the word behind it.

Defined results: a null text counts as the empty text (0 tokens). Repeated rows give repeated results. An empty
table gives an empty table. Very long texts are never cut short.
"""

from __future__ import annotations

import re
import sys
import types
from array import array
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

BATCH_BYTES = 1 << 20
CHUNK_CHARS = 1 << 15
SAFE = re.compile(r" (?=[^\s\x1c-\x1f])")

# Fixed value: the pre-tokenizer pattern of the byte-level vocabulary.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from tierules import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def safe_chunks(text: str, most: int) -> list[str]:
    """text cut into parts of about `most` characters at safe spaces; a part without one stays whole."""
    if len(text) <= most:
        return [text]
    out, at = [], 0
    while len(text) - at > most:
        cut = SAFE.search(text, at + most)
        if cut is None:
            break
        out.append(text[at : cut.start()])
        at = cut.start()
    out.append(text[at:])
    return out


class ByteBpe:
    """A byte-level BPE read from a tokenizers .json file.

    ``ids(texts)`` yields little-endian uint32 ids that equal ``Tokenizer.encode(text, add_special_tokens=False)``.
    Where the file's merges are in rank order and ranks alone lead to the same merges (merges_agree; tested once by
    the driver, or here if `ranked` is None), an encoder by ranks made from the same file does the work (four to five
    times as fast on words never met before); else ``Tokenizer.encode_batch`` does.
    """

    def __init__(self, path: str, ranked: bool | None = None):
        import json

        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.splittable = (
            pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer") and not spec.get("post_processor")
            and all(not (t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"]) for t in spec.get("added_tokens", []))
        )
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.cut = re.compile("(" + "|".join(re.escape(s) for s in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        self.ranked = self._ranked(spec["model"], ranked) if self.splittable and ranked is not False else None

    def _ranked(self, model: dict, known: bool | None):
        """The same vocabulary for the rank-based library, or None if merges and ids are not in the same order."""
        import tiktoken

        symbols = byte_symbols()
        vocab = {t: i for t, i in model["vocab"].items() if t not in self.special}
        order = [vocab["".join(m.split(" ") if isinstance(m, str) else m)] for m in model["merges"]]
        if order != sorted(order) or len(order) + 256 != len(vocab) or order[0] < 256 or model.get("ignore_merges"):
            return None
        ranks = {bytes(symbols[c] for c in t): i for t, i in vocab.items()}
        if known is None:
            pairs = [tuple(bytes(symbols[c] for c in t) for t in (m.split(" ") if isinstance(m, str) else m)) for m in model["merges"]]
            if not merges_agree(ranks, {a + b: (a, b) for a, b in pairs}):
                return None
        return tiktoken.Encoding("ranked", pat_str=WORDS, mergeable_ranks=ranks, special_tokens={}).encode_ordinary_batch

    def _plain(self, chunks: list[str]) -> list[list[int]]:
        if self.ranked is not None:
            return self.ranked(chunks, num_threads=1)
        return [e.ids for e in self.tok.encode_batch_fast(chunks, add_special_tokens=False)]

    def batch(self, texts: list[str]) -> list[bytes]:
        """Packed ids of each text; the chunks of all texts form one batch."""
        if not self.splittable:
            return [array("I", e.ids).tobytes() for e in self.tok.encode_batch(texts, add_special_tokens=False)]
        chunks: list[str] = []
        plans: list[list] = []
        for t in texts:
            plan: list = []
            for s in self.cut.split(t) if self.cut is not None and self.cut.search(t) else (t,):
                if s in self.special:
                    plan.append([self.special[s]])
                else:
                    for c in safe_chunks(s, CHUNK_CHARS):
                        plan.append(len(chunks))
                        chunks.append(c)
            plans.append(plan)
        got = self._plain(chunks)
        return [b"".join([array("I", got[p] if isinstance(p, int) else p).tobytes() for p in plan]) for plan in plans]

    def ids(self, texts: list[str]) -> Iterator[bytes]:
        """Ids of each text, worked through in sub-batches of about BATCH_BYTES of UTF-8."""
        held, size = [], 0
        for t in texts:
            held.append(t)
            size += len(t) if t.isascii() else len(t.encode())
            if size >= BATCH_BYTES:
                yield from self.batch(held)
                held, size = [], 0
        if held:
            yield from self.batch(held)


def merges_agree(ranks: dict[bytes, int], parts: dict[bytes, tuple[bytes, bytes]]) -> bool:
    """Whether merging by ranks always takes the listed merges.

    Both encoders merge the adjacent pair of least rank first; one asks for the listed pair, the other for any pair
    whose bytes are a token. Take a pair that makes a token T of rank r. No merge went over the ends of T, and all
    merges of lower rank are done, so the pair is what T's bytes alone come to by merges of lower rank. So they never
    differ if each token's bytes alone come to its listed pair, which is tested here for every token.
    """
    for token, listed in parts.items():
        pieces = [token[k : k + 1] for k in range(len(token))]
        below = ranks[token]
        while len(pieces) > 2:
            rank, at = min((ranks.get(pieces[k] + pieces[k + 1], below), k) for k in range(len(pieces) - 1))
            if rank >= below:
                return False
            pieces[at : at + 2] = [pieces[at] + pieces[at + 1]]
        if tuple(pieces) != listed:
            return False
    return True


def byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies: visible Latin-1 as itself, others from U+0100 on."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {chr(b): b for b in visible}
    for n, b in enumerate([b for b in range(256) if b not in set(visible)]):
        table[chr(256 + n)] = b
    return table


class Pieces:
    """A sentencepiece model; its pieces depend on neighbours across spaces, so texts are encoded whole."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)

    def ids(self, texts: list[str]) -> Iterator[bytes]:
        for t in texts:
            yield np.asarray(self.model.encode(t, num_threads=1), "<u4").tobytes()


def encoder(path: str, ranked: bool | None = None):
    """The encoder of this process for path; kept between tasks."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    store = sys.modules.setdefault("_tierules_worker_state", types.ModuleType("_tierules_worker_state"))
    key = f"encoder:{path}"
    if not hasattr(store, key):
        setattr(store, key, Pieces(path) if path.endswith(".model") else ByteBpe(path, ranked))
    return getattr(store, key)


@cache
def by_ranks(path: str) -> bool:
    """Whether workers may encode by ranks; the driver tests all merges once."""
    return not path.endswith(".model") and ByteBpe(path).ranked is not None


def token_counter(path: str):
    """An Arrow scalar function text -> number of tokens."""
    ranked = by_ranks(path)

    @F.pandas_udf(T.LongType())
    def n_tokens(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        enc = encoder(path, ranked)
        for texts in batches:
            yield pd.Series([len(b) // 4 for b in enc.ids(["" if t is None else t for t in texts])], dtype="int64")

    return n_tokens


def count_tokens(docs: DataFrame, path: str, text_col: str = "text", limit: int = 1024, out: str = "n_tokens") -> DataFrame:
    """docs with its token count and whether it is over limit; columns named `out` and over_limit give way."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.withColumn(out, token_counter(path)(text)).withColumn("over_limit", F.col(out) > F.lit(limit))
