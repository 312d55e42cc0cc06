"""Secret scans: fixed shapes, and windows of high Shannon entropy in candidate strings.

Fixed shapes: assignments to a credential name, access key ids and long hexadecimal runs. Beside them, every
candidate string (a run of letters, digits and + / _ - =) is read with a sliding window. The window's character
counts change by one in and one out per step, so its entropy is updated, not recomputed. Each character class
(hexadecimal, base 64, one case of letters with digits) has a window length and a threshold of its own; overlapping
windows above it join to one span. Base 64 is for candidates with a digit and letters of both cases; of the others
the runs of one case and digits are read, and what has no digit, or both cases without a digit, has no class. The allow list suppresses candidates that are known to be harmless: identifiers in the usual 8-4-4-4-12
form, runs of one case of letters without digits, plain numbers, paths and words joined by dashes or underscores.

Spans are code points, end exclusive. Of an entropy span that overlaps fixed-shape spans the parts outside of these are kept.

Defined results: a null or empty text has no spans. Repeated rows give repeated results. Texts are never cut.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("assign", "access", "hex", "entropy_hex", "entropy_base64", "entropy_single")

# The shapes and their least lengths.
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LEAST, ACCESS_LEAST = 12, 18

CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
#: class: (window, bits a character)
ENTROPY = {"entropy_hex": (32, 3.0), "entropy_base64": (24, 4.0), "entropy_single": (24, 3.6)}
#: letters of one case and digits, at least one of each (base 32, base 36)
SINGLE = re.compile(r"(?<![A-Za-z0-9])(?=[A-Z]*[0-9]|[a-z]*[0-9])(?=[0-9]*[A-Za-z])(?:[A-Z0-9]{20,}|[a-z0-9]{20,})(?![A-Za-z0-9])")
ALLOW = (
    re.compile(r"[0-9A-Fa-f]{8}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{12}"),
    re.compile(r"[+=_/-]*+[0-9][0-9+=_/-]*"),
    # each part can match in one way only, so a long slug takes one pass
    re.compile(r"/?(?:[A-Z]?[a-z]++(?:[-_/=+]++|$))++"),
    re.compile(r"(?:[A-Z]++(?:[-_/=+]++|$))++"),
)
_HEX_ONLY = re.compile(r"[0-9A-Fa-f]+")

#: n * log2(n) for the counts in a window
_NLOGN = [0.0, *(n * math.log2(n) for n in range(1, 257))]


def high_windows(s: str, window: int, bits: float) -> list[tuple[int, int]]:
    """Joined spans of s covered by windows whose entropy is at least `bits` a character; s shorter than a window is one."""
    n = min(window, len(s))
    if n == 0:
        return []
    counts: dict[str, int] = {}
    total = 0.0  # sum of c * log2(c); entropy = log2(n) - total / n
    for c in s[:n]:
        k = counts.get(c, 0)
        total += _NLOGN[k + 1] - _NLOGN[k]
        counts[c] = k + 1
    # a shorter string can't reach the threshold of a full window, so it is held against its own most
    most = (math.log2(n) - bits * math.log2(n) / math.log2(window)) * n + 1e-9
    spans: list[list[int]] = []
    for i in range(len(s) - n + 1):
        if i:
            out, new = s[i - 1], s[i + n - 1]
            if out != new:
                k = counts[out]
                total += _NLOGN[k - 1] - _NLOGN[k]
                counts[out] = k - 1
                k = counts.get(new, 0)
                total += _NLOGN[k + 1] - _NLOGN[k]
                counts[new] = k + 1
        if total <= most:
            if spans and i <= spans[-1][1]:
                spans[-1][1] = i + n
            else:
                spans.append([i, i + n])
    return [(a, b) for a, b in spans]


def entropy_spans(text: str) -> Iterator[tuple[str, int, int]]:
    for m in CANDIDATE.finditer(text):
        s = m.group()
        if any(a.fullmatch(s) for a in ALLOW):
            continue
        if _HEX_ONLY.fullmatch(s):
            kind = "entropy_hex"
            if s.isdigit() or s.isalpha():
                continue
        else:
            kind = "entropy_base64"
            # keys mix digits with both cases of letters, or are whole runs of one case and digits
            if not (any(c.isdigit() for c in s) and any(c.islower() for c in s) and any(c.isupper() for c in s)):
                for run in SINGLE.finditer(s):
                    for a, b in high_windows(run.group(), *ENTROPY["entropy_single"]):
                        yield "entropy_single", m.start() + run.start() + a, m.start() + run.start() + b
                continue
        for a, b in high_windows(s, *ENTROPY[kind]):
            yield kind, m.start() + a, m.start() + b


def base_spans(text: str) -> list[tuple[str, int, int]]:
    found = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end() - m.start(2) >= ASSIGN_LEAST]
    if "AKIA" in text:
        found += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    found += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    return found


def outside(span: tuple[str, int, int], base: list[tuple[str, int, int]], text: str) -> Iterator[tuple[str, int, int]]:
    """What the base spans, sorted by start, leave of a span; a rest without a letter or digit is none."""
    kind, at, end = span
    for _, a, b in [*base, ("", end, end)]:
        a = min(a, end)
        if a > at and any(c.isalnum() for c in text[at:a]):
            yield kind, at, a
        at = max(at, b)


def scan_text(text: str | None) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """(fixed-shape spans, all spans), each by start, then kind in the order of KINDS."""
    if not text:
        return [], []
    order = KINDS.index
    base = sorted(base_spans(text), key=lambda s: (s[1], order(s[0]), s[2]))
    more = [rest for s in entropy_spans(text) for rest in outside(s, base, text)]
    return base, sorted(base + more, key=lambda s: (s[1], order(s[0]), s[2]))


SPAN = "array<struct<kind:string,start:long,end:long>>"


def find_secrets(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with base and spans, arrays of (kind, start, end)."""

    @F.pandas_udf(f"base {SPAN}, spans {SPAN}")
    def scan(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        def as_rows(spans):
            return [{"kind": k, "start": a, "end": b} for k, a, b in spans]

        for texts in parts:
            yield pd.DataFrame([tuple(map(as_rows, scan_text(t))) for t in texts], columns=["base", "spans"])

    plain = docs.drop("base", "spans")
    kept = [c for c in plain.columns if c != "_found"]
    return plain.select(*kept, scan(F.coalesce(F.col(text_col), F.lit(""))).alias("_found")).select(*kept, "_found.*")


def joined(spans):
    """kind:start:end of each span, comma-joined."""
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def redact(docs: DataFrame, text_col: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """docs with every span of text_col replaced by `mark` (overlapping spans count as one)."""

    @F.pandas_udf("string")
    def cut(texts: pd.Series) -> pd.Series:
        out = []
        for t in texts:
            spans = scan_text(t)[1]
            if not spans:
                out.append(t)
                continue
            kept, at = [], 0
            for _, a, b in spans:
                if a >= at:
                    kept += [t[at:a], mark]
                at = max(at, b)
            out.append("".join(kept) + t[at:])
        return pd.Series(out, dtype=object)

    return docs.withColumn(text_col, cut(F.col(text_col)))


def base_digest(spans: list[tuple[str, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
