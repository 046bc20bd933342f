"""Secret scans: fixed patterns, and entropy of sliding windows over candidate strings."""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The base patterns, their least lengths, and the order of kinds.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
KINDS = ("assign", "access", "hex", "entropy")

#: A candidate is a run of so many of these characters, without a break.
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
WINDOW = 20
#: Bits per character that a window must reach, by character class.
THRESHOLDS = {"hex": 3.0, "alnum": 3.55, "base64": 3.75}
#: What is never a secret though it looks random. Fillers and ids in standard form are cut out of a
#: candidate wherever they stand, and what is around them is judged by itself.
FILLER = re.compile(r"(?i:example|placeholder|changeme|x{4,}|0123456789|abcdefgh)|(?<![0-9a-fA-F])[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}(?![0-9a-fA-F])")
#: Whole candidates, or parts between fillers, that are let pass: words, numbers, one character.
ALLOWED = re.compile(r"[A-Za-z]+([-_/][A-Za-z]+)*|\d+|(.)\2+", re.S)
#: Per character: outside lower-case hex, outside upper-case hex, neither letter nor digit.
_OUTSIDE = {c: (c not in "0123456789abcdef", c not in "0123456789ABCDEF", not c.isalnum()) for c in map(chr, range(128))}


def character_class(s: str) -> str:
    if re.fullmatch(r"[0-9a-f]+|[0-9A-F]+", s):
        return "hex"
    return "alnum" if s.isalnum() else "base64"


def entropy_spans(s: str, window: int = WINDOW) -> Iterator[tuple[int, int]]:
    """Maximal unions of windows whose Shannon entropy reaches the threshold of the window's class.

    The entropy is log2(w) - sum(c * log2(c)) / w over the counts of a window; one step of
    the window changes two counts and so two terms of the sum, and the counts of the
    characters outside each class.
    """
    term = [0.0, *(c * math.log2(c) for c in range(1, window + 1))]
    hexes, letters, mixed = (window * (math.log2(window) - THRESHOLDS[k] + 1e-9) for k in ("hex", "alnum", "base64"))
    counts: dict[str, int] = {}
    total, start, end = 0.0, -1, -1
    low = up = other = 0
    for i, c in enumerate(s):
        if i >= window:
            n = counts[old := s[i - window]]
            counts[old] = n - 1
            total += term[n - 1] - term[n]
            x, y, z = _OUTSIDE[old]
            low, up, other = low - x, up - y, other - z
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += term[n + 1] - term[n]
        x, y, z = _OUTSIDE[c]
        low, up, other = low + x, up + y, other + z
        if i >= window - 1 and total <= (mixed if other else letters if low and up else hexes):
            first = i - window + 1
            if start >= 0 and first > end:
                yield start, end
                start = -1
            start, end = (first if start < 0 else start), i + 1
    if start >= 0:
        yield start, end


def candidates(text: str) -> Iterator[tuple[int, str]]:
    """(start, string) of every candidate: long runs, less what the allow-list knows."""
    for m in CANDIDATE.finditer(text):
        at, run = 0, m[0]
        for cut in [*((f.start(), f.end()) for f in FILLER.finditer(run)), (len(run), len(run))]:
            part = run[at : cut[0]]
            if len(part) >= WINDOW and not ALLOWED.fullmatch(part):
                yield m.start() + at, part
            at = cut[1]


def find_secrets(text: str | None) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end) of every span, sorted; code points, end exclusive."""
    if not text:
        return []
    spans = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        spans += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= 18]
    spans += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    for at, part in candidates(text):
        spans += [(at + a, 3, at + b) for a, b in entropy_spans(part)]
    return sorted(spans)


def joined(spans: list[tuple[int, int, int]], kinds: tuple[str, ...] = KINDS) -> str:
    return ",".join(f"{kinds[k]}:{a}:{b}" for a, k, b in spans if k < len(kinds))


def scan_secrets(docs: DataFrame) -> DataFrame:
    """One row per input row: doc_id, count per base kind, and all spans as kind:start:end.

    Defined results: null and empty texts have no span; ids may be null or repeat (each row
    is scanned by itself); other columns are ignored. One pass, no shuffle.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                found = [find_secrets(t.as_py()) for t in part.column("text")]
                counts = [pa.array([sum(k == kind for _, k, _ in spans) for spans in found], pa.int64()) for kind in range(len(KINDS))]
                base = [hashlib.sha256(joined(spans, KINDS[:3]).encode()).hexdigest() for spans in found]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), *counts, pa.array(base, pa.string()), pa.array([joined(spans) for spans in found], pa.string())],
                    names=["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        run, "doc_id long, n_assign long, n_access long, n_hex long, n_entropy long, base_sha256 string, spans string"
    )
