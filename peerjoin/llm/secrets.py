"""Secret scans: fixed patterns, and strings whose windows are too random for their kind of characters.

Fixed kinds (assign, access, hex) are regular expressions, run on a text only where a fast look shows that they could
match. The entropy kind takes candidate strings (runs of [A-Za-z0-9+/_=-]), sorts each into the narrowest character class
that holds it (hex, alphanumeric, base64) and slides a window of WINDOW characters over it: the counts of characters,
and with them the sum of c * log2(c), change by one character in and one out a step. A candidate is a secret if some
window's Shannon entropy reaches its class's threshold, unless an allow rule (identifiers of fixed form, paths, words)
takes it off, or it overlaps a span of a fixed kind. Parts with a placeholder word are cut out and the rest is judged.

Defined cases: a null text counts as empty and has no spans. Offsets count code points, ends are exclusive. An empty
table gives no rows; other columns are ignored, whatever their names; repeated rows give repeated results; texts are
scanned whole, however long.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import doc_text, lean, spare_name, table, text_bytes, text_slices

#: Kinds in the order in which spans of equal start are listed, and their patterns.
KINDS = ("assign", "access", "hex", "entropy")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile("AKIA[A-Z0-9]+")
HEX = re.compile("[0-9a-f]+")
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
LEAST = {"assign": 8, "access": 16, "hex": 32}
CANDIDATE = re.compile("[A-Za-z0-9+/_=-]{20,}")
WINDOW = 20
#: Bits a character that a window must reach, by class. A window of 20 has log2(20) = 4.32 at most, of hex digits 3.92.
THRESHOLDS = {"hex": 3.2, "alphanumeric": 3.7, "base64": 3.8}
#: A part of a path or slug: words of bounded length in one case, capitalised or in camel case (words of three letters or more), then a short number.
_SEGMENT = "(?:[A-Z]?[a-z]{0,24}|[A-Z]{0,24}|[A-Z]?[a-z]{2,24}(?:[A-Z][a-z]{2,24})+)[0-9]{0,4}"
#: Allowed strings: identifiers of fixed form, paths and slugs of plain words, one letter case without digits.
ALLOWED = tuple(
    re.compile(p)
    for p in (
        r"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}",
        r"[0-9=_+/-]+",
        r"[A-Z]?[a-z]+([-_/=+][A-Z]?[a-z]*)*",
        r"[a-z]+",
        r"[A-Z]+([-_/=+][A-Z]*)*",
        rf"/?({_SEGMENT}[-_/=])*{_SEGMENT}",
    )
)
#: A part between = and / with one of these words is a placeholder; it takes off that part alone.
PLACEHOLDER = re.compile("example|sample|placeholder|changeme|dummy|xxxx|your[-_]", re.IGNORECASE)
_TERM = [0.0, *(c * math.log2(c) for c in range(1, WINDOW + 1))]


def character_class(s: str) -> str:
    if re.fullmatch("[0-9a-f]+|[0-9A-F]+", s):
        return "hex"
    return "alphanumeric" if s.isalnum() else "base64"


def window_entropies(s: str, window: int = WINDOW) -> Iterator[float]:
    """Shannon entropy of each window of s, from counts kept up to date."""
    counts: dict[str, int] = {}
    total = 0.0
    for i, c in enumerate(s):
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += _TERM[n + 1] - _TERM[n]
        if i >= window:
            out = s[i - window]
            n = counts[out]
            counts[out] = n - 1
            total += _TERM[n - 1] - _TERM[n]
        if i >= window - 1:
            yield math.log2(window) - total / window


def is_random(s: str) -> bool:
    if any(p.fullmatch(s) for p in ALLOWED):
        return False
    limit = THRESHOLDS[character_class(s)]
    return any(e >= limit for e in window_entropies(s))


def random_parts(s: str) -> Iterator[tuple[int, int]]:
    """Begin and end of what is random in a candidate: all of it, or what its placeholder parts leave between them."""
    begin = 0
    for part in [*re.finditer("[^=/]+", s), None]:
        if part is None or PLACEHOLDER.search(part[0]):
            end = part.start() if part else len(s)
            if end - begin >= WINDOW and is_random(s[begin:end]):
                yield begin, end
            begin = part.end() if part else end


def scan(text: str, hints: tuple[bool, bool, bool, bool] = (True, True, True, True)) -> list[tuple[str, int, int]]:
    """(kind, start, end) by start, then kind. hints: which kinds could occur."""
    spans = []
    if hints[0]:
        spans += [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    if hints[1]:
        spans += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST["access"]]
    if hints[2]:
        spans += [("hex", m.start(), m.end()) for m in HEX.finditer(text) if m.end() - m.start() >= LEAST["hex"]]
    if hints[3]:
        # Candidates come in order, and spans are passed over as they end: one sweep over both.
        taken, at, reach = sorted((a, b) for _, a, b in spans), 0, 0
        for m in CANDIDATE.finditer(text):
            while at < len(taken) and taken[at][0] < m.end():
                reach = max(reach, taken[at][1])
                at += 1
            if reach <= m.start():
                spans += [("entropy", m.start() + a, m.start() + b) for a, b in random_parts(m[0])]
    return sorted(spans, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def long_runs(data: np.ndarray, offsets: np.ndarray, allowed: np.ndarray, least: int) -> np.ndarray:
    """Whether each text has `least` bytes in a row of the allowed ones."""
    n = len(data)
    inside = np.zeros(n + 1, bool)
    inside[:-1] = allowed[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.r_[False, inside[:-1]]
    begins = np.flatnonzero(inside & (~before | edge))
    ends = np.flatnonzero(before & (~inside | edge))
    out = np.zeros(len(offsets) - 1, bool)
    out[np.searchsorted(offsets, begins[ends - begins >= least], side="right") - 1] = True
    return out


def _byte_set(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars.encode())] = True
    return out


_LOWER = "abcdefghijklmnopqrstuvwxyz"
_HEX_BYTES = _byte_set("0123456789abcdef")
_CANDIDATE_BYTES = _byte_set(_LOWER + _LOWER.upper() + "0123456789+/_=-")


def find_secrets(docs: DataFrame) -> DataFrame:
    """doc_id, found: array of (kind, start, end)."""

    def run(batches):
        for b in text_slices(batches):
            data, offsets = text_bytes(b.column("text"))
            hex_, candidate = long_runs(data, offsets, _HEX_BYTES, LEAST["hex"]), long_runs(data, offsets, _CANDIDATE_BYTES, WINDOW)
            found = []
            for i, text in enumerate(b.column("text").to_pylist()):
                low = text.lower()
                assign = (":" in text or "=" in text) and any(w in low for w in ASSIGN_WORDS)
                found.append([dict(zip(("kind", "start", "end"), s)) for s in scan(text, (assign, "AKIA" in text, bool(hex_[i]), bool(candidate[i])))])
            kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(found, kind)], ["doc_id", "found"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, found array<struct<kind:string,start:long,end:long>>")


def redact(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """docs with every span in its text replaced by mark; null texts stay null."""
    id_, spans = spare_name(docs, "own_id", "spans")
    found = find_secrets(docs.where(F.col("text").isNotNull())).where(F.size("found") > 0).select(F.col("doc_id").alias(id_), F.col("found").alias(spans)).dropDuplicates([id_])
    joined = docs.join(found, F.col("doc_id").eqNullSafe(F.col(id_)), "left")
    cut = F.aggregate(
        spans,
        F.struct(F.lit("").alias("out"), F.lit(0).cast("long").alias("at")),
        lambda s, x: F.struct(
            F.when(x["start"] >= s["at"], F.concat(s["out"], F.substring(F.col("text"), s["at"].cast("int") + 1, (x["start"] - s["at"]).cast("int")), F.lit(mark))).otherwise(s["out"]).alias("out"),
            F.greatest(s["at"], x["end"]).alias("at"),
        ),
        lambda s: F.concat(s["out"], F.substring(F.col("text"), s["at"].cast("int") + 1, F.length("text"))),
    )
    return joined.withColumn("text", F.coalesce(cut, F.col("text"))).select(*docs.columns)


def op7_secret_scan(spark, sf_dir: str) -> DataFrame:
    spans = lambda kinds: F.array_join(F.transform(kinds, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter("found", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = F.filter("found", lambda x: x["kind"] != "entropy")
    return find_secrets(table(spark, sf_dir, "documents")).select("doc_id", *map(count, KINDS[:3]), F.sha2(spans(base).cast("binary"), 256).alias("base_sha256"), spans(F.col("found")).alias("spans"))
