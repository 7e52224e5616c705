"""Secret scan with multipart credential linking.

Fixed patterns give the base spans of each whole text. Weak parts (identifiers, endpoints, unlabelled
key material) are intervals; they are joined with complementary parts whose gap is within a scope by a
sweep over the sorted intervals of the text, and are reported only when such a part exists.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The kinds in order, their patterns, and the least lengths.
KINDS = ("assign", "access", "hex", "identifier", "endpoint", "weak")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST_ASSIGNED = 6
#: Weak parts.
IDENTIFIER = re.compile(r"""(?:user(?:name)?|login|account(?:_id)?|client_?id)["']?\x20*[:=]\x20*["']?[A-Za-z0-9@._-]{3,}""", re.IGNORECASE | re.ASCII)
ENDPOINT = re.compile(r"""[a-z][a-z0-9+.-]{1,15}://[^\s"'<>]+|\b(?:host|endpoint|server)["']?\x20*[:=]\x20*["']?[A-Za-z0-9.-]{4,}(?::\d+)?""", re.ASCII)
MATERIAL = re.compile(r"(?<![A-Za-z0-9/+_-])[A-Za-z0-9/+_-]{20,}={0,2}(?![A-Za-z0-9/+_=-])")
SCOPE = 240

Span = tuple[int, int, str]


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each kind; assignments with short values are dropped."""
    found = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST_ASSIGNED]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text)]
    return found + [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]


def _mixed(token: str) -> bool:
    return any(c.isdigit() for c in token) and any(c.islower() for c in token) and any(c.isupper() for c in token)


class _Intervals:
    """Sorted intervals of one side of the join."""

    def __init__(self, spans: list[Span]):
        self.spans = sorted(spans)
        self.starts = [s for s, _, _ in self.spans]
        self.ends: list[int] = []
        for _, e, _ in self.spans:  # the furthest end so far: sorted too
            self.ends.append(max(e, self.ends[-1] if self.ends else e))

    def near(self, span: Span, scope: int) -> bool:
        """Whether an interval begins at most ``scope`` after the span's end and ends at most that before its start."""
        i = bisect_left(self.starts, span[1] + scope + 1)
        return i > 0 and self.ends[i - 1] >= span[0] - scope


def linked_spans(text: str, base: list[Span], scope: int = SCOPE) -> list[Span]:
    """Weak parts with a complementary part in scope: identifier or endpoint with a secret, key material with an identifier, access key or endpoint."""
    endpoints = [(m.start(), m.end(), "endpoint") for m in ENDPOINT.finditer(text)] if "://" in text or "host" in text or "endpoint" in text or "server" in text else []
    identifiers = [(m.start(), m.end(), "identifier") for m in IDENTIFIER.finditer(text)]
    access = [s for s in base if s[2] == "access"]
    if not (endpoints or identifiers or access):
        return []
    taken = _Intervals(base + endpoints + identifiers)
    weak = [s for m in MATERIAL.finditer(text) if _mixed(m[0]) and not taken.near(s := (m.start(), m.end(), "weak"), -1)]
    names = _Intervals(endpoints + identifiers + access)
    kept = [s for s in weak if names.near(s, scope)]
    secrets = _Intervals([s for s in base if s[2] != "access"] + kept)
    return kept + [s for s in endpoints + identifiers if secrets.near(s, scope)]


def ordered(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in ordered(spans))


def redacted(text: str, spans: list[Span]) -> str:
    """The text with every maximal covered stretch replaced by the kind of its first span."""
    out, at = [], 0
    for s, e, k in ordered(spans):
        if s >= at:
            out += [text[at:s], f"[{k.upper()}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", scope: int = SCOPE, keep: bool = False) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, redacted (null where nothing is found) of each row.

    With ``keep`` the input's columns come first and the text is the redacted one. Offsets are code
    points. A null text counts as empty and stays null; each row stands alone, so ties, repeated
    rows, empty tables and further columns need no rule.
    """
    names = ["n_assign", "n_access", "n_hex", "base_sha256", "spans", "redacted"]
    types = [T.LongType()] * 3 + [T.StringType()] * 3
    rows = docs if keep else docs.select(key, text)
    heads = list(rows.schema.fields) if keep else [rows.schema[key]]
    schema = T.StructType(heads + [T.StructField(f"__{n}" if keep else n, t) for n, t in zip(names, types, strict=True)])
    place = rows.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 1000):
                part, out = batch.slice(start, 1000), []
                for value in part.column(place):
                    t = value.as_py() or ""
                    base = base_spans(t)
                    every = base + linked_spans(t, base, scope)
                    count = lambda k, base=base: sum(s[2] == k for s in base)
                    out.append((count("assign"), count("access"), count("hex"), hashlib.sha256(joined(base).encode()).hexdigest(), joined(every), redacted(t, every) if every else None))
                columns = [pa.array(c, pa.int64() if i < 3 else pa.string()) for i, c in enumerate(zip(*out, strict=True))]
                yield pa.RecordBatch.from_arrays((part.columns if keep else [part.column(0)]) + columns, names=schema.names)

    return rows.mapInArrow(run, schema)


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with all reported spans replaced in the text; rows without findings are unchanged."""
    found = scan(docs, text=text, keep=True)
    clean = F.coalesce("__redacted", text)
    out = found.withColumn(text, clean)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__redacted").isNull(), F.col("n_chars")).otherwise(F.length(text).cast(docs.schema["n_chars"].dataType)))
    return out.select(*docs.columns)
