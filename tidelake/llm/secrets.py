"""Secret scan: base patterns and a token-efficiency test.

A string that a byte-pair vocabulary cuts into many short tokens looks random. Candidate runs of key characters
that mix letters and digits are encoded with tiktoken; fewer than ``ratio`` characters for a token adds a span, unless
the run is a known digest or identifier (hex of a digest's length, UUID) or touches a base span.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The base patterns.
ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
KINDS = ("assign", "access", "hex", "token")

_ASSIGN = re.compile(ASSIGN, re.IGNORECASE | re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")  # a run that is too short has no longer match inside
_HEX = re.compile(r"[0-9a-f]{24,}")
_NAMES = re.compile(r"passw|secret|token|api_?key", re.IGNORECASE | re.ASCII)
_RUN = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}")
_DIGEST = re.compile(r"(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128})", re.IGNORECASE)
_UUID = re.compile(r"[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}", re.IGNORECASE)


@lru_cache(2)
def encoder(ranks_path: str, pattern: str):
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the base patterns, leftmost and non-overlapping for each kind."""
    out = [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text)] if "AKIA" in text else []
    if _NAMES.search(text):
        out += [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    return out + [(m.start(), m.end(), "hex") for m in _HEX.finditer(text)]


def looks_random(run: str, enc, ratio: float) -> bool:
    if not (re.search(r"\d", run) and re.search(r"[A-Za-z]", run)) or _DIGEST.fullmatch(run) or _UUID.fullmatch(run):
        return False
    return len(run) < ratio * len(enc.encode_ordinary(run))


def all_spans(text: str | None, enc, ratio: float) -> list[tuple[int, int, str]]:
    """Base and added spans of a whole text by start, then kind in the order of ``KINDS``."""
    if not text:
        return []
    base = base_spans(text)
    taken = sorted((a, b) for a, b, _ in base)
    added, at, reach = [], 0, 0  # reach: the furthest end of the base spans that start before the run's end
    for m in _RUN.finditer(text):
        a, b = m.span()
        while at < len(taken) and taken[at][0] < b:
            reach = max(reach, taken[at][1])
            at += 1
        if reach <= a and looks_random(m[0], enc, ratio):
            added.append((a, b, "token"))
    return sorted(base + added, key=lambda s: (s[0], KINDS.index(s[2])))


def _join(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


_OUT = pa.schema([("doc_id", pa.int64()), ("spans", pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))), ("masked", pa.string())])


def _scan(ranks_path: str, pattern: str, ratio: float, digest: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks_path, pattern)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part, rows = batch.slice(at, 256), []
                for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    spans = all_spans(text, enc, ratio)
                    if digest:
                        base = [s for s in spans if s[2] != "token"]
                        n = [sum(s[2] == k for s in base) for k in KINDS[:3]]
                        rows.append((doc_id, *n, hashlib.sha256(_join(base).encode()).hexdigest(), _join(spans)))
                    else:
                        rows.append((doc_id, [{"kind": k, "start": a, "end": b} for a, b, k in spans], mask(text, spans)))
                schema = _DIGESTS if digest else _OUT
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return run


_DIGESTS = pa.schema([("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS[:3]), ("base_sha256", pa.string()), ("spans", pa.string())])


def mask(text: str | None, spans) -> str | None:
    """The text with every span replaced by ``[SECRET]``, overlapping spans as one."""
    if not text or not spans:
        return text
    out, at = [], 0
    for a, b, _ in spans:
        if a >= at:
            out += [text[at:a], "[SECRET]"]
        at = max(at, b)
    return "".join(out) + text[at:]


def find_secrets(docs: DataFrame, ranks_path: str, pattern: str, ratio: float = 2.0, id_col: str = "doc_id", text_col: str = "text", digest: bool = False) -> DataFrame:
    """One row per input row: ``doc_id``, ``spans`` (kind, start, end; code points, end exclusive) and ``masked`` text.

    ``digest=True`` returns counts, a hash of the base spans and the joined spans instead. Null and empty texts have no
    spans; repeated rows are scanned each; an empty table gives an empty result. Texts are scanned whole.
    """
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    types = {"doc_id": "long", "spans": "string" if digest else "array<struct<kind:string,start:long,end:long>>"}
    schema = _DIGESTS if digest else _OUT
    ddl = ", ".join(f"{f.name} {types.get(f.name, 'long' if f.type == pa.int64() else 'string')}" for f in schema)
    return slim.mapInArrow(_scan(ranks_path, pattern, ratio, digest), ddl)
