"""Secrets in texts: fixed patterns, and a token-efficiency test for the rest.

The patterns find assignments, access keys and long hex runs. Beyond them, a run of
key characters is suspect if a tokenizer's vocabulary spends many tokens on it: text
and names merge into long tokens, random strings do not. The test is made on the whole
run (dots may stand inside it), on its parts between separators, and on its stretches of
short tokens, so that readable text joined to a secret does not hide it. Letters without a digit need a lower
ratio, which long compound words stay above. Digests of a usual length and well-formed
identifiers are left alone, as is what a pattern found already.

Results for odd input: a null text counts as empty and has no spans; texts are
scanned whole; rows that repeat are reported each; an empty table gives no rows.
Offsets are code points, ends exclusive.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import re
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame

from ..shipping import ship
from .common import batches, claim, narrow

#: Kinds in the order in which equal starts are listed; "dense" is the token-efficiency test.
KINDS = ("assign", "access", "hex", "dense")
ASSIGN = re.compile(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST_ASSIGNED, LEAST_ACCESS = 6, 20
#: A run is dense if it has this many characters and fewer characters a token than RATIO, or than LETTERS without a digit.
LEAST_DENSE, RATIO, LETTERS = 20, 2.0, 1.9
#: A stretch of short tokens ends where its balance falls by this much below its best.
DROP = 8.0
PART = re.compile(r"[A-Za-z0-9]+")
LONG_CHUNK = re.compile(rf"\S{{{LEAST_DENSE},}}")
RUN = re.compile(rf"[A-Za-z0-9+/_=-](?:[A-Za-z0-9+/_=.-]*[A-Za-z0-9+/_=-])?")
#: Digests and identifiers that are no secrets: hex of usual digest lengths, UUIDs, object ids, plain numbers with separators.
KNOWN = re.compile(r"[0-9a-fA-F]{24}|[0-9a-fA-F]{32}|[0-9a-fA-F]{40}|[0-9a-fA-F]{56}|[0-9a-fA-F]{64}|[0-9a-fA-F]{96}|[0-9a-fA-F]{128}|[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}|[0-9+/_=.-]+")
INNER = re.compile(r"(?<![A-Za-z0-9])(?:[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}|[0-9a-fA-F]{128}|[0-9a-fA-F]{96}|[0-9a-fA-F]{64}|[0-9a-fA-F]{56}|[0-9a-fA-F]{40}|[0-9a-fA-F]{32}|[0-9a-fA-F]{24})(?![A-Za-z0-9])")

Span = tuple[str, int, int]
VOCABULARY = "byte_bpe_50k.tiktoken"
_encodings: dict = {}


def encoding(name: str = VOCABULARY):
    """The tiktoken encoding of a vocabulary file, once for each worker."""
    if name not in _encodings:
        from recql import _tokenizer_assets as files
        import tiktoken

        with open(files.path(name), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encodings[name] = tiktoken.Encoding("own", pat_str=files.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[name]


def pattern_spans(text: str) -> list[Span]:
    """Matches of the three patterns, leftmost and not overlapping within a kind."""
    out = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[1]) >= LEAST_ASSIGNED]
    if "AKIA" in text:
        out += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    return out + [("hex", *m.span()) for m in HEX.finditer(text)]


def _lengths(run: str, vocabulary: str) -> list[int]:
    """Characters of each token of the whole run."""
    e = encoding(vocabulary)
    return list(map(len, e.decode_tokens_bytes(e.encode_ordinary(run))))


def _is_dense(run: str, tokens: int, ratio: float) -> bool:
    if len(run) < LEAST_DENSE or KNOWN.fullmatch(run):
        return False
    return len(run) < tokens * (ratio if any(map(str.isdigit, run)) else min(ratio, LETTERS))


def _stretches(lengths: list[int], ratio: float) -> Iterator[tuple[int, int]]:
    """Character ranges whose tokens are shorter than `ratio` on balance."""
    ends = [0, *accumulate(lengths)]
    i = 0
    while i < len(lengths):
        total = best = 0.0
        j = stop = i
        while j < len(lengths):
            total += ratio - lengths[j]
            j += 1
            if total > best:
                best, stop = total, j
            if total <= 0 or total < best - DROP:
                break
        if best > 0:
            yield ends[i], ends[stop]
        i = max(stop, i + 1)


def _inside(run: str, vocabulary: str, ratio: float) -> list[tuple[int, int]]:
    """Dense parts and stretches of a run that is not dense as a whole."""
    found = [m.span() for m in PART.finditer(run) if m.end() - m.start() >= LEAST_DENSE and _is_dense(m[0], len(_lengths(m[0], vocabulary)), ratio)]
    at = 0
    for m in [*INNER.finditer(run), None]:  # between digests and identifiers
        piece = run[at : m.start() if m else len(run)]
        for a, b in _stretches(_lengths(piece, vocabulary), ratio) if len(piece) >= LEAST_DENSE else ():
            while a < b and not piece[a].isalnum():
                a += 1
            while b > a and not piece[b - 1].isalnum():
                b -= 1
            while a and piece[a - 1].isalnum():
                a -= 1
            while b < len(piece) and piece[b].isalnum():
                b += 1
            part = piece[a:b]
            if any(map(str.isdigit, part)) and _is_dense(part, len(_lengths(part, vocabulary)), ratio):
                found.append((at + a, at + b))
        at = m.end() if m else at
    out: list[tuple[int, int]] = []
    for a, b in sorted(found):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _free(taken: list[Span]):
    """Whether a range meets none of the spans."""
    starts, ends = [], []
    for a, b in sorted((a, b) for _, a, b in taken):
        if ends and a <= ends[-1]:
            ends[-1] = max(b, ends[-1])
        else:
            starts.append(a), ends.append(b)

    def free(a: int, b: int) -> bool:
        i = bisect.bisect_right(ends, a)
        return i == len(starts) or starts[i] >= b

    return free


def dense_spans(text: str, taken: list[Span], vocabulary: str = VOCABULARY, ratio: float = RATIO) -> list[Span]:
    out, free = [], _free(taken)
    for chunk in LONG_CHUNK.finditer(text):
        for m in RUN.finditer(chunk[0]):
            run, at = m[0], chunk.start() + m.start()
            if len(run) < LEAST_DENSE or KNOWN.fullmatch(run):
                continue
            if free(at, at + len(run)) and _is_dense(run, len(_lengths(run, vocabulary)), ratio):
                out.append(("dense", at, at + len(run)))
            else:
                out += [("dense", at + a, at + b) for a, b in _inside(run, vocabulary, ratio) if free(at + a, at + b)]
    return out


def ordered(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0])))


def shown(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in ordered(spans))


def find_secrets(text: str) -> tuple[list[Span], list[Span]]:
    """(pattern spans, all spans) of a text."""
    base = pattern_spans(text)
    return base, base + dense_spans(text, base)


def _scan(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    claim("secrets", bool)
    for b in batches(rows):
        found = [find_secrets(t) for t in b.column(1).to_pylist()]
        count = lambda kind: pa.array([sum(s[0] == kind for s in base) for base, _ in found], pa.int64())
        listed = [[{"kind": k, "start": s, "end": e} for k, s, e in ordered(every)] for _, every in found]
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        base = pa.array([hashlib.sha256(shown(x).encode()).hexdigest() for x, _ in found], pa.string())
        yield pa.RecordBatch.from_arrays(
            [b.column(0), count("assign"), count("access"), count("hex"), base, pa.array([shown(x) for _, x in found], pa.string()), pa.array(listed, kind)],
            names=["_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "found"],
        )


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row: id, counts by pattern, digest of the pattern spans, all
    spans as text (`spans`) and as structs (`found`)."""
    schema = "_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, found array<struct<kind:string,start:long,end:long>>"
    return narrow(docs, id_col, text_col).mapInArrow(_scan, schema).withColumnRenamed("_id", id_col)


def redacted(text: str | None, mark: str = "<REDACTED>") -> str | None:
    """The text with each secret replaced; spans that overlap are replaced as one."""
    spans = sorted((s, e) for _, s, e in find_secrets(text or "")[1])
    if not spans:
        return text
    out, at = [], 0
    for s, e in spans:
        if s >= at:
            out += [text[at:s], mark]
        at = max(at, e)
    return "".join([*out, text[at:]])


def redact_secrets(docs: DataFrame, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """`docs` with secrets replaced in their texts, lengths brought up to date; no row goes."""
    ship(docs.sparkSession)
    at = docs.columns.index(text_col)
    has = length_col if length_col in docs.columns else None

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("secrets", bool)
        for b in batches(rows):
            new = [redacted(t) for t in b.column(at).to_pylist()]
            cols = list(b.columns)
            if has:
                k = b.schema.names.index(has)
                old = b.column(at).to_pylist()
                cols[k] = pa.array([n if x is y or x == y else len(y) for n, x, y in zip(cols[k].to_pylist(), old, new, strict=True)], cols[k].type)
            cols[at] = pa.array(new, b.column(at).type)
            yield pa.RecordBatch.from_arrays(cols, schema=b.schema)

    return docs.mapInArrow(run, docs.schema)
