"""Secrets: single credentials by their form, and weak parts only where complementary parts stand together."""

from __future__ import annotations

import bisect
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import as_texts, slices

#: Kinds of the base, in the order in which they are listed at one start.
BASE = ("assign", "access", "hex")
ADDED = ("linked_identifier", "linked_secret", "linked_endpoint")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{16,}")
_USER = re.compile(r"""(?:user(?:name)?|login|client_?id|access_?key_?id|account)["']?\x20*[:=]\x20*["']?([A-Za-z0-9@._-]{3,64})""", re.I | re.A)
_WEAK_SECRET = re.compile(r"""(?:pass(?:word|wd|phrase)?|pwd|secret|token|api_?key|credential)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]{6,})""", re.I | re.A)
_ENDPOINT = re.compile(r"""(?:[a-z][a-z0-9+.-]{1,15}://[A-Za-z0-9.-]+(?::[0-9]{1,5})?|(?:host|server|endpoint|hostname)["']?\x20*[:=]\x20*["']?[A-Za-z0-9.-]{4,}(?::[0-9]{1,5})?)""", re.I | re.A)
#: What must stand in a text, in any case, for a weak part to be possible; each is a fixed string, so this is a fast scan.
_USER_CUE, _SECRET_CUE, _ENDPOINT_CUE = re.compile(r"user|login|client|access|account", re.I | re.A), re.compile(r"pass|pwd|secret|token|api_?key|credential", re.I | re.A), re.compile(r"://|host|server|endpoint", re.I | re.A)
#: Code points that parts of one credential may lie apart, within one scope.
REACH = 200
Span = tuple[int, int]


def base_spans(text: str) -> dict[str, list[Span]]:
    """Leftmost matches of each kind that don't overlap; those that fail their length are dropped, not retried."""
    return {
        "assign": [m.span() for m in _ASSIGN.finditer(text) if len(m[2]) >= 12] if _SECRET_CUE.search(text) else [],
        "access": [m.span() for m in _ACCESS.finditer(text) if m.end() - m.start() >= 18] if "AKIA" in text else [],
        "hex": [m.span() for m in _HEX.finditer(text)],
    }


def parts(text: str, base: dict[str, list[Span]]) -> dict[str, list[Span]]:
    """Identifiers, secrets and endpoints, weak ones too: nothing of these is a finding by itself."""
    identifier = list(base["access"])
    if _USER_CUE.search(text):
        identifier += [m.span(1) for m in _USER.finditer(text)]
    secret = [*base["assign"], *base["hex"]]
    if _SECRET_CUE.search(text):
        secret += [m.span(1) for m in _WEAK_SECRET.finditer(text)]
    endpoint = [m.span() for m in _ENDPOINT.finditer(text)] if _ENDPOINT_CUE.search(text) else []
    return {"linked_identifier": sorted(set(identifier)), "linked_secret": sorted(set(secret)), "linked_endpoint": sorted(set(endpoint))}


def scopes(text: str) -> list[int]:
    """Where each scope begins: paragraphs, cut at empty lines."""
    return [0, *(m.end() for m in re.finditer(r"\n[\x20\t\r]*\n", text))]


def link(text: str, found: dict[str, list[Span]], reach: int = REACH) -> dict[str, list[Span]]:
    """Interval join: parts of one scope whose gap is at most ``reach``, kept where a secret meets an identifier or an endpoint.

    Each secret looks up the parts that begin soon after it in the sorted starts and those that end shortly before it in the sorted
    ends, so that the cost follows the parts and the links, however long a part is. A part that overlaps the secret itself isn't its complement.
    """
    out: dict[str, list[Span]] = {kind: [] for kind in ADDED}
    secrets = found["linked_secret"]
    if not secrets or not (found["linked_identifier"] or found["linked_endpoint"]):
        return out
    cuts = scopes(text)
    of = lambda span: bisect.bisect_right(cuts, span[0])
    for kind in ("linked_identifier", "linked_endpoint"):
        own = found[kind]
        if not own:
            continue
        by_end = sorted(own, key=lambda span: (span[1], span[0]))
        starts, ends = [s for s, _ in own], [e for _, e in by_end]
        hit: set[Span] = set()
        for secret in secrets:
            after = own[bisect.bisect_left(starts, secret[1]) : bisect.bisect_right(starts, secret[1] + reach)]
            before = by_end[bisect.bisect_left(ends, secret[0] - reach) : bisect.bisect_right(ends, secret[0])]
            near = [x for x in (*before, *after) if of(x) == of(secret)]
            if near:
                hit.update(near)
                out["linked_secret"].append(secret)
        out[kind] = sorted(hit)
    out["linked_secret"] = sorted(set(out["linked_secret"]))
    return out


def find(text: str) -> tuple[dict[str, list[Span]], dict[str, list[Span]]]:
    base = base_spans(text)
    return base, link(text, parts(text, base))


def render(found: dict[str, list[Span]], kinds: tuple[str, ...]) -> str:
    order = {kind: i for i, kind in enumerate(kinds)}
    rows = sorted((s, order[kind], e, kind) for kind in kinds for s, e in found.get(kind, ()))
    return ",".join(f"{kind}:{s}:{e}" for s, _, e, kind in rows)


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def secret_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of the three base kinds, a digest of their spans, and all spans with the linked parts, for every row.

    Null and empty texts hold nothing (digest of the empty string). One row for each row, null ids stay; an empty table
    gives none; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "t"):
            counts, digests, spans = {kind: [] for kind in BASE}, [], []
            for text in as_texts(batch.column("t")):
                base, linked = find(text)
                for kind in BASE:
                    counts[kind].append(len(base[kind]))
                digests.append(hashlib.sha256(render(base, BASE).encode()).hexdigest())
                spans.append(render(base | linked, (*BASE, *ADDED)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(counts[k], pa.int64()) for k in BASE), pa.array(digests, pa.string()), pa.array(spans, pa.string())], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, SCHEMA)


def redacted(text: str, mark: str = "[secret]") -> str:
    """The text with every secret replaced: base findings and linked secrets; overlapping spans become one mark."""
    base, linked = find(text)
    out, done = [], 0
    spans = sorted([*(s for kind in BASE for s in base[kind]), *linked["linked_secret"]])
    at = 0
    while at < len(spans):
        start, end = spans[at]
        while at < len(spans) and spans[at][0] < end:
            end, at = max(end, spans[at][1]), at + 1
        out += [text[done:start], mark]
        done = end
    return "".join([*out, text[done:]]) if out else text


def redact(docs: DataFrame, text_col: str = "text", length_col: str = "n_chars") -> DataFrame:
    """``docs`` with the secrets of every text replaced by a mark, and ``length_col``, if there, set to the new length.

    Every row stays, in the same columns; a null text stays null, and a text without secrets keeps both columns as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text_col):
            before = batch.column(text_col).to_pylist()
            after = [None if t is None else redacted(t) for t in before]
            columns = dict(zip(batch.schema.names, batch.columns, strict=True))
            columns[text_col] = pa.array(after, batch.schema.field(text_col).type)
            if length_col in columns:
                lengths = columns[length_col].to_pylist()
                columns[length_col] = pa.array([n if x == y else len(y) for n, x, y in zip(lengths, before, after, strict=True)], batch.schema.field(length_col).type)
            yield pa.RecordBatch.from_arrays(list(columns.values()), schema=batch.schema)

    return docs.mapInArrow(run, docs.schema)
