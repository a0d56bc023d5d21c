"""Personal data: cues found by an Aho-Corasick automaton, expanded and checked by small local parsers."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import as_texts, slices

#: Kinds of the base, in the order in which they are listed.
BASE = ("email", "ip", "card", "phone")
#: Kinds that the cues add.
ADDED = ("url", "account")
#: Words before an account or identity number, lower case, as the automaton knows them.
IDENTIFIER_CUES = ("account", "acct", "iban", "ssn", "passport", "konto", "compte", "cuenta")
_LOCAL_SET = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_NUMERIC = re.compile(r"[0-9\x20().+-]+")
#: The look-behind changes no match, since a try from inside a run of digits goes on as one from its start; it keeps long runs linear.
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGITS = re.compile(r"[^0-9]+")
_URL = re.compile(r"://[A-Za-z0-9](?:[A-Za-z0-9.:-]*[A-Za-z0-9])?(?:/[A-Za-z0-9._~%/?#=&+-]*)?")
_ACCOUNT = re.compile(r"[A-Za-z]{0,12}\x20?(?:[Nn]o\.?|[Nn]umber|[Nn]r\.?|#)?\x20?[:=#]?\x20?([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?|[0-9]{3}-[0-9]{2}-[0-9]{4}|[A-Z]?[0-9]{6,17})(?![A-Za-z0-9])")
_automaton = None


def automaton():
    """At-signs, schemes, digits and identifier words; the value says which parser follows."""
    global _automaton
    if _automaton is None:
        import ahocorasick

        own = ahocorasick.Automaton()
        own.add_word("@", "@")
        own.add_word("://", ":")
        for digit in "0123456789":
            own.add_word(digit, "0")
        for cue in IDENTIFIER_CUES:
            for shown in (cue, cue.capitalize(), cue.upper()):
                own.add_word(shown, "i")
        own.make_automaton()
        _automaton = own
    return _automaton


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _local_start(text: str, at: int, floor: int) -> int:
    """Where the run of local-part characters that ends before ``at`` begins, not before ``floor``."""
    i = at
    while i > floor and text[i - 1] in _LOCAL_SET:
        i -= 1
    return i


def _numeric(text: str, start: int, end: int, found: dict[str, list[tuple[int, int]]]) -> None:
    """Addresses, cards and phones inside one maximal run of the characters that these may hold."""
    for m in _IP.finditer(text, start, end):
        if all(len(p) < 4 and int(p) <= 255 or len(p) > 3 and int(p.lstrip("0")[:4] or 0) <= 255 for p in m.group().split(".")):
            found["ip"].append(m.span())
    for m in _CARD.finditer(text, start, end):
        digits = _DIGITS.sub("", m.group())
        if 13 <= len(digits) <= 19 and luhn(digits):
            found["card"].append(m.span())
    if text.find("+", start, end) >= 0:
        for m in _PHONE.finditer(text, start, end):
            if 9 <= len(_DIGITS.sub("", m.group())) <= 15:
                found["phone"].append(m.span())


_BEFORE = frozenset("0123456789 ().+-")


def find(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of each kind in code points, by start.

    An at-sign grows left over its local part and right over its domain; a digit grows both ways over the run that an
    address, card or phone can lie in, and every pattern is then matched inside that run; a scheme takes its letters and
    its host and path; an identifier word takes the number that follows it. A cue inside a span already passed over is skipped.
    """
    found: dict[str, list[tuple[int, int]]] = {kind: [] for kind in (*BASE, *ADDED)}
    mail_end = run_end = account_end = url_end = 0
    for at, cue in automaton().iter(text):
        if cue == "0":
            if at >= run_end:
                start = at
                while start > run_end and text[start - 1] in _BEFORE:
                    start -= 1
                end = run_end = _NUMERIC.match(text, at).end()
                _numeric(text, start, end, found)
        elif cue == "@":
            if at >= mail_end and (start := _local_start(text, at, mail_end)) < at and (m := _DOMAIN.match(text, at + 1)):
                mail_end = m.end()
                found["email"].append((start, mail_end))
        elif cue == ":":
            start = at - 2
            while start > url_end and text[start - 1].isascii() and (text[start - 1].isalnum() or text[start - 1] in "+-."):
                start -= 1
            while start < at - 2 and not text[start].isalpha():
                start += 1
            if start < at - 2 and (m := _URL.match(text, at - 2)):
                url_end = m.end()
                found["url"].append((start, url_end))
        elif at >= account_end and (m := _ACCOUNT.match(text, at + 1)):
            account_end = m.end()
            found["account"].append(m.span(1))
    return found


def render(found: dict[str, list[tuple[int, int]]], kinds: tuple[str, ...]) -> str:
    return ",".join(f"{kind}:{s}:{e}" for kind in kinds for s, e in found[kind])


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"


def personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of the four base kinds, a digest of their spans, and all spans, for every row.

    Null and empty texts hold nothing (digest of the empty string). One row for each row, null ids stay; an empty table
    gives none; other columns are ignored. Time follows the text's length: a run of characters is walked once a kind.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "t"):
            rows = [find(t) for t in as_texts(batch.column("t"))]
            columns = [pa.array([len(f[kind]) for f in rows], pa.int64()) for kind in BASE]
            base = pa.array([hashlib.sha256(render(f, BASE).encode()).hexdigest() for f in rows], pa.string())
            spans = pa.array([render(f, (*BASE, *ADDED)) for f in rows], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns, base, spans], ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, SCHEMA)


def masked(text: str, mark: str = "[{kind}]") -> str:
    """The text with every span replaced by its kind; of overlapping spans the first, and of those the longest."""
    spans = sorted(((s, -e, kind) for kind, own in find(text).items() for s, e in own))
    out, done = [], 0
    for s, e, kind in spans:
        if s >= done:
            out += [text[done:s], mark.format(kind=kind)]
            done = -e
    return "".join([*out, text[done:]])
