"""Personal data by anchor expansion.

One Aho-Corasick pass finds anchors: at-signs, plus signs, digits, schemes and identifier cues. A local,
deterministic parser grows each anchor to its bounds and checks it: e-mail address, IP address, card
number (Luhn), phone number; and beyond those, addresses with a scheme that carry a user part, values
that follow a credential cue, and account numbers with the mod-97 check.

Base kinds are the leftmost matches of their grammar that do not overlap within the kind; since the
characters of a match never leave the run of its alphabet around the anchor, the run is all that is looked at.

Defined cases: a null text is empty and has no spans; repeated rows get equal results; an empty table
gives no rows; further columns are ignored. Offsets are in code points, ends exclusive.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache
from hashlib import sha256

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

#: Kinds in the order of ties, the grammar of the base kinds, cues of credentials.
BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "url", "secret", "iban")
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
CUES = ("token", "secret", "passwd", "password", "api_key", "apikey", "access_key", "private_key")
SECRET = re.compile(r"[\"']?[ \t]{0,4}[:=][ \t]{0,4}[\"']?([A-Za-z0-9_+/.=-]{8,})")
SCHEME = re.compile(r"[A-Za-z][A-Za-z0-9+.-]*\Z")
AUTHORITY = re.compile(r"://[^\s/@:\"'<>]+(?::[^\s/@\"'<>]*)?@[A-Za-z0-9.-]+(?::[0-9]+)?[^\s\"'<>]*")
IBAN = re.compile(r"[ :]{0,3}([A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?)(?![A-Za-z0-9])")

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9.]+")
_SPACED = re.compile(r"[0-9](?:[\x20-]?[0-9])*")


@lru_cache(1)
def _anchors() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for x in "@+0123456789":
        found.add_word(x, (x, 1))
    found.add_word("://", (":", 3))
    for cue in CUES:
        for form in {cue, cue.upper(), cue.capitalize()}:
            found.add_word(form, ("k", len(form)))
    for form in ("IBAN", "iban", "Iban", "account", "Account", "ACCOUNT", "Konto", "cuenta", "compte"):
        found.add_word(form, ("i", len(form)))
    found.make_automaton()
    return found


def luhn(digits: str) -> bool:
    total = 0
    for k, x in enumerate(reversed(digits)):
        d = ord(x) - 48
        d = d * 2 if k % 2 else d
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def mod97(number: str) -> bool:
    moved = number[4:] + number[:4]
    return int("".join(str(int(x, 36)) for x in moved)) % 97 == 1


def spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of all personal data, by start, then by the order of KINDS."""
    out: list[tuple[int, int, str]] = []
    email_end = dotted_end = spaced_end = phone_end = 0
    for last, (what, n) in _anchors().iter(text):
        at = last + 1 - n
        if what.isdigit():
            if at >= dotted_end:
                # The run of digits and dots around this digit; dots before the first digit start no match.
                dotted_end = _DOTTED.match(text, at).end()
                if dotted_end - at >= 7:
                    for m in IP.finditer(text, at, dotted_end):
                        if all(len(x.lstrip("0")) <= 3 and int(x) <= 255 for x in m[0].split(".")):
                            out.append((m.start(), m.end(), "ip"))
            if at >= spaced_end:
                spaced_end = _SPACED.match(text, at).end()
                if spaced_end - at >= 14:
                    digits = re.sub("[ -]", "", text[at:spaced_end])
                    if 14 <= len(digits) <= 19 and luhn(digits):
                        out.append((at, spaced_end, "card"))
        elif what == "@":
            if at >= email_end and (m := _DOMAIN.match(text, at)):
                first = at
                while first > email_end and text[first - 1] in _LOCAL_CHARS:
                    first -= 1
                if first < at:
                    out.append((first, m.end(), "email"))
                    email_end = m.end()
        elif what == "+":
            if at >= phone_end and (m := PHONE.match(text, at)):
                phone_end = m.end()
                if 10 <= sum(x in _DIGITS for x in m[0]) <= 15:
                    out.append((at, phone_end, "phone"))
        elif what == ":":
            if m := AUTHORITY.match(text, at):
                first = at
                while first > 0 and at - first < 16 and text[first - 1] in _LOCAL_CHARS:
                    first -= 1
                if first < at:
                    out.append((first, m.end(), "url"))
        elif what == "k":
            if (m := SECRET.match(text, last + 1)) and any(x in _DIGITS for x in m[1]):
                out.append((m.start(1), m.end(1), "secret"))
        elif (m := IBAN.match(text, last + 1)) and mod97(m[1].replace(" ", "")):
            out.append((m.start(1), m.end(1), "iban"))
    return sorted(set(out), key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DIGITS = frozenset("0123456789")


def masked(text: str) -> str:
    """The text with each span of personal data replaced by its kind in brackets; overlapping spans as one."""
    out, at, found = [], 0, spans(text)
    k = 0
    while k < len(found):
        start, end, kind = found[k]
        k += 1
        while k < len(found) and found[k][0] < end:
            end = max(end, found[k][1])
            k += 1
        out += [text[at:start], f"[{kind.upper()}]"]
        at = end
    return "".join(out) + text[at:]


def _digest(found: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{kind}:{start}:{end}" for start, end, kind in found)


def find(docs: DataFrame) -> DataFrame:
    """Per document the counts of base spans, the digest of the base spans, all spans and their number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [spans(t or "") for t in batch.column(1).to_pylist()]
            base = [[s for s in r if s[2] in BASE] for r in rows]
            cols = [batch.column(0)]
            cols += [pa.array([sum(s[2] == k for s in r) for r in base], pa.int64()) for k in BASE]
            cols += [pa.array([sha256(_digest(r).encode()).hexdigest() for r in base]), pa.array([_digest(r) for r in rows]), pa.array([len(r) for r in rows], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", *(f"n_{k}" for k in BASE), "base_sha256", "spans", "n_spans"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long")


def redact(docs: DataFrame) -> DataFrame:
    """`docs` with personal data masked in `text`; other columns as they are."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pa.array([None if t is None else masked(t) for t in batch.column(at).to_pylist()], batch.schema.field(at).type)
            yield pa.RecordBatch.from_arrays([*batch.columns[:at], text, *batch.columns[at + 1 :]], schema=batch.schema)

    return docs.mapInArrow(run, docs.schema)


def op10_pii(spark, sf_dir: str) -> DataFrame:
    return find(spark.read.parquet(f"{sf_dir}/documents.parquet"))
