"""Personal data by anchor expansion: Aho-Corasick finds cues, local parsers expand each to a span and validate it."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Kinds in their order; the first four are those whose spans are fixed by patterns, the others are added by cues.
BASE_KINDS = ("email", "ip", "card", "phone")
ADDED_KINDS = ("login", "iban", "account", "address")
KINDS = BASE_KINDS + ADDED_KINDS

#: Fixed cue words, tried as written, capitalised and in capitals.
ACCOUNT_CUES = ("account", "acct", "a/c", "passport", "ssn", "customer id")
STREET_CUES = (" street", " avenue", " road", " lane", " boulevard", " drive", " square")

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"([0-9]+)\.([0-9]+)\.([0-9]+)\.([0-9]+)")
DIGITS = re.compile(r"[0-9]+")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
LOGIN = re.compile(r"[^\s/?#@:<>\"']+:[^\s/?#@<>\"']+@[^\s/?#<>\"']+")
IBAN = re.compile(r"[\s:#]{0,4}([A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30})")
ACCOUNT = re.compile(r"(?:\s{0,3}(?:no|nr|number|num)\b\.?)?\s{0,3}[:#=]?\s{0,3}([0-9][0-9-]{4,18}[0-9])(?![0-9-])", re.IGNORECASE)
STREET = re.compile(r"(?<![0-9A-Za-z])[0-9]{1,5} (?:[A-Z][a-z]+ ){0,3}[A-Z][a-z]+$")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def iban_valid(text: str) -> bool:
    s = text.replace(" ", "")
    return 15 <= len(s) <= 34 and int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


class Scanner:
    """Finds spans (start, kind number, end) of a text, in code points, end exclusive."""

    def __init__(self) -> None:
        import ahocorasick

        a = ahocorasick.Automaton()
        for c in "0123456789":
            a.add_word(c, ("digit", 1))
        a.add_word("@", ("at", 1))
        a.add_word("+", ("plus", 1))
        a.add_word("://", ("scheme", 3))
        for kind, cues in (("account", ACCOUNT_CUES), ("street", STREET_CUES), ("iban", ("iban",))):
            for cue in cues:
                for form in {cue, cue.title(), cue.upper()}:
                    a.add_word(form, (kind, len(form)))
        a.make_automaton()
        self.automaton = a

    def spans(self, text: str) -> list[tuple[int, int, int]]:
        out: list[tuple[int, int, int]] = []
        email_end = ip_end = card_end = phone_end = 0
        for last, (cue, length) in self.automaton.iter(text):
            at, end = last - length + 1, last + 1
            if cue == "digit":
                if at >= card_end:
                    card_end = self._card(text, at, out)
                if at >= ip_end:
                    ip_end = self._ip(text, at, out)
            elif cue == "at":
                email_end = self._email(text, at, email_end, out)
            elif cue == "plus":
                if at >= phone_end and (m := PHONE.match(text, at)):
                    phone_end = m.end()
                    if 10 <= sum(c.isdigit() for c in m.group()) <= 15:
                        out.append((at, 3, phone_end))
            elif cue == "scheme":
                if m := LOGIN.match(text, end):
                    out.append((end, 4, m.end()))
            elif cue == "iban":
                if (m := IBAN.match(text, end)) and (size := self._iban(m.group(1))):
                    out.append((m.start(1), 5, m.start(1) + size))
            elif cue == "account":
                if (at == 0 or not text[at - 1].isalnum()) and (m := ACCOUNT.match(text, end)):
                    out.append((m.start(1), 6, m.end(1)))
            elif not text[end : end + 1].isalnum() and (m := STREET.search(text[max(0, at - 80) : at])):
                out.append((max(0, at - 80) + m.start(), 7, end))
        return sorted(set(out))

    @staticmethod
    def _email(text: str, at: int, done: int, out: list) -> int:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append((start, 0, m.end()))
            return m.end()
        return done

    @staticmethod
    def _ip(text: str, at: int, out: list) -> int:
        m = IP.match(text, at)
        if not m:
            return DIGITS.match(text, at).end()
        if all(len(p := g.lstrip("0")) <= 3 and int(p or "0") <= 255 for g in m.groups()):
            out.append((at, 1, m.end()))
        return m.end()

    @staticmethod
    def _card(text: str, at: int, out: list) -> int:
        m = CARD.match(text, at)
        if not m:
            return at + 1
        digits = m.group().replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and luhn(digits):
            out.append((at, 2, m.end()))
        return m.end()

    @staticmethod
    def _iban(found: str) -> int:
        """The longest valid prefix, as text that follows may look like more of the number."""
        for size in range(len(found), 14, -1):
            if found[size - 1] != " " and iban_valid(found[:size]):
                return size
        return 0


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    scanner = Scanner()
    span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    for batch in batches:
        found = [[{"kind": KINDS[k], "start": a, "end": b} for a, k, b in scanner.spans(x.as_py())] if x.is_valid else [] for x in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, span)], names=["doc_id", "spans"])


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and spans, an array of (kind, start, end) by start, then kind; one row for each input row.

    Null and empty texts have no spans. Rows are independent, so repeated rows repeat; other columns are ignored; an empty
    table gives an empty one. The work is one pass without a shuffle.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(_scan, "doc_id long, spans array<struct<kind:string,start:long,end:long>>")


def written(spans: Column) -> Column:
    """Spans as kind:start:end, joined by commas."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def personal_data_digest(found: DataFrame) -> DataFrame:
    """Counts of the base kinds, the hash of their spans, and all spans as a string."""
    of = lambda *kinds: F.filter("spans", lambda s: s["kind"].isin(*kinds))
    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in BASE_KINDS]
    return found.select("doc_id", *counts, F.sha2(written(of(*BASE_KINDS)).cast("binary"), 256).alias("base_sha256"), written(F.col("spans")).alias("spans"))
