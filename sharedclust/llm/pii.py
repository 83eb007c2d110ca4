"""Personal data by anchor expansion.

One Aho-Corasick pass over a text finds anchors (at-signs, plus signs, digits, schemes and
identifier cues); at each anchor a local parser widens to the boundaries of an email, an
address, an account or a number, and validates it.

Base kinds are email, ip, card and phone; the method adds `url` (scheme anchors, with a
host), `iban` (mod-97), `account` (a cue followed by an identifier with digits) and `ssn`.
Added spans never replace base spans and are left out where they overlap one. Cues and schemes count in either case.

Defined results: a null text is empty and has no spans; spans of repeated rows repeat;
an empty table gives no rows. Only the id and text columns are read, so extra columns
cannot clash. Positions are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches

BASE = ("email", "ip", "card", "phone")
ADDED = ("url", "iban", "ssn", "account")
KINDS = BASE + ADDED

#: The identifier cues and schemes that anchor the added kinds.
CUES = (
    "account", "acct", "iban", "ssn", "passport", "customer", "patient", "member", "license", "licence",
    "konto", "kontonummer", "kundennummer", "reisepass", "compte", "passeport", "cuenta", "pasaporte",
)
#: Cues that name nobody's data without a word for a number after them.
NUMBERED = ("customer", "patient", "member", "license", "licence")
SCHEMES = ("http://", "https://", "ftp://", "ssh://", "mailto:")

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9]+(?:\.[0-9]+){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_URL = re.compile(r"[^\s<>\"'`|\\^{}]+")
_IBAN = re.compile(r"[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")
_ACCOUNT = re.compile(
    r"s?(?P<label>[\x20_-]?(?:number|num|no|nr|nummer|id|n\xba|n\xb0))?(?![A-Za-z0-9])\.?(?:\x20(?:is|ist|est|es)(?=\x20))?\x20?[:#=]?\x20{0,2}#?([A-Z0-9][A-Z0-9-]{4,33})(?![A-Za-z0-9])",
    re.ASCII | re.IGNORECASE,
)
_SSN = re.compile(r"(?<![0-9-])([0-9]{3})-([0-9]{2})-([0-9]{4})(?![0-9-])")
_DIGIT_RUN = re.compile(r"[0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for place, c in enumerate(reversed(digits)):
        n = ord(c) - 48
        if place % 2:
            n = 2 * n - 9 * (n > 4)
        total += n
    return total % 10 == 0


def iban_valid(text: str) -> bool:
    plain = text.replace(" ", "")
    return 15 <= len(plain) <= 34 and int("".join(str(int(c, 36)) for c in plain[4:] + plain[:4])) % 97 == 1


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


class AnchorScanner:
    """Finds spans in one text after another; built once in a worker."""

    def __init__(self):
        self.anchors = ahocorasick.Automaton()
        for n in "0123456789":
            self.anchors.add_word(n, ("digit", 1))
        for kind, words in (("at", "@"), ("plus", [f"+{n}" for n in range(10)]), ("scheme", SCHEMES), ("cue", CUES)):
            for word in words:
                self.anchors.add_word(word, (kind, len(word)))
        self.anchors.make_automaton()

    def scan(self, text: str) -> list[tuple[str, int, int]]:
        spans: list[tuple[str, int, int]] = []
        added: list[tuple[str, int, int]] = []
        email_from = ip_from = card_from = phone_from = url_from = run_end = 0
        folded = text.lower()
        if len(folded) != len(text):  # some letters are longer in lower case, and places must stay
            folded = "".join(c if len(c) == 1 else "?" for c in map(str.lower, text))
        for last, (anchor, length) in self.anchors.iter(folded):
            at = last + 1 - length
            if anchor == "digit":
                if at < run_end:
                    continue
                run_end = _DIGIT_RUN.match(text, at).end()
                if at >= ip_from and (m := _IP.match(text, at)):
                    ip_from = m.end()
                    if all(len(p := x.lstrip("0")) <= 3 and int(p or "0") <= 255 for x in m[0].split(".")):
                        spans.append(("ip", at, ip_from))
                if at >= card_from and (m := _CARD.match(text, at)):
                    card_from = m.end()
                    digits = _digits(m[0])
                    if 13 <= len(digits) <= 19 and luhn(digits):
                        spans.append(("card", at, card_from))
                if run_end - at == 3 and (m := _SSN.match(text, at)) and m[1] not in ("000", "666") and m[1][0] != "9" and m[2] != "00" and m[3] != "0000":
                    added.append(("ssn", at, m.end()))
                if run_end - at >= 2 and at >= 2 and (m := _IBAN.match(text, at - 2)) and not (at > 2 and text[at - 3].isalnum()) and iban_valid(m[0]):
                    added.append(("iban", at - 2, m.end()))
            elif anchor == "at":
                if at < email_from or not (m := _DOMAIN.match(text, at)):
                    continue
                start = at
                while start > email_from and _LOCAL.match(text, start - 1):
                    start -= 1
                if start < at:
                    email_from = m.end()
                    spans.append(("email", start, email_from))
            elif anchor == "plus":
                if at >= phone_from and (m := _PHONE.match(text, at)):
                    phone_from = m.end()
                    if 9 <= len(_digits(m[0])) <= 15:
                        spans.append(("phone", at, phone_from))
            elif anchor == "scheme":
                if at >= url_from and (m := _URL.match(text, last + 1)) and any(c.isalnum() for c in m[0]):
                    url_from = last + 1 + len(m[0].rstrip(".,;:!?)]"))
                    added.append(("url", at, url_from))
            elif not (at and text[at - 1].isalnum()) and (m := _ACCOUNT.match(text, last + 1)) and sum("0" <= c <= "9" for c in m[2]) >= 4:
                if m["label"] or folded[at : last + 1] not in NUMBERED:
                    added.append(("account", m.start(2), m.end(2)))
        return spans + self._clear(spans, added)

    @staticmethod
    def _clear(spans, added):
        """Added spans that meet neither a base span nor an earlier added one."""
        out = []
        taken = sorted((s, e) for _, s, e in spans)
        for kind, s, e in sorted(added, key=lambda x: (x[1], -x[2], KINDS.index(x[0]))):
            if all(e <= x or y <= s for x, y in taken):
                out.append((kind, s, e))
                taken.append((s, e))
        return out


def join_spans(spans) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in sorted(spans, key=lambda x: (KINDS.index(x[0]), x[1], x[2])))


def _mapped(docs: DataFrame, id_col: str, text_col: str, row, schema: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = AnchorScanner()
        for batch in batches:
            rows = [row(scanner, batch.column(1)[i].as_py() or "") for i in range(batch.num_rows)]
            columns = [[r[k] for r in rows] for k in range(len(names))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))], names=["id", *names])

    kinds = {"long": pa.int64(), "string": pa.string(), "array<struct<kind:string,start:int,stop:int>>": pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("stop", pa.int32())]))}
    names, types = zip(*((f.split(" ", 1)[0], kinds[f.split(" ", 1)[1]]) for f in schema.split("; ")), strict=True)
    small_batches(docs.sparkSession)
    source = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return source.mapInArrow(run, "id long, " + ", ".join(schema.split("; ")))


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, spans array<struct<kind, start, stop>>, redacted): the text with each span's kind in brackets."""

    def row(scanner, text):
        spans = scanner.scan(text)
        return [{"kind": k, "start": s, "stop": e} for k, s, e in sorted(spans, key=lambda x: (x[1], x[2]))], redact(text, spans)

    return _mapped(docs, id_col, text_col, row, "spans array<struct<kind:string,start:int,stop:int>>; redacted string")


def redacted_rows(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """`docs` with the personal data of `text_col` replaced by its kind; a null text stays null."""
    small_batches(docs.sparkSession)
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = AnchorScanner()
        for batch in batches:
            texts = [None if t is None else redact(t, scanner.scan(t)) for t in batch.column(place).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if i == place else batch.column(i) for i in range(batch.num_columns)], names=batch.schema.names)

    return docs.mapInArrow(run, docs.schema)


def redact(text: str, spans) -> str:
    """Overlapping spans go together, under the kind of the first."""
    out, done = [], 0
    for kind, s, e in sorted(spans, key=lambda x: (x[1], -x[2])):
        if s >= done:
            out += [text[done:s], f"[{kind.upper()}]"]
        done = max(done, e)
    return "".join(out) + text[done:]


def personal_data_digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_spans) of every whole text."""

    def row(scanner, text):
        spans = scanner.scan(text)
        base = [x for x in spans if x[0] in BASE]
        count = [sum(x[0] == k for x in base) for k in BASE]
        return [*count, hashlib.sha256(join_spans(base).encode()).hexdigest(), join_spans(spans), len(spans)]

    return _mapped(docs, id_col, text_col, row, "n_email long; n_ip long; n_card long; n_phone long; base_sha256 string; spans string; n_spans long")
