import hashlib
import random
import re

from sharedclust.llm.pii import AnchorScanner, find_personal_data, iban_valid
from sharedclust.llm.queries import QUERIES

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(text):
    digits = [int(c) for c in text if c.isdigit()][::-1]
    return sum(digits[0::2]) + sum(sum(divmod(2 * d, 10)) for d in digits[1::2])


def passes(kind, text):
    digits = sum(c.isdigit() for c in text)
    if kind == "ip":
        return all(int(p) <= 255 for p in text.split("."))
    if kind == "card":
        return 13 <= digits <= 19 and luhn(text) % 10 == 0
    return 9 <= digits <= 15 if kind == "phone" else True


def brute(text):
    return [(k, m.start(), m.end()) for k, p in PATTERNS.items() for m in re.finditer(p, text) if passes(k, m[0])]


def test_query_equals_patterns(spark, sf, texts):
    rows = {r.doc_id: r for r in QUERIES["op5_personal_data"](spark, sf).collect()}
    assert set(rows) == set(texts)
    for i, t in texts.items():
        want = brute(t or "")
        for n, kind in ((rows[i].n_email, "email"), (rows[i].n_ip, "ip"), (rows[i].n_card, "card"), (rows[i].n_phone, "phone")):
            assert n == sum(k == kind for k, _, _ in want)
        joined = ",".join(f"{k}:{s}:{e}" for k, s, e in want)
        assert rows[i].base_sha256 == hashlib.sha256(joined.encode()).hexdigest()
        assert set(filter(None, joined.split(","))) <= set(rows[i].spans.split(","))


def test_made_texts_equal_patterns():
    scanner, rng = AnchorScanner(), random.Random(8)
    parts = ["a", "b.c", "@", "@x.y", "@x", ".", "1.2.3.4", "255", "256", ".7", " ", "-", "4111 1111 1111 1111", "4", "11", "+", "+1", "+44 (0)20", "555-123-4567", "é", "\U0001f600", "0000", "%", "\n", "000000000000001.2.3.4"]
    for _ in range(20_000):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(1, 12)))
        got = [x for x in scanner.scan(text) if x[0] in PATTERNS]
        assert sorted(got) == sorted(brute(text)), text


def test_added_kinds():
    assert iban_valid("GB82 WEST 1234 5698 7654 32") and not iban_valid("GB82 WEST 1234 5698 7654 33")
    text = "pay to GB82 WEST 1234 5698 7654 32, account no: 77-881234X, ssn 123-45-6789, see https://example.org/a?b=c."
    found = {(k, text[s:e]) for k, s, e in AnchorScanner().scan(text) if k not in PATTERNS}
    assert found == {("iban", "GB82 WEST 1234 5698 7654 32"), ("account", "77-881234X"), ("ssn", "123-45-6789"), ("url", "https://example.org/a?b=c")}
    assert not AnchorScanner().scan("the account of the ssn is not here; 12 apples, http:// nothing")


CUED = (
    "Account Number: 12345678", "ACCOUNT NO: 12345678", "account no. 12345678", "Acct #12345678", "acct: 12345678", "Accounts 12345678",
    "Customer ID: 12345678", "CUSTOMER NUMBER 12345678", "Patient ID 12345678", "patient no: 12345678", "Member Id = 12345678", "Licence No 12345678",
    "Passport 12345678", "your account is 12345678", "Konto-Nr. 12345678", "KONTONUMMER: 12345678", "compte no 12345678", "Cuenta n\xba 12345678",
)


def test_cues_in_any_case():
    scanner = AnchorScanner()
    for cue in CUED:
        for text in (cue, f"x. {cue}, and", cue.replace("12345678", "ab-1234-5678")):
            assert [(k, text[s:e]) for k, s, e in scanner.scan(text)] == [("account", text[text.index("ab" if "ab-" in text else "1234") :].split(",")[0])], text


def test_cues_without_identifiers():
    scanner = AnchorScanner()
    for text in ("accounting 2024-2025", "the customer 123456 came", "subaccount 12345678", "account for 12345", "accounts12345678x", "member since 2019-2024", "passport office 10-12"):
        assert scanner.scan(text) == [], text
    text = "\u0130 HTTPS://Example.org, IBAN GB82 WEST 1234 5698 7654 32"
    assert {text[s:e] for _, s, e in scanner.scan(text)} == {"HTTPS://Example.org", "GB82 WEST 1234 5698 7654 32"}


def test_odd_rows_and_redaction(spark, odd, none):
    assert find_personal_data(odd).where("size(spans) > 0").count() == 0
    assert find_personal_data(none).collect() == []
    docs = spark.createDataFrame([(1, "mail é.joe@a.org now")], "doc_id long, text string")
    assert find_personal_data(docs).first().redacted == "mail é[EMAIL] now"
