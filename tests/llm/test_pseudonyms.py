import datetime as dt
import ipaddress
import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import pseudonyms as ps

KEY = b"test key"
WORK, BACK = ps.Pseudonymiser(KEY), ps.Pseudonymiser(KEY, back=True)


@pytest.mark.parametrize("size", [1, 2, 3, 10, 97, 1000])
def test_permutation(size):
    p = ps.Permutation(KEY, "t", size)
    image = [p.apply(x) for x in range(size)]
    assert sorted(image) == list(range(size)) and [p.apply(y, back=True) for y in image] == list(range(size))


def card(body):
    return body + ps.luhn_digit(body)


@settings(max_examples=100, deadline=None)
@given(st.from_regex(r"[1-9][0-9]{14}", fullmatch=True))
def test_cards(body):
    number = card(body)
    new = WORK.card(number)
    assert new[0] == number[0] and card(new[:-1]) == new and BACK.card(new) == number
    spaced = f"{number[:4]} {number[4:8]} {number[8:12]} {number[12:]}"
    assert WORK.card(spaced).replace(" ", "") == new and WORK.card(spaced).count(" ") == 3
    assert WORK.card(number[:-1] + str((int(number[-1]) + 1) % 10)) is None


@settings(max_examples=200, deadline=None)
@given(st.dates(dt.date(1900, 1, 1), dt.date(2099, 12, 31)), st.sampled_from(["%Y-%m-%d", "%d/%m/%Y", "%d.%m.%Y", "%m/%d/%Y"]))
def test_dates(day, form):
    text = day.strftime(form)
    new = WORK.date(text)
    assert re.sub(r"\d", "9", new) == re.sub(r"\d", "9", text) and ps._date(new) is not None
    assert BACK.date(new) == text


@settings(max_examples=100, deadline=None)
@given(st.integers(1, 899).filter(lambda a: a != 666), st.integers(1, 99), st.integers(1, 9999))
def test_social_security(a, g, s):
    text = f"{a:03d}-{g:02d}-{s:04d}"
    new = WORK.ssn(text)
    assert BACK.ssn(new) == text and WORK.ssn("666-01-0001") is None and re.fullmatch(r"\d{3}-\d{2}-\d{4}", new)


def test_other_kinds():
    assert WORK.ipv4("1.2.3.256") is None and ipaddress.ip_address(WORK.ipv4("10.0.0.1")) and BACK.ipv4(WORK.ipv4("10.0.0.1")) == "10.0.0.1"
    iban = "DE89 3704 0044 0532 0130 00"
    new = WORK.iban(iban)
    assert new[:2] == "DE" and ps.iban_check("DE", new.replace(" ", "")[4:]) == new[2:4] and BACK.iban(new) == iban and WORK.iban("DE88 3704 0044 0532 0130 00") is None
    phone = "+1 (743) 555-3824"
    assert re.fullmatch(r"\+1 \(\d{3}\) \d{3}-\d{4}", WORK.phone(phone)) and BACK.phone(WORK.phone(phone)) == phone
    mail = WORK.email("Jo.doe7@example.org")
    assert re.fullmatch(r"[A-Z][a-z]\.[a-z]{3}\d@example\.org", mail) and BACK.email(mail) == "Jo.doe7@example.org"


@pytest.mark.parametrize(
    ("number", "code"),
    [("+33 1 23 45 67 89", 2), ("+15551234567", 1), ("+4930123456", 2), ("+352621123456", 3), ("+34 91 123 45 67", 2), ("+49 (0)30 12 34 56 78", 2), ("+49 170/1234567", 2), ("+33.1.23.45.67.89", 2), ("+4930 1234567", 2)],
)
def test_international_phones(number, code):
    new, counts = WORK.rewrite(f"Tel. {number}, 12 times")
    assert counts == {"phone": 1} and BACK.rewrite(new)[0] == f"Tel. {number}, 12 times"
    got, digits = new[5 : 5 + len(number)], re.sub(r"\D", "", number)
    assert re.sub(r"\d", "9", new) == re.sub(r"\d", "9", f"Tel. {number}, 12 times") and new.endswith(", 12 times")
    # the tail is part of the permutation: it is that of all digits after the country code
    assert re.sub(r"\D", "", got) == digits[:code] + WORK._digits("phone", digits[code:])


def test_phones_end_where_other_numbers_begin():
    for text, number in (("+1 (743) 555-3824 12 apples", "+1 (743) 555-3824"), ("+33 1 23 45 67 89 2024-01-05", "+33 1 23 45 67 89"), ("+33 1 23 45 67 89 5 times", "+33 1 23 45 67 89")):
        assert WORK.rewrite(text)[0].startswith(WORK.phone(number)) and WORK.rewrite(text)[1]["phone"] == 1
    assert WORK.rewrite("+33 1 23 45 67 89 2024-01-05")[1] == {"phone": 1, "date": 1} and WORK.rewrite("+2024-01-05")[1] == {"date": 1}
    assert WORK.rewrite("+1 555 123 4567")[0].replace(" ", "") == WORK.rewrite("+15551234567")[0]
    assert WORK.rewrite("+1234567 and +1234567890123456")[1] == {}


def test_texts():
    number = card("412345678901234")
    text = f"pay {number} or {number}, at 10.0.0.1. Born 1980-02-29; v1.2.3.4.5 id x{number}; 2024-13-45 stays; a.b@c.de, +1 (743) 555-3824."
    new, counts = WORK.rewrite(text)
    assert counts == {"card": 2, "ipv4": 1, "date": 1, "email": 1, "phone": 1}
    assert f"x{number}" in new and "2024-13-45" in new and new.count(WORK.card(number)) == 2 and f"pay {number}" not in new
    assert BACK.rewrite(new)[0] == text
    assert WORK.rewrite("no personal data, 12 apples, 1/2 cup")[1] == {}


def test_table(spark):
    rows = [(1, "call +1 (743) 555-3824", 5), (2, None, 6), (3, "", 7), (1, "call +1 (743) 555-3824", 5), (4, "long " * 40000 + "10.0.0.1", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, replaced int")
    got = ps.pseudonymise(df, KEY)
    assert got.columns == ["doc_id", "text", "replaced", "replaced_0"]
    found = got.collect()
    assert found[0]["text"] == found[3]["text"] and found[1]["text"] is None and found[4]["replaced_0"] == {"ipv4": 1}
    assert sorted(tuple(r) for r in ps.pseudonymise(got.drop("replaced_0"), KEY, back=True).select("doc_id", "text").where("text is not null").collect()) == sorted((a, b) for a, b, _ in rows if b is not None)
    assert ps.pseudonymise(df.limit(0), KEY).count() == 0


def test_links_across_documents(spark):
    """Whole table: equal values have one pseudonym, different ones differ, nothing validated is left."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    new = {r["doc_id"]: r["text"] for r in ps.pseudonymise(docs, KEY).collect()}
    seen = {}
    for r in docs.collect():
        old = [m[0] for m in re.finditer(ps.PATTERNS["phone"], r["text"])]
        now = [m[0] for m in re.finditer(ps.PATTERNS["phone"], new[r["doc_id"]])]
        assert len(old) == len(now)
        for a, b in zip(old, now):
            assert seen.setdefault(a, b) == b and a != b
    assert len(set(seen.values())) == len(seen) > 10


@settings(max_examples=200, deadline=None)
@given(st.dates(dt.date(1900, 1, 1), dt.date(2099, 12, 31)))
def test_equal_dates_are_linked_in_every_notation(day):
    """A day that no month can be has one pseudonym, whether written year, day or month first."""
    forms = ["%Y-%m-%d", "%Y/%m/%d", "%d/%m/%Y", "%d.%m.%Y"] + (["%m/%d/%Y"] if day.day > 12 else [])
    assert len({ps._date(WORK.date(day.strftime(f)))[1] for f in forms}) == 1


def plain_values(text):
    """(kind, value) of a text by simple patterns and plain checks, written apart from the operator."""
    found = []
    for m in re.finditer(r"(?<![\w+.-])(?:\d{4}[ -]){3}\d{4}(?![\w-])|(?<![\w+.-])\d{16}(?![\w-])", text):
        digits = [int(c) for c in m[0] if c.isdigit()]
        doubled = [d if k % 2 else (2 * d if d < 5 else 2 * d - 9) for k, d in enumerate(digits)]
        if sum(doubled) % 10 == 0 and len(set(digits)) > 1:
            found.append(("card", m[0]))
    for m in re.finditer(r"(?<![\w-])(\d{3})-(\d{2})-(\d{4})(?![\w-])", text):
        if m[1] not in ("000", "666") and m[1] < "900" and m[2] != "00" and m[3] != "0000":
            found.append(("ssn", m[0]))
    for m in re.finditer(r"(?<![\w.])\d+\.\d+\.\d+\.\d+(?!\w|\.\d)", text):
        try:
            found.append(("ipv4", str(ipaddress.IPv4Address(m[0]))))
        except ValueError:
            pass
    for m in re.finditer(r"(?<![\w/.-])(\d{4})-(\d\d)-(\d\d)(?!\w|[/-]\d)", text):
        try:
            if 1900 <= dt.date(int(m[1]), int(m[2]), int(m[3])).year < 2100:
                found.append(("date", m[0]))
        except ValueError:
            pass
    return found


def test_whole_table_against_plain_patterns_and_back(spark):
    """The registered query: every text comes back with the key, every plainly found value has one pseudonym of its kind."""
    from patterngrow.llm.queries import op9_feistel_pseudonyms

    key = b"a key of the query; users bring their own"
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()}
    rows = op9_feistel_pseudonyms(spark, "/root/testdata/sf0.01").collect()
    back, seen, kinds = ps.Pseudonymiser(key, back=True), {}, {}
    assert len(rows) == len(docs)
    for r in rows:
        old, new = docs[r["doc_id"]], r["text"]
        assert (back.rewrite(new)[0] if new is not None else None) == old
        before, after = plain_values(old or ""), plain_values(new or "")
        assert [k for k, _ in before] == [k for k, _ in after]
        for (kind, a), (_, b) in zip(before, after):
            assert seen.setdefault((kind, a), b) == b
            kinds[kind] = kinds.get(kind, 0) + 1
        assert all(r[f"n_{k}"] >= sum(kind == k for kind, _ in before) for k in ("card", "ssn", "ipv4", "date"))
    assert len({(k, b) for (k, _), b in seen.items()}) == len(seen) and kinds
