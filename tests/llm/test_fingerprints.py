import hashlib

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import piecewise_hash as ph


def plain_fingerprint(raw: bytes) -> str:
    """Byte at a time, from the definition."""
    if not raw:
        return "3::"
    values = []
    for i in range(len(raw)):
        w = [raw[i - k] if i >= k else 0 for k in range(7)]
        s = 0
        for k, c in enumerate(w):
            s ^= (c << 5 * k) & 0xFFFFFFFF
        values.append((sum(w) + sum((7 - k) * c for k, c in enumerate(w)) + s + 1) & 0xFFFFFFFF)
    k = 0
    while (3 << k) * 64 < len(raw):
        k += 1
    ends = lambda j: [i + 1 for i, v in enumerate(values) if v % (3 << j) == 0]
    while k and len(ends(k)) < 32:
        k -= 1
    return f"{3 << k}:{ph.signs(raw, ends(k))}:{ph.signs(raw, ends(k + 1))}"


def plain_lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(new[-1], row[j + 1]))
        row = new
    return row[-1]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(max_size=400), max_size=6))
def test_vectorised_equals_definition(texts):
    raws = [t.encode() for t in texts]
    assert ph.fingerprints(raws, 300) == [plain_fingerprint(r) for r in raws]


@settings(max_examples=80, deadline=None)
@given(st.text("abcd", max_size=70), st.text("abcd", max_size=70))
def test_edit_distance(a, b):
    assert ph.common_subsequence(a, b) == plain_lcs(a, b)


def test_likeness_of_block_sizes():
    a = "abcdefghijklmnop"
    assert ph.likeness(f"3:{a}:xy", f"6:{a}:zz") == 0.0
    assert ph.likeness(f"6:{a}:xy", f"3:zzz:{a}") == 1.0
    assert ph.likeness(f"3:{a}:xy", f"12:{a}:xy") == 0.0
    assert ph.likeness("3::", "3::") == 1.0


def brute(rows):
    rows = sorted(((i, t or "") for i, t in rows), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    out = []
    for k, (i, t) in enumerate(rows):
        following = rows[(k + 1) % len(rows)][1]
        q = len(t) // 4
        e = t[: len(t) - q] + following[:q]
        f, g, n = (plain_fingerprint(x.encode()) for x in (t, e, following))
        out.append((i, len(t), hashlib.sha256(e.encode()).hexdigest(), f, g, ph.likeness(f, g), ph.likeness(f, n)))
    return sorted(out, key=str)


@pytest.mark.parametrize("parts", [1, 3, 16])
def test_table_equals_brute_force(spark, parts):
    words = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do".split()
    rows = [(i * 7 % 41, " ".join(words[(i * j) % 10] + str(j % (i + 2)) for j in range(i * 9))) for i in range(41)]
    rows += [(100, None), (None, "no id"), (101, "ü" * 3000), (102, ""), (5, rows[5][1]), (5, rows[5][1])]
    df = spark.createDataFrame([(a, b, 1) for a, b in rows], "doc_id long, text string, place int").repartition(4)
    got = ph.fingerprint_table(df, parts)
    assert sorted([tuple(r) for r in got.collect()], key=str) == brute(rows)


def test_empty_table(spark):
    assert ph.fingerprint_table(spark.createDataFrame([], "doc_id long, text string")).count() == 0
