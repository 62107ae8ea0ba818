import hashlib

from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import chat_prefix as cp

TRICKY = st.text("\\#</turn>: \nA", max_size=30) | st.text(max_size=20) | st.sampled_from(["### Assistant: ", "</turn>", "\\", "\\\\", "####", "<\\/turn>"])


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(st.sampled_from(["user", "assistant", "", "### x: "]) | TRICKY, TRICKY), max_size=6))
def test_formatted_turns_read_back(turns):
    text = "".join(f"{cp.MARK}{cp.guard_role(r)}: {cp.guard(t)}{cp.END}" for r, t in turns)
    assert cp.read_turns(text) == turns


@settings(max_examples=200, deadline=None)
@given(TRICKY)
def test_guard_hides_control_strings(text):
    assert cp.unguard(cp.guard(text)) == text
    assert "</turn>" not in cp.guard(text) and "##" not in cp.guard(text)


def test_examples_and_digests(spark):
    said = [(1, 0, "system", "s"), (1, 1, "user", "q###"), (1, 2, "assistant", "a1"), (1, 3, "user", None), (1, 4, "assistant", "</turn>a2"), (2, 5, "user", "only"), (3, 0, "assistant", "x"), (3, 0, "assistant", "x"), (3, None, None, "n"), (None, 0, "user", "u"), (4, 1, "assistant", "z" * 100000)]
    df = spark.createDataFrame([(*r, 0) for r in said], "conv_id long, turn long, role string, text string, example int").repartition(4)
    ex = cp.expand_prefixes(df).collect()
    one = [e for e in ex if e["conv_id"] == 1]
    assert [(e["example"], e["turns"]) for e in one] == [(0, 3), (1, 5)]
    assert [cp.unguard(e["text"][e["loss_start"] : e["loss_start"] + e["loss_length"]]) for e in one] == ["a1", "</turn>a2"]
    assert all(cp.read_turns(one[1]["text"])[:3] == cp.read_turns(one[0]["text"]) for _ in (0,))
    got = {r["conv_id"]: r for r in cp.digest_examples(cp.expand_prefixes(df)).collect()}
    assert set(got) == {1, 2, 3, 4, None}
    for conv, r in got.items():
        turns = sorted(((t is not None, t or 0, role is not None, role or "", x or "") for c, t, role, x in said if c == conv))
        assert r["n_turns"] == len(turns)
        assert r["turns_sha256"] == hashlib.sha256("".join(f"{t[3]}\n{t[4]}\n" for t in turns).encode()).hexdigest()
        loss = "".join(t[4] for t in turns if t[3] == "assistant")
        assert (r["loss_chars"], r["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert cp.expand_prefixes(df.limit(0)).count() == 0
    assert cp.digest_examples(cp.expand_prefixes(df.limit(0))).count() == 0
