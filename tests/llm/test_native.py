"""The native operators: what the cascade evaluates, which licences are found, how crowded keys queue."""

import os
import re

import pytest
from pyspark.sql import functions as F

from eventstates.llm import licenses, mixing, quality_rules
from eventstates.llm.quality_rules import Measure, Profile, Rule

FOLDER = "/usr/share/common-licenses"


def test_rejected_texts_never_reach_later_measures(spark, monkeypatch):
    monkeypatch.setitem(quality_rules.MEASURES, "n_traps", Measure(lambda t: F.when(t.contains("trap"), F.raise_error(F.lit("evaluated"))).otherwise(F.lit(0)).cast("long"), 1))
    few, trap = quality_rules.RULES[0], Rule("trap", lambda m: m("n_traps") > 0)
    df = spark.createDataFrame([(1, "a trap in few words"), (2, "word " * 30)], "doc_id long, text string")
    for measures in ((), ("n_words",)):
        out = {r["doc_id"]: r["rejected_by"] for r in quality_rules.quality_cascade(df, order=[few, trap], measures=measures).collect()}
        assert out == {1: "too_few_words", 2: None}
    with pytest.raises(Exception, match="evaluated"):
        quality_rules.quality_cascade(df, order=[trap, few]).collect()


def test_order_follows_rejection_per_work_of_what_is_left():
    a, b, c = (Rule(n, lambda m, x=x: m(x) > 0) for n, x in (("a", "n_words"), ("b", "n_repeat_words"), ("c", "n_shouts")))
    rows = {frozenset("ab"): (50, 5000, 1000, 50), frozenset("c"): (5, 500, 100, 5), frozenset("b"): (1, 100, 20, 1), frozenset(): (44, 4400, 880, 44)}
    order = quality_rules.order_rules(Profile(rows), (b, a, c))
    assert [r.name for r, _ in order] == ["a", "c", "b"]  # b rejects most, but costs most, and a leaves little for it
    assert order[0][1].selectivity == 0.5 and order[1][1].selectivity == 0.1
    assert quality_rules.order_rules(Profile(rows), (b, a, c), free=("n_repeat_words",))[0][1].cost == 0
    assert [r.name for r, _ in quality_rules.order_rules(Profile({}), (c, b, a))] == ["c", "b", "a"]  # nothing known: the given order


def test_own_rules_fire(spark):
    clean = "these are plain words of a quiet text that says what it has to say in some twenty words and then it ends"
    texts = [clean, clean.upper(), clean.replace(" ", "! "), " ".join(["1234567", "word"] * 12), clean + ("\n" + clean.replace("plain", "same")) * 3, clean.replace(" ", " # ")]
    lines = "\n".join([*(f"line {k} of many different ones" for k in range(3)), *["menu"] * 9])
    out = quality_rules.quality_cascade(spark.createDataFrame(list(enumerate([*texts, lines])), "doc_id long, text string"))
    got = {r["doc_id"]: r["rejected_by"] for r in out.collect()}
    assert got[0] is None and got[1] == "capitals" and got[2] == "shouts" and got[3] is not None and got[4] == "repeated_windows" and got[5] == "symbols"
    assert got[6] == "duplicate_lines"


def scan(spark, texts, **options):
    rows = licenses.scan_licenses(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), **options).collect()
    return [(r["license"], r["notices"]) for r in sorted(rows, key=lambda r: r["doc_id"])]


def test_lines_of_any_wording_and_length_are_looked_up(spark):
    known = [("own", "Use it as you like."), ("own", "\n\n"), ("two lines", "first\nsecond")]
    dashes = "-" * 600
    texts = ["before\nUse it as you like\nafter", f"{dashes} use it {dashes} as you like!", "First -- second", "use it as you", None, ""]
    want = [(None, ["own"]), ("own", ["own"]), ("two lines", []), (None, []), (None, []), (None, [])]
    assert scan(spark, texts, known=known, digests=()) == want
    assert scan(spark, texts, known=[("two lines", "first\nsecond")], digests=())[2] == ("two lines", [])
    assert scan(spark, texts, known=[], digests=()) == [(None, [])] * 6


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="no licence texts on this machine")
def test_whole_licences_are_found_in_other_dress(spark):
    names = {"Apache-2.0": "Apache-2.0", "GPL-2.0": "GPL-2", "GPL-3.0": "GPL-3", "LGPL-2.1": "LGPL-2.1", "MPL-2.0": "MPL-2.0", "CC0-1.0": "CC0-1.0", "BSD-3-Clause-UC": "BSD", "GFDL-1.3": "GFDL-1.3"}
    texts, want = [], []
    for name, file in names.items():
        with open(f"{FOLDER}/{file}", encoding="utf-8", errors="replace") as f:
            text = f.read()
        head, _, tail = text.partition("\n\n")
        dress = head + "\n\nCopyright (c) 2031 Somebody Else\n\n" + re.sub(r"[ \n]+", lambda m: m[0] + "  ", re.sub(r"\bLICENSE\b", "LICENCE", tail.upper()))
        texts += [text, dress, text + "\none more word"]
        want += [name, name, None]
    assert [x for x, _ in scan(spark, texts)] == want


def test_rows_of_one_key_queue_by_size(spark):
    rows = [(7 if k % 3 == 0 else None if k % 7 == 0 else k, "s" if k % 5 else "t", 1 + (k * 37) % 50) for k in range(300)]
    items = spark.createDataFrame(rows, "key long, source string, size long")
    found = []
    for slice_rows in (1_000_000, 8):  # the crowded key in one slice or cut into many
        out = mixing.fair_queue(items, "key", slice_rows=slice_rows).collect()
        found.append(sorted((r["key"] or -1, r["source"], r["size"], r["copies"]) for r in out))
        for source in "st":
            taken = sum(r["size"] * r["copies"] for r in out if r["source"] == source)
            assert abs(taken - next(r["target"] for r in out if r["source"] == source)) <= 50
    assert found[0] == found[1] and len(found[0]) == 300
