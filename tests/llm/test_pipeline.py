"""The pipeline's rows against a plain Python version of its stages."""

import re
import unicodedata
from collections import Counter

import numpy as np

import corpus_pipeline
from eventstates.llm import pii
from eventstates.llm.bpe import WordBpe, default_vocabulary

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def keeps(text):
    w = WORD.findall(text)
    n = len(w)
    places = {}
    for i in range(n - 7):
        places.setdefault(tuple(w[i : i + 8]), []).append(i)
    covered = {i + k for at in places.values() if len(at) > 1 for i in at for k in range(8)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    symbols, chars, shouts, digits = len(re.findall(r"[#*$%&|<>]", text)), sum(map(len, w)), len(re.findall("[!?]", text)), len(re.findall("[0-9]", text))
    capitals = sum(unicodedata.category(c) == "Lu" for c in text)
    base = n < 20 or 100 * len(covered) > 30 * n
    return not (base or 10 * symbols > 3 * n or 10 * shouts > 3 * n or 2 * capitals > chars or 2 * digits > chars or 2 * (len(lines) - len(set(lines))) > len(lines))


def near_classes(docs):
    sets = {}
    for i, text in docs.items():
        w = WORD.findall(text)
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in docs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(docs)
    for x in ids:
        for y in ids:
            if x < y and (docs[x] == docs[y] or (sets[x] and len(sets[x] & sets[y]) >= 0.8 * len(sets[x] | sets[y]))):
                a, b = sorted((find(x), find(y)))
                root[b] = a
    return {i for i in ids if find(i) == i}


def test_run_equals_brute_force(spark, tables):
    from tokenizers import Tokenizer

    rows = {r["doc_id"]: r for r in spark.read.parquet(f"{tables}/documents.parquet").collect()}
    docs = {i: r["text"] for i, r in rows.items() if keeps(r["text"])}
    docs = {i: pii.redact(docs[i], pii.find_spans(docs[i])) for i in near_classes(docs)}
    library = Tokenizer.from_file(default_vocabulary())
    out = corpus_pipeline.run(spark, tables).collect()
    taken = Counter(r["doc_id"] for r in out)
    assert set(taken) <= set(docs) and max(taken.values()) <= 2
    size = {i: len(WORD.findall(t)) for i, t in docs.items()}
    total, mixed = sum(size.values()), sum(size[i] * n for i, n in taken.items())
    assert 1.5 * total - max(size.values()) <= mixed <= 1.5 * total
    for r in out:
        assert np.frombuffer(r["ids"], "<u4").tolist() == library.encode(docs[r["doc_id"]], add_special_tokens=False).ids
        assert r["n_tokens"] * 4 == len(r["ids"]) and r["source"] == rows[r["doc_id"]]["source"]


def test_stages_keep_the_columns(spark, tables):
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, tables).schema.simpleString() == docs.schema.simpleString()
    assert isinstance(WordBpe.load().tokens, list)


def test_empty_table(spark, tables):
    docs = spark.read.parquet(f"{tables}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, tables)
    assert docs.count() == 0


ODD_NAMES = ("redacted", "spans", "rejected_by", "_spans", "_redacted", "near_key", "k1", "copies", "tid", "cluster", "media", "size", "target", "form", "class_id", "_rid")


def test_stages_keep_odd_rows_and_extra_columns(spark):
    text = "plain words of a text that is long enough to pass all rules and ends with mail to jane.doe@example.com or jane [at] example [dot] org now"
    long = " ".join("".join(chr(97 + (k // 26**d) % 26) for d in range(4)) for k in range(20_000))
    rows = [(1, text), (1, text), (None, text + " other"), (2, None), (3, ""), (4, long), (None, long + " end"), (5, "x" * 50_000)]
    full = [(i, t, None if k % 2 else "en", None if k % 3 == 0 else "s", None, *(f"{n}{k}" for n in ODD_NAMES)) for k, (i, t) in enumerate(rows)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{n}` string" for n in ODD_NAMES)
    given = spark.createDataFrame(full, schema)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, given, "")
        assert out.schema.simpleString() == given.schema.simpleString(), name
        for r in out.collect():  # extra columns are those of some row of the input, all of one row
            k = int(r["tid"].removeprefix("tid"))
            assert all(r[n] == f"{n}{k}" for n in ODD_NAMES) and r["doc_id"] == rows[k][0], name
            if name != "personal_data":
                assert r["text"] == rows[k][1], name
        kept = [(r["doc_id"], r["text"]) for r in out.collect()]
        if name == "quality_rules":
            assert len(kept) == 5
        if name == "personal_data":
            assert len(kept) == 8 and all("jane" not in t for _, t in kept)
    assert corpus_pipeline.STAGES[-1][1](spark, given, "").count() == 8
