"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing names, for every operator."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from eventstates.llm import bpe, licenses, media_audio, mixing, ngram_join, pii, quality_rules, quality_trees, revisits, substring_dedup
from eventstates.llm.common import whole_text
from eventstates.llm.components import connected_components

LONG = " ".join(f"w{k % 977}x{k}" for k in range(30_000))
ODD = [None, "", "   \n\t", "one", "a b c d", LONG, "x" * 50_000, "same words here " * 40, "same words here " * 40, "ünï ço∂é 😀 \x00 text\x1c here", "<|endoftext|>"]
NAMES = ("n_tokens", "ids", "decoded", "spans", "redacted", "media", "tensors", "score", "predicted", "kept", "n_words", "n_removed", "license", "notices", "rejected_by", "copies", "target", "key", "k", "check", "singles", "class", "tid")


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i // 2 if i < 4 else i, t, "s") for i, t in enumerate(ODD)], "doc_id long, text string, source string").persist()


@pytest.fixture(scope="module")
def clashing(spark):
    rows = [(i, t, None if i % 3 == 0 else f"s{i % 3}", *(["old"] * len(NAMES))) for i, t in enumerate(["some words of a text", None, "some words of a text"])]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"{n} string" for n in NAMES)).persist()


OPERATORS = {
    "licenses": licenses.scan_licenses,
    "audio": media_audio.audio_features,
    "bpe": lambda df: bpe.encode_documents(df, decoded=True),
    "quality": quality_rules.quality_cascade,
    "pii": lambda df: pii.personal_data(df, redacted=True),
    "mixing": mixing.mixed_documents,
    "near": ngram_join.one_of_each_class,
    "join": ngram_join.jaccard_join,
    "substring": substring_dedup.remove_repeats,
    "trees": lambda df: quality_trees.score_quality(df, quality_trees.fit_forest(np.zeros((0, 15)), np.zeros(0))),
}
FILTERS = {"mixing", "near"}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_texts_keep_their_rows(odd, name):
    rows = OPERATORS[name](odd).collect()
    if name not in FILTERS:
        assert Counter(r["doc_id"] for r in rows) == Counter(r["doc_id"] for r in odd.collect())


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_tables(odd, name):
    assert OPERATORS[name](odd.limit(0)).count() == 0


@pytest.mark.parametrize("name", OPERATORS)
def test_clashing_names(clashing, name):
    out = OPERATORS[name](clashing)
    assert len(set(out.columns)) == len(out.columns)
    rows = out.collect()
    if name not in FILTERS:
        assert sorted(r["doc_id"] for r in rows) == [0, 1, 2]
    if name == "bpe":
        assert {r["decoded"] for r in rows} == {"", "some</w> words</w> of</w> a</w> text</w>"} and rows[0]["spans"] == "old"


def test_bpe_of_odd_texts_equals_the_library(odd):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.default_vocabulary())
    for r in bpe.encode_documents(odd, decoded=True, keep_text=True).collect():
        ids = library.encode(r["text"] or "", add_special_tokens=False).ids
        assert np.frombuffer(r["ids"], "<u4").tolist() == ids and r["decoded"] == library.decode(ids, skip_special_tokens=False)
    packed = bpe.encode_documents(odd)
    assert bpe.decode_documents(packed).filter("decoded = '<|endoftext|>'").count() == 1


def test_audio_query_of_odd_texts(odd, tmp_path):
    odd.drop("source").write.parquet(f"{tmp_path}/documents.parquet")
    import zlib

    texts = {r["doc_id"]: set() for r in odd.collect()}
    for r in odd.collect():
        texts[r["doc_id"]].add(r["text"] or "")
    for r in media_audio.op2_audio_features(odd.sparkSession, str(tmp_path)).collect():
        fits = []
        for text in texts[r["doc_id"]]:
            payload = media_audio.padded(text.encode())
            fits.append((r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(text.encode()), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])))
        assert any(fits) and r["media_bytes"] == r["payload_bytes"] + 44


def test_near_copies_of_repeated_ids(spark):
    base = " ".join(f"word{k}" for k in range(100))
    near = base.replace("word50 ", "other ")
    rows = [(1, base), (1, base), (1, near), (2, base), (None, near), (3, "quite another text of seven words here"), (4, None), (5, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = Counter((r["doc_id"], r["class_id"], r["n_links"], r["n_text_links"]) for r in ngram_join.jaccard_join(df).collect())
    assert found == Counter({(1, 1, 4, 1): 3, (2, 1, 4, 1): 1, (None, 1, 4, 1): 1, (3, 3, 0, 0): 1, (4, 4, 1, 0): 1, (5, 4, 1, 0): 1})
    kept = [r["doc_id"] for r in ngram_join.one_of_each_class(df).collect()]
    assert sorted(kept) == [1, 3, 4]


def test_join_counts_all_links_of_a_large_group(spark):
    rng = np.random.default_rng(3)
    docs = []
    for _ in range(120):
        words = [f"w{k}" for k in range(60)]
        for k in rng.integers(0, 60, 2):
            words[k] = f"x{rng.integers(1000)}"
        docs.append(" ".join(words))
    sets = [{tuple(d.split()[k : k + 5]) for k in range(56)} for d in docs]
    want = {i: sum(len(a & b) >= 0.8 * len(a | b) for j, b in enumerate(sets) if j != i) for i, a in enumerate(sets)}
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string")
    old, ngram_join.CHUNK = ngram_join.CHUNK, 32  # several chunks
    try:
        got = {r["doc_id"]: r["n_links"] for r in ngram_join.jaccard_join(df).collect()}
    finally:
        ngram_join.CHUNK = old
    assert got == want


@pytest.mark.parametrize("two_sided", [False, True])
def test_large_blocks_are_compared_by_bounded_tiles(two_sided):
    import tracemalloc

    rng = np.random.default_rng(8)
    groups = [rng.integers(0, 2**63, 12, np.uint64) for _ in range(40)]
    sets = [np.sort(np.r_[groups[rng.integers(40)][: rng.integers(9, 13)], rng.integers(0, 2**63, rng.integers(0, 3), np.uint64)]) for _ in range(5000)]
    copies, side = rng.integers(1, 4, 5000), rng.integers(0, 2, 5000) * two_sided
    tracemalloc.start()
    got = ngram_join.compare_chunks(sets, copies, side, 0.8)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 300e6  # a dense matrix of the whole block alone has 100 MB, and several are needed
    want = ngram_join.compare_chunks(sets[:900], copies[:900], side[:900], 0.8)
    tiled = ngram_join.compare_chunks(sets[:900], copies[:900], side[:900], 0.8, tile=64)
    assert all(np.array_equal(a, b) for a, b in zip(want, tiled, strict=True)) and got[1].sum() > want[1].sum() > 0


def test_climbing_ends_at_the_target():
    levels = [ngram_join.lowest_level(0.8, 20, 6, r) for r in (0.5, 0.99, 0.9999)]
    assert levels == sorted(levels, reverse=True) and levels[-1] == 4
    assert 1 - (1 - 0.8 ** levels[-1]) ** 20 >= 0.9999
    near, far = ({e: 1e6} for e in (118, 96))
    assert ngram_join.estimated_recall(near, 6, 0.8, 20, 6) > 0.9999 > ngram_join.estimated_recall(far, 6, 0.8, 20, 6)
    assert ngram_join.estimated_recall({118: 3.0}, 6, 0.8, 20, 6) < 0.9999  # three pairs prove little
    assert ngram_join.estimated_recall({}, 4, 0.8, 20, 6) == 0


def signed(spark, texts):
    rows = spark.createDataFrame(list(enumerate(texts)), "tid long, text string").repartition(4)
    return ngram_join._signed(rows, 5, 20, 6).select("tid", "signature").persist()


def test_near_copies_end_the_climb_early(spark):
    rng = random.Random(3)
    texts = []
    for _ in range(400):
        words = [f"w{rng.randrange(10**6)}" for _ in range(300)]
        texts += [" ".join(words), " ".join([*words[:-1], "end"])]
    climbed = ngram_join.climb_forest(signed(spark, texts), 0.8, 20, 6, 0.9999)
    assert climbed.level > 4 and climbed.recall >= 0.9999
    assert {tuple(sorted(r)) for r in climbed.links.collect()} == {(2 * k, 2 * k + 1) for k in range(400)}


def test_texts_that_share_a_passage_stay_apart(spark):
    rng = random.Random(4)
    passage = " ".join(f"p{k}" for k in range(40))
    texts = [" ".join([*(f"w{rng.randrange(10**6)}" for _ in range(33)), passage, *(f"w{rng.randrange(10**6)}" for _ in range(33))]) for _ in range(1500)]
    climbed = ngram_join.climb_forest(signed(spark, texts), 0.8, 20, 6, 0.9999)
    assert climbed.level == 4 and climbed.links.count() == 0


def test_large_nodes_are_linked_through_leaders(spark):
    rng = random.Random(5)
    texts = []
    for k in range(300):
        words = [f"b{j}" for j in range(200)]
        for _ in range(rng.randrange(1, 4)):
            words[rng.randrange(200)] = f"x{rng.randrange(10**6)}"
        texts.append(" ".join(words))
    links = ngram_join.climb_forest(signed(spark, texts), 0.8, 20, 6, 0.9999, piece=16).links
    assert connected_components(links).filter("root = 0").count() == 300


def test_pairs_within_groups():
    sizes = np.array([1, 4, 0, 3, 2])
    got = [(int(i), int(j)) for a, b in ngram_join.pairs_within(sizes, 3) for i, j in zip(a, b, strict=True)]
    starts = np.cumsum(np.r_[0, sizes])
    assert sorted(got) == sorted((i, j) for a, b in zip(starts, starts[1:]) for i in range(a, b) for j in range(i + 1, b))


@pytest.mark.parametrize(("bits", "most_bits"), [(16, 29), (6 + 3, 29), (20, 17), (24, 19), (62, 29)])
def test_repeats_equal_brute_force_for_any_sketch(spark, bits, most_bits):
    rng = np.random.default_rng(4)
    shared = [f"s{k}" for k in range(50)]
    docs = []
    for i in range(40):
        words = [f"v{x}" for x in rng.integers(0, 5000, rng.integers(0, 120))]
        if i % 3 == 0:
            words[10:10] = shared[: rng.integers(30, 51)]
        docs.append(" ".join(words))
    docs += ["a " * 80, "b " * 34, "c " * 35, docs[1], docs[1]]
    places = {}
    for i, d in enumerate(docs):
        w = d.split()
        for k in range(len(w) - 34):
            places.setdefault(tuple(w[k : k + 35]), []).append((i, k))
    gone = {(i, k + j) for at in places.values() if len(at) > 1 for i, k in at for j in range(35)}
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string").repartition(3)
    for r in substring_dedup.remove_repeats(df, bits=bits, most_bits=most_bits).collect():
        w = docs[r["doc_id"]].split()
        kept = [x for k, x in enumerate(w) if (r["doc_id"], k) not in gone]
        assert (r["n_words"], r["n_removed"], r["kept"]) == (len(w), len(w) - len(kept), " ".join(kept))


def test_cells_of_texts_are_the_same_with_hot_and_rare_ones(spark):
    rng = np.random.default_rng(6)
    shared = " ".join(f"s{k}" for k in range(60))
    texts = [" ".join(f"v{x}" for x in rng.integers(0, 5000, 80)) for _ in range(30)]
    texts = [f"{t} {shared}" if i % 3 == 0 else t for i, t in enumerate(texts)] + texts[1:3] + ["", "a " * 200, "short text"]
    df = spark.createDataFrame([(t, i, 0) for i, t in enumerate(texts)], "text string, k long, check int").repartition(4)
    df = df.withColumn("check", F.hash("text"))
    got = [{(r["k"], c) for r in substring_dedup.repeated_cells(df, 40, hot_cells=n).collect() for c in r["cells"]} for n in (1, 60, 10_000)]
    places = Counter()
    for r in substring_dedup.text_cells(df, 40, 35, 8).collect():
        places[r["cell"]] += r["n"]
    want = {(r["k"], r["cell"]) for r in substring_dedup.text_cells(df, 40, 35, 8).collect() if places[r["cell"]] > 1}
    assert got == [want] * 3 and len(want) > 30


@pytest.mark.parametrize("rows", [[], [(1, None, "x"), (1, "", None), (None, "w " * 90, "y"), (None, "w " * 90, "y")]])
def test_joined_sketch_on_odd_rows(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string, _cells string")
    few, many = (substring_dedup.remove_repeats(df, bits=20, most_bits=m) for m in (29, 9))
    assert few.columns == many.columns and sorted(map(str, few.collect())) == sorted(map(str, many.collect()))


def test_mix_is_whole_and_repeatable(odd, spark, tables):
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    a, b = (sorted(map(tuple, mixing.op7_source_mix(spark, tables).collect()), key=str) for _ in range(2))
    assert a == b and len(a) == docs.count()
    total = sum(r[1] for r in a)
    assert sum({r[3]: r[3] for r in a}.values()) <= 1.5 * total + 1e-6 and all(r[4] in (0, r[1], 2 * r[1]) for r in a)
    big = max(r[1] for r in a)
    assert 1.5 * total - big <= sum(r[4] for r in a) <= 1.5 * total


def mix_by_hand(rows):
    """(doc_id, source, size) -> times taken per row, one long queue; null ids last."""
    names = sorted({s for _, s, _ in rows})
    total = sum(n for *_, n in rows)
    own = {s: sum(n for _, x, n in rows if x == s) for s in names}
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    target, rest, free = {}, 1.5 * total, set(names)
    while full := [s for s in free if 2 * own[s] <= weight[s] * rest / sum(weight[x] for x in free)]:
        least = min(full, key=lambda s: 2 * own[s] / weight[s])
        target[least] = 2 * own[least]
        rest -= target[least]
        free.remove(least)
    target |= {s: weight[s] * rest / sum(weight[x] for x in free) for s in free}
    queue = []
    for k, s in enumerate(names):
        spent = 0
        for epoch in (1, 2):
            def place(i):
                d, _, n = rows[i]
                return (1, 0, n) if d is None else (0, ((d % 2147483647) * 48271 % 2147483647 * 69621 + epoch * 7919) % 2147483647, d)

            for i in sorted((i for i, r in enumerate(rows) if r[1] == s), key=place):
                spent += rows[i][2]
                d = rows[i][0]
                queue.append((spent / target[s], k, d is None, d or 0, epoch, i))
    taken, spent = Counter(), 0
    for *_, i in sorted(queue):
        spent += rows[i][2]
        if spent <= 1.5 * total:
            taken[i] += 1
    return [taken[i] for i in range(len(rows))]


@pytest.mark.parametrize("slice_rows", [1_000_000, 1])
def test_rows_without_id_queue_like_others(spark, slice_rows):
    rng = np.random.default_rng(9)
    rows = [(None if rng.random() < (0.9 if k % 3 == 0 else 0.1) else k, f"s{k % 3}", int(rng.integers(1, 40))) for k in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, source string, size long")
    got = Counter((r["doc_id"], r["source"], r["size"], r["copies"]) for r in mixing.fair_queue(df, "doc_id", slice_rows=slice_rows).collect())
    want = Counter((*r, n) for r, n in zip(rows, mix_by_hand(rows)))
    assert got == want and sum(n for (d, *_, c), n in got.items() if d is None and c) > 50


def test_revisits_without_address_or_time(spark):
    rows = [
        (1, "response", "http://a.com/x", 10, 200, {"etag": '"1"', "content-length": "5"}), (2, "response", "HTTP://WWW.A.com:80/x/", 20, 200, {"etag": '"2"'}),
        (3, "revisit", "https://a.com/x#f", 20, 304, {"etag": 'W/"1"', "content-length": "0", "age": "1"}), (4, "revisit", "http://a.com/x", 21, 304, None),
        (5, "revisit", None, 30, 304, None), (6, "revisit", "http://a.com/x", None, 304, None), (7, "response", "http://a.com/x", 15, 404, {}), (8, "revisit", "http://a.com/x", 10, 304, {}),
    ]
    df = spark.createDataFrame(rows, "record_id long, kind string, uri string, time long, status int, headers map<string,string>").withColumn("url", whole_text("uri"))
    out = {r["record_id"]: r for r in revisits.resolve_revisits(df).collect()}
    assert {k: (r["refers_to"], r["outcome"]) for k, r in out.items()} == {3: (1, "resolved"), 4: (2, "assumed"), 5: (None, "no_earlier"), 6: (None, "no_earlier"), 8: (None, "no_earlier")}
    assert out[3]["headers"] == {"etag": 'W/"1"', "content-length": "5", "age": "1"}
    assert revisits.resolve_revisits(df.limit(0)).count() == 0


def test_one_address_with_most_records(spark):
    rows = [(k, "response" if k % 5 == 0 else "revisit", "http://hot.com/", k, 200 if k % 5 == 0 else 304, {}) for k in range(500)]
    df = spark.createDataFrame(rows, "record_id long, kind string, uri string, time long, status int, headers map<string,string>")
    for slices in (8, 300):
        found = revisits.resolve_revisits(df, slices=slices).collect()
        assert len(found) == 400 and all(r["refers_to"] == r["record_id"] // 5 * 5 for r in found)


@pytest.mark.parametrize("n", [0, 1, 2, 7, 64, 1000])
def test_slices_of_times(spark, n):
    cuts = [3 * k for k in range(n)]
    found = spark.range(-3, 3 * n + 5).select("id", revisits.slice_of(F.col("id"), cuts).alias("slice")).collect()
    assert all(r["slice"] == sum(c <= r["id"] for c in cuts) for r in found)


def test_license_spellings(spark):
    mit = licenses.KNOWN_LICENSES[0][1]
    texts = [mit, "Copyright (c) 2020 Somebody\nAll rights reserved.\n\n" + mit.upper().replace("\n\n", "\n* "), "released under the mit licence", "Code.\nReleased under the MIT Licence!\nEnd", mit + " extra", None, ""]
    out = {r["doc_id"]: r for r in licenses.scan_licenses(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [out[k]["license"] for k in range(7)] == ["MIT", "MIT", "MIT notice", None, None, None, None]
    assert out[3]["notices"] == ["MIT notice"] and out[5]["license_digest"] is None


def test_quality_order_changes_no_verdict(odd):
    orders = [list(quality_rules.RULES), list(quality_rules.RULES)[::-1]]
    kept = [sorted((r["doc_id"], r["rejected_by"] is None) for r in quality_rules.quality_cascade(odd, order=o).collect()) for o in orders]
    assert kept[0] == kept[1]
    order = quality_rules.order_rules(quality_rules.profile_rules(odd))
    assert {rule.name for rule, _ in order} == {r.name for r in quality_rules.RULES}
    assert order == quality_rules.order_rules(quality_rules.profile_rules(odd.repartition(3)))  # reruns agree



def test_classifier_on_held_out_labels(spark, tables):
    found = quality_trees.op10_quality_trees(spark, tables.replace("0.001", "0.01"))
    labels = spark.read.parquet(f"{tables.replace('0.001', '0.01')}/labels.parquet").select("doc_id", "quality")
    rows = [r for r in found.join(labels, "doc_id").collect() if r["held_out"]]
    assert len(rows) > 50 and np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.95
    assert re.fullmatch("[01]", str(rows[0]["predicted"])) and all(0 <= r["score"] <= 1 for r in rows)


def test_forest_walk_equals_a_plain_walk():
    rng = np.random.default_rng(5)
    x = rng.random((300, 15))
    y = (x[:, 0] + x[:, 3] > 1).astype(float)
    forest = quality_trees.fit_forest(x, y, trees=10, depth=3)
    for row, score in zip(x[:20], forest.scores(x[:20])):
        margin = forest.base
        for f, limit, leaf in zip(forest.feature, forest.limit, forest.leaf):
            k = 0
            while k < len(f):
                k = 2 * k + 1 + (row[f[k]] > limit[k])
            margin += leaf[k - len(f)]
        assert score == pytest.approx(1 / (1 + np.exp(-margin)))
    assert (forest.scores(x) > 0.5).astype(float).tolist() == pytest.approx(y.tolist(), abs=1) and ((forest.scores(x) > 0.5) == y).mean() > 0.95
