"""Operators on small tables with nulls, empty and repeated rows, ties and clashing columns."""

import random
import re

import pytest
from pyspark.sql import functions as F

from pathreach.llm import brown_lm, itq, mixing, nbsvm, order_minhash, packing, pii, token_files, topk, toxicity
from pathreach.llm.common import fresh_path

DOCS = "doc_id long, text string, source string, size string, row long, kept int, score int"


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(5)
    word = lambda: rng.choice("alpha beta gamma delta epsilon zeta eta theta iota kappa".split()) + str(rng.randrange(40))
    rows = [(i, " ".join(word() for _ in range(60)) + ".", f"s{i % 3}", "x", i, 1, 2) for i in range(60)]
    near = rows[0][1].split()
    near[30] = "changed"
    rows += [(100, rows[0][1].upper(), "s0", None, 1, 1, 1), (101, " ".join(near), None, "", None, None, None), (102, None, "s1", "", 0, 0, 0), (103, "", "s1", "", 0, 0, 0), (104, "one two", "s2", "", 0, 0, 0)]
    rows += [(105, "write to jo.do@mail.example.com or +1 (916) 555-6549 now", "s0", "", 0, 0, 0), (106, "again jo.do@mail.example.com and 10.1.2.3", "s0", "", 0, 0, 0)]
    rows += [(107, "twin text of five words here", "s1", "", 0, 0, 0)] * 2 + [(None, "no id at all here now", "s1", "", 0, 0, 0)]
    return spark.createDataFrame(rows, DOCS).cache()


@pytest.fixture(scope="module")
def labels(spark):
    rows = [(i, int(i % 4 > 0), int(i % 5 == 0)) for i in range(60)] + [(None, 1, 1), (3, None, None)]
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def test_mix(spark, docs):
    got = mixing.mix(docs).collect()
    assert len(got) == docs.count()
    again = {(r["doc_id"], r["size"], r["taken"]) for r in mixing.mix(docs).collect()}
    assert again == {(r["doc_id"], r["size"], r["taken"]) for r in got}
    by = {}
    for r in got:
        assert r["taken"] <= 3 * r["size"]
        x = by.setdefault(r["source"], [0, 0, r["target"], r["source_size"]])
        x[0] += r["taken"]
        x[1] += r["size"]
    total = sum(x[1] for x in by.values())
    assert abs(sum(x[2] for x in by.values()) - total) < 1e-6 * total
    for taken, size, target, said in by.values():
        assert size == said and target <= 3 * size + 1e-9 and abs(taken - target) <= 61
    assert mixing.mix(docs.filter("false")).count() == 0
    rows = mixing.mixed(docs)
    assert rows.columns == docs.columns and rows.count() == sum(r["copies"] for r in got if r["size"])


def test_targets_reshare(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 1000)], "source string, source_size long")
    got = {r["source"]: r["target"] for r in mixing.source_targets(sizes, (5, 2, 1), 1.0, 3.0).collect()}
    assert got["a"] == 30 and abs(got["b"] / got["c"] - 2) < 1e-9 and abs(sum(got.values()) - 2010) < 1e-6


def test_unequal_inclusion(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("a b c d").alias("text"), F.lit("s").alias("source"), F.when(F.col("id") % 2 == 0, 3.0).otherwise(1.0).alias("w"))
    got = mixing.mix(docs, total_share=0.5, importance=F.col("w")).groupBy((F.col("doc_id") % 2).alias("odd")).agg(F.avg("copies").alias("c")).collect()
    share = {r["odd"]: r["c"] for r in got}
    assert abs(share[0] - 0.75) < 0.04 and abs(share[1] - 0.25) < 0.04


def test_pii(spark, docs):
    got = pii.replace_pii(docs)
    assert set(got.columns) == {*docs.columns, "n_replaced"} and got.count() == docs.count()
    text = {r["doc_id"]: (r["text"], r["n_replaced"]) for r in got.collect()}
    a, b = re.findall(r"\S+@\S+", text[105][0]), re.findall(r"\S+@\S+", text[106][0])
    assert a == b and "jo.do" not in a[0] and a[0].endswith(".com") and text[105][1] == 2
    assert re.fullmatch(r"write to \S+ or \+1 \(\d{3}\) \d{3}-\d{4} now", text[105][0]) and "916" not in text[105][0]
    assert text[102] == (None, 0) and text[0][0] == docs.filter("doc_id = 0").first()["text"]
    assert {r["text"] for r in pii.replace_pii(docs).collect()} == {r[0] for r in text.values()}
    assert pii.replace_pii(docs.filter("false")).count() == 0


def test_surrogates_stay_apart_and_keep_type(spark):
    ips = spark.range(3000).select(F.lit("ip").alias("kind"), F.concat_ws(".", F.lit("10"), F.lit("0"), F.floor(F.col("id") / 250).cast("string"), (F.col("id") % 250).cast("string")).alias("canonical"))
    names = spark.createDataFrame([("name", f"{f} Smith{i}") for f in ("Mary", "John", "Анна", "Иван") for i in range(200)], "kind string, canonical string")
    cards = spark.range(300).select(F.lit("card").alias("kind"), (F.col("id") + 4000000000000000).cast("string").alias("canonical"))
    rows = pii.surrogate_table(ips.unionByName(names).unionByName(cards)).collect()
    assert len({(r["kind"], r["surrogate"]) for r in rows}) == len(rows) == 4100
    firsts = {n: k for k, v in pii.FIRST_NAMES.items() for n in v}
    for r in rows:
        if r["kind"] == "name":
            assert firsts[r["surrogate"].split()[0]] == firsts[r["canonical"].split()[0]]
        elif r["kind"] == "card":
            d = [int(c) for c in r["surrogate"]][::-1]
            assert (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0 and r["surrogate"][0] == "4"
    assert not {r["surrogate"] for r in rows} & {r["canonical"] for r in rows}


def test_near_documents(spark, docs):
    got = {}
    for r in order_minhash.near_duplicates(docs).collect():
        got.setdefault(r["doc_id"], []).append((r["class_id"], r["kept"]))
    assert got[0] == [(0, True)] and got[100] == [(0, False)] and got[101] == [(0, False)]
    assert got[102] == [(102, True)] and got[103] == [(103, True)] and sorted(got[107]) == [(107, False), (107, True)]
    assert got[None] == [(None, True)] and all(got[i] == [(i, True)] for i in range(1, 60))
    assert order_minhash.drop_near_duplicates(docs).columns == docs.columns
    assert order_minhash.drop_near_duplicates(docs).count() == docs.count() - 3
    assert order_minhash.near_duplicates(docs.filter("false")).count() == 0


def test_large_group_of_near_copies(spark):
    rng = random.Random(8)
    base = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(700):
        w = list(base)
        w[rng.randrange(200)] = f"x{i}"
        rows.append((i, " ".join(w)))
    rows += [(1000 + i, " ".join(f"q{i}-{j}" for j in range(50))) for i in range(50)]
    got = order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))
    assert got.filter("doc_id < 1000").select("class_id").distinct().count() == 1
    assert got.filter("doc_id >= 1000 AND kept").count() == 50


def test_edit_in_the_first_of_repeated_lines(spark):
    line = [f"r{i}" for i in range(12)]
    head = [f"w{i}" for i in range(200)]
    edited = [*line[:6], "changed", *line[7:]]
    rows = [(1, " ".join(head + line * 30)), (2, " ".join(head + edited + line * 29)), (3, " ".join(f"z{i}" for i in range(300)))]
    got = {r["doc_id"]: (r["class_id"], r["kept"]) for r in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (1, True), 2: (1, False), 3: (3, True)}


def test_vectors(spark):
    rng = random.Random(6)
    vec = lambda: [rng.gauss(0, 1) for _ in range(16)]
    base = vec()
    rows = [(i, [x + rng.gauss(0, 0.02) for x in base], 1) for i in range(300)] + [(500 + i, vec(), 1) for i in range(100)]
    rows += [(700, base, 2), (701, base, 1), (702, base, 1), (703, base, None), (704, [0.0] * 16, 1), (705, None, 1), (706, [None] + base[1:], 1), (707, [float("nan")] + base[1:], 1), (708, [], 1), (None, base, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("keys", F.lit(1))
    got = {r["vec_id"]: r for r in itq.near_duplicates(df).collect()}
    assert len(got) == len(rows)
    import numpy as np

    pool = {r[0]: np.array(r[1], np.float32).astype(float) for r in rows if r[2] == 1 and r[0] is not None and r[1] and None not in r[1] and all(x == x for x in r[1]) and any(r[1])}
    ids = list(pool)
    m = np.stack([v / np.linalg.norm(v) for v in pool.values()])
    close = m @ m.T >= 0.98
    want = dict(zip(ids, close.sum(1) - 1, strict=True))
    found = sum(got[i]["n_links"] for i in ids)
    assert all(got[i]["n_links"] <= want[i] for i in ids) and found >= 0.99 * sum(want.values())
    assert got[299]["component_id"] == 0 and got[701]["component_id"] == 0 and not got[701]["kept"]
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i in (700, 703, 704, 705, 706, 707, 708))


@pytest.mark.parametrize("shared", [0.0, 0.84, 0.95])
def test_planted_links_of_vectors_that_share_a_direction(spark, shared):
    import numpy as np

    rng = np.random.default_rng(9)
    turn = lambda x: x / np.linalg.norm(x, axis=-1, keepdims=True)
    x = turn(rng.standard_normal((1600, 64)))
    x = turn(x * np.sqrt(1 - shared**2) + shared * np.eye(64)[0])
    side = rng.standard_normal((400, 64))
    side = turn(side - (side * x[:400]).sum(1, keepdims=True) * x[:400])
    cos = rng.uniform(0.98, 0.985, (400, 1))
    x = np.concatenate((x, cos * x[:400] + np.sqrt(1 - cos**2) * side)).astype(np.float32)
    unit = turn(x.astype(float))
    want = ((unit @ unit.T) >= 0.98).sum(1) - 1
    df = spark.createDataFrame([(i, v.tolist(), 1) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: r["n_links"] for r in itq.near_duplicates(df).collect()}
    assert want.sum() >= 780 and all(got[i] <= n for i, n in enumerate(want))
    assert sum(got.values()) >= 0.995 * want.sum(), (sum(got.values()), want.sum())


def test_top_k(spark):
    rng = random.Random(7)
    rows = [(i, [rng.choice([-1.5, 0.25, 0.5, 1.0]) for _ in range(8)]) for i in range(230)] + [(300, None), (350, [None] * 8), (400, [float("inf")] * 8), (None, [1.0] * 8), (450, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit("x"))
    got = {}
    for r in topk.top_k(df, F.col("vec_id") % 50 == 0, tile=2).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    ints = {i: [int(256 * x // 1) for x in v] for i, v in rows if i is not None and v and None not in v and float("inf") not in v and len(v) == 8}
    for q in (0, 50, 100, 150, 200):
        best = sorted((-sum(a * b for a, b in zip(ints[q], v, strict=True)), i) for i, v in ints.items() if i != q)[:5]
        assert sorted(got[q]) == [(n + 1, i, -s) for n, (s, i) in enumerate(best)]
    assert set(got) == {0, 50, 100, 150, 200}


def test_classifiers(spark, docs, labels):
    for fit, score in ((nbsvm.fit, nbsvm.score), (toxicity.fit, toxicity.score)):
        got = score(docs, fit(docs, labels)).collect()
        assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got)
        none = score(docs, fit(docs, labels.filter("false"))).collect()
        assert len({r["score"] for r in none}) == 1
        assert score(docs.filter("false"), fit(docs, labels)).count() == 0


def test_classifiers_count_all_labelled_rows(spark):
    """A telling word that the bounded sample hardly holds, but many labelled rows do."""
    rng = random.Random(14)
    plain = lambda n: " ".join(rng.choice("river table green walk paper stone light under music house".split()) for _ in range(n))
    rows, marks = [], []
    for i in range(6000):
        bad = i % 2
        sign = "zorblaxian" if i % 100 == 1 else "grumpfels"
        rows.append((i, f"{plain(12)} {sign if bad else plain(1)} {plain(12)}."))
        marks.append((i, 1 - bad, bad))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    new = spark.createDataFrame([(1, f"{plain(12)} zorblaxian {plain(12)}."), (2, plain(25) + "."), (3, f"{plain(12)} grumpfels {plain(12)}.")], "doc_id long, text string")
    tox = {r["doc_id"]: r["score"] for r in toxicity.score(new, toxicity.fit(docs, labels, per_class=60)).collect()}
    qual = {r["doc_id"]: r["score"] for r in nbsvm.score(new, nbsvm.fit(docs, labels, per_class=60)).collect()}
    assert tox[1] >= 0.5 > tox[2] and tox[3] >= 0.5, (tox, qual)
    odds = {i: p / (1 - p) for i, p in qual.items()}
    assert odds[1] < 0.5 * odds[2] and qual[3] < 0.5 < qual[2], (tox, qual)


def test_toxic_sentences_are_located(spark):
    m = toxicity.Model({b: 12.0 for b in toxicity.word_bins("awful")[:1]}, -8.0, 0.0)
    df = spark.createDataFrame([(1, "A fine day. You awful thing! All good."), (2, "Nothing here."), (3, None)], "doc_id long, text string")
    hit = toxicity.locate(df, m).collect()
    assert [(r["doc_id"], r["sentence"]) for r in hit] == [(1, "You awful thing!")]
    got = {r["doc_id"]: (r["predicted"], r["worst_sentence"]) for r in toxicity.score(df, m).collect()}
    assert got == {1: (1, 1), 2: (0, 0), 3: (0, -1)}


def test_token_files(spark, docs):
    path = fresh_path(spark, "tokens")
    token_files.write_tokens(docs, path, page_rows=7)
    got = token_files.read_tokens(spark, path).orderBy("start").collect()
    assert len(got) == docs.count() and got[0]["start"] == 0 and got[-1]["doc_id"] is None
    assert all(a["start"] + a["n_tokens"] == b["start"] for a, b in zip(got, got[1:], strict=False))
    assert all(r["tokens"][-1] == 2 and len(r["tokens"]) == r["n_tokens"] for r in got)
    assert [r["doc_id"] for r in got[:-1]] == sorted(r["doc_id"] for r in got[:-1])
    plan = token_files.read_tokens(spark, path).select("doc_id", "n_tokens")._jdf.queryExecution().executedPlan().toString()
    assert "tokens:array" not in plan


def test_packing(spark, docs):
    got = packing.pack(docs)
    per = got.groupBy("sequence_id").agg(F.sum("length").alias("n")).collect()
    assert all(r["n"] <= 1024 and r["n"] & (r["n"] - 1) == 0 for r in per)
    assert got.filter("doc_id = 103").first()["doc_tokens"] == 1
    assert packing.pack(docs.filter("false")).count() == 0


def test_language_model(spark, docs):
    """Counts and base scores against a plain version; classes and scores by their sums."""
    import math
    from collections import Counter

    import numpy as np

    rows = [(r["doc_id"], (r["text"] or "").lower().split()) for r in docs.collect()]
    seen = Counter(w for i, ws in rows if i is not None and i < 40 for w in [*ws, None])
    n, v = sum(seen.values()), len(seen)
    fitted = brown_lm.fit(docs, F.col("doc_id") < 40, passes=2)
    got = brown_lm.score(fitted).collect()
    assert len(got) == len(rows) and fitted.model.n == n == 40 * 61 and fitted.model.v == v
    key = lambda r: (r[0] is None, r[0] or 0, r[1])
    want = sorted([(i, len(ws) + 1, sum(seen[w] > 0 for w in [*ws, None]), sum(math.log10((seen[w] + 1) / (n + v + 1)) for w in [*ws, None])) for i, ws in rows], key=key)
    for a, b in zip(sorted([(r["doc_id"], r["n_tokens"], r["n_known"], r["base_score"]) for r in got], key=key), want, strict=True):
        assert a[:3] == b[:3] and abs(a[3] - b[3]) < 1e-9
    again = brown_lm.score(fitted, docs).collect()
    assert sorted((r["doc_id"] or -1, round(r["score"], 9)) for r in again) == sorted((r["doc_id"] or -1, round(r["score"], 9)) for r in got)
    m, words = fitted.model, fitted.words.collect()
    assert len(m.frequent) + len(words) + 1 == v and sum(r["n"] for r in words) + m.count[: len(m.frequent) + 1].sum() == n
    assert all(0 < r["cls"] < len(m.mass) for r in words) and m.bigram.sum() == n
    share = np.bincount(m.cls[: len(m.frequent) + 1], m.count[: len(m.frequent) + 1] + 1, minlength=len(m.mass))
    for r in words:
        share[r["cls"]] += r["n"] + 1
    assert np.allclose(share + 1, m.mass)
    nothing = brown_lm.fit(docs, F.lit(False), passes=1)
    assert all(r["n_known"] == 0 for r in brown_lm.score(nothing).collect())
    assert brown_lm.score(brown_lm.fit(docs.filter("false"), passes=1)).count() == 0


def test_rarer_words_choose_by_their_neighbours(spark):
    """Words of one ending that stand in unlike places part; each row is one word's place."""
    rng = random.Random(21)
    left, right = [f"l{i}" for i in range(8)], [f"r{i}" for i in range(8)]
    rows = [(i, " ".join(rng.choice(left) + " " + rng.choice(right) for _ in range(200))) for i in range(400)]
    rows += [(1000 + i, f"{rng.choice(right)} {'xing' if i % 2 else 'ying'} {rng.choice(right)}" if i % 2 else f"{rng.choice(left)} ying {rng.choice(left)}") for i in range(24)]
    share, brown_lm.SHARE = brown_lm.SHARE, 2.0**-10
    try:
        fitted = brown_lm.fit(spark.createDataFrame(rows, "doc_id long, text string"), classes=6, passes=5, prior=1.0)
    finally:
        brown_lm.SHARE = share
    got = {bytes(r["word"]): (r["n"], r["cls"]) for r in fitted.words.collect()}
    m = fitted.model
    assert set(got) == {b"xing", b"ying"} and got[b"xing"][0] == got[b"ying"][0] == 12
    assert got[b"xing"][1] != got[b"ying"][1] and len({m.cls[m.frequent[w.encode()]] for w in left}) >= 1


def test_brown_numbers_are_stored_in_small_row_groups(spark, tmp_path):
    """Readers decode up to 4,096 rows of a row group at once, so no group holds many chunks."""
    import glob

    import pyarrow.parquet as pq

    from pathreach.components import LARGE_ROWS, staged

    big = spark.range(0, 24, 1, 1).selectExpr("id", "cast(array_join(transform(sequence(1, 60000), x -> hex(xxhash64(id, x))), ' ') as binary) AS seq")
    groups = []
    for f in glob.glob(f"{staged(big, 'lm-test', LARGE_ROWS)._staged_at.removeprefix('file://')}/*.parquet"):
        meta = pq.ParquetFile(f).metadata
        groups += [meta.row_group(i).num_rows for i in range(meta.num_row_groups)]
    assert sum(groups) == 24 and max(groups) <= 16
    rng = random.Random(1)
    texts = spark.createDataFrame([(i, " ".join(f"{rng.random():.12f}" for _ in range(400_000))) for i in range(4)], "doc_id long, text string").coalesce(1)
    encoded = brown_lm._encoded(texts, F.lit(True), {})
    for f in glob.glob(f"{encoded._staged_at.removeprefix('file://')}/*.parquet"):
        meta = pq.ParquetFile(f).metadata
        assert meta.num_rows < 2 or meta.num_row_groups > 1
    assert encoded.select(F.explode("size").alias("n")).agg(F.sum("n")).first()[0] == 4 * 400_001
