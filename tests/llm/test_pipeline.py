"""The pipeline on a small folder, and contracts of the token operators by brute force."""

import random
import zlib

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from pathreach.llm import mixing, nbsvm, packing, token_files, toxicity
from pathreach.llm.common import fresh_path
from pathreach.llm.tokens import PieceEncoder

NAMES = "doc_id long, text string, lang string, source string, n_chars long, _row long, row long, _copy int, n_replaced int, d string"


def folder(spark, tmp_path, n=120):
    rng = random.Random(3)
    word = lambda: rng.choice("river table green walk paper stone light under music house".split()) + str(rng.randrange(60))
    rows = []
    for i in range(n):
        t = " ".join(word() for _ in range(40)) + ("." if i % 3 else " call 212-555-0188 or jo@mail.example.com")
        rows.append((i, t if i % 5 else "@@ ## !! " * 20 + word(), "en", f"s{i % 3}", len(t), 7, 8, 9, 10, "x"))
    rows += [(n, rows[1][1], "en", "s0", 1, 7, 8, 9, 10, "x"), (n + 1, None, None, None, None, None, None, None, None, None), (n + 2, "", "en", "s1", 0, 7, 8, 9, 10, "x")]
    rows += [(None, rows[2][1] + " more", "en", "s1", 0, 7, 8, 9, 10, "x")] * 2 + [(n + 3, "long " + " ".join(f"w{j}" for j in range(60_000)), "en", "s1", 0, 7, 8, 9, 10, "x")]
    docs = spark.createDataFrame(rows, NAMES)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(i % 5 > 0), 0) for i in range(n)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    return spark.read.parquet(f"{tmp_path}/documents.parquet"), rows


def test_pipeline_stages(spark, tmp_path):
    docs, rows = folder(spark, tmp_path)
    d, now, kept = str(tmp_path), docs, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, now, d)
        assert after.columns == docs.columns
        after.write.parquet(f"{tmp_path}/{name}")
        now, kept[name] = spark.read.parquet(f"{tmp_path}/{name}"), spark.read.parquet(f"{tmp_path}/{name}").collect()
    model = nbsvm.fit(docs, spark.read.parquet(f"{d}/labels.parquet"))
    want = [r["doc_id"] for r in nbsvm.score(docs, model).filter("predicted = 1").collect()]
    key = lambda x: (x is None, x or 0)
    assert sorted((r["doc_id"] for r in kept["quality"]), key=key) == sorted(want, key=key) and len(want) < len(rows)
    texts = [" ".join((r["text"] or "").lower().split()) for r in kept["near_duplicates"] if r["doc_id"] is not None and (r["text"] or "").strip()]
    assert len(texts) == len(set(texts))
    assert not any("555-0188" in (r["text"] or "") or "jo@mail" in (r["text"] or "") for r in kept["private_data"])
    assert all(r["n_replaced"] in (10, None) and r["_row"] in (7, None) and r["row"] in (8, None) and r["_copy"] in (9, None) for r in kept["source_mix"])
    one = packing.pack(now).agg(F.sum("length")).first()[0]
    assert corpus_pipeline.run(spark, d).agg(F.sum("length")).first()[0] == one


def test_mix_keeps_shares(spark, tmp_path):
    docs, rows = folder(spark, tmp_path)
    got = mixing.mix(docs).collect()
    sizes = {}
    for r in rows:
        sizes[r[3]] = sizes.get(r[3], 0) + len((r[1] or "").split())
    order = sorted(sizes, key=lambda x: (x is None, x or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    left, full = float(sum(sizes.values())), {}
    while True:  # sources that the level overfills stop at three times their size
        level = (left - sum(full.values())) / max(1e-9, sum(weight[s] for s in order if s not in full))
        over = [s for s in order if s not in full and level * weight[s] > 3 * sizes[s]]
        if not over:
            break
        full |= {s: 3.0 * sizes[s] for s in over}
    want = {s: full.get(s, level * weight[s]) for s in order}
    assert len(got) == len(rows) and all(abs(r["target"] - want[r["source"]]) < 1e-6 * left and r["source_size"] == sizes[r["source"]] and r["taken"] <= 3 * r["size"] for r in got)


def test_a_hot_id_is_mixed(spark):
    docs = spark.range(3000).select(F.lit(None).cast("long").alias("doc_id"), F.lit("a b c").alias("text"), (F.col("id") % 2).cast("string").alias("source"))
    got = mixing.mix(docs).groupBy("source").agg(F.sum("taken").alias("n"), F.first("target").alias("t")).collect()
    assert all(abs(r["n"] - r["t"]) <= 3 for r in got)


def test_token_files_and_packs_equal_the_library(spark, tmp_path):
    docs, rows = folder(spark, tmp_path)
    tok = PieceEncoder().tokenizer
    ids = [(r[0], np.array(tok.encode(r[1] or "", add_special_tokens=False).ids, "<u4")) for r in rows]
    path = fresh_path(spark, "tokens")
    token_files.write_tokens(docs, path)
    got = sorted(token_files.read_tokens(spark, path).collect(), key=lambda r: r["start"])
    at = 0
    for r in got:
        assert r["start"] == at and len(r["tokens"]) == r["n_tokens"]
        at += r["n_tokens"]
    key = lambda x: (x[0] is None, x[0] or 0, len(x[1]), x[1])
    assert sorted([(r["doc_id"], list(r["tokens"])) for r in got], key=key) == sorted([(i, [*x.tolist(), 2]) for i, x in ids], key=key)
    assert [r["doc_id"] for r in got] == sorted((r["doc_id"] for r in got), key=lambda x: (x is None, x or 0))
    whole = {i: np.append(x, 0).astype("<u4") for i, x in ids if i is not None}
    spans, windows = {}, {}
    for p in packing.pack(docs).collect():
        windows.setdefault(p["sequence_id"], []).append((p["offset"], p["length"]))
        if p["doc_id"] is not None:
            x = whole[p["doc_id"]]
            assert p["doc_tokens"] == len(x) and p["ids_crc32"] == zlib.crc32(x[p["start"] : p["start"] + p["length"]].tobytes())
            spans.setdefault(p["doc_id"], []).append((p["start"], p["length"]))
    for parts, total in [*((s, len(whole[i])) for i, s in spans.items()), *((w, None) for w in windows.values())]:
        end = 0
        for a, n in sorted(parts):
            assert a == end
            end += n
        assert end == total if total is not None else end <= 1024 and end & (end - 1) == 0
    assert set(spans) == set(whole)


def test_token_file_layout(spark, tmp_path):
    import glob

    import pyarrow.parquet as pq

    docs, _ = folder(spark, tmp_path)
    token_files.write_tokens(docs, f"{tmp_path}/tokens", page_rows=10)
    for f in glob.glob(f"{tmp_path}/tokens/*.parquet"):
        group = pq.ParquetFile(f).metadata.row_group(0)
        by = {group.column(i).path_in_schema: group.column(i) for i in range(group.num_columns)}
        tokens = next(c for n, c in by.items() if n.startswith("tokens"))
        assert any("DICT" in e for e in tokens.encodings) and "DELTA_BINARY_PACKED" in by["doc_id"].encodings
        assert all(c.has_offset_index and c.has_column_index for c in by.values())


def test_spans_number_the_scored_sentences():
    words = toxicity.SentenceWords(lambda bins: bins)
    for text in ("you idiot.really nice day.", "One. Two!\n\nThree\n four (five.) six", "", "\n", " a\n", "no end " * 100):
        spans = toxicity.sentence_spans(text)
        assert len(spans) == words.sentences(text)[2]
        assert "".join(text[a:b] for a, b in spans).split() == text.split() or sum(len(text[a:b].split()) for a, b in spans) == len(text.split())
