"""Kernels against brute force, without Spark."""

import random
import zlib

import numpy as np
import pyarrow as pa

from pathreach.llm import brown_lm, itq, nbsvm, order_minhash, packing, toxicity, topk
from pathreach.llm.features import DIM, WordTable, ngram_bins, shape, word_and_shape
from pathreach.llm.tokens import PieceEncoder


def test_encoder_equals_library():
    enc, rng = PieceEncoder(), random.Random(3)
    parts = ["a", "b", " ", "\n", ".", ",", "é", "\xa0", "　", "\x85", "\x1c", "1", "'s", "<|endoftext|>", "\t", "\x00", "日", "word", " The", "  "]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 9))) for _ in range(3000)] + [None, ""]
    ids, off = enc.encode(pa.array(texts))
    for i, t in enumerate(texts):
        assert ids[off[i] : off[i + 1]].tolist() == enc.tokenizer.encode(t or "", add_special_tokens=False).ids, repr(t)


def test_packer_fills_every_window():
    rng = random.Random(1)
    for _ in range(30):
        sizes = [rng.choice([1, 2, 7, 64, 100, 500, 1023, 1024, 1025, 5000]) for _ in range(rng.randint(0, 40))]
        p = packing.Packer()
        for i, n in enumerate(sizes):
            p.document(i, n)
            if rng.random() < 0.3:
                p.pack()
        p.close()
        windows, covered = {}, {}
        for doc, start, length, window, offset, tier, _ in p.drain():
            assert offset == windows.get(window, 0) and length > 0
            windows[window] = offset + length
            covered.setdefault(doc, []).append((start, length))
        assert all(n <= 1024 and n & (n - 1) == 0 for n in windows.values())
        for i, n in enumerate(sizes):
            at = 0
            for start, length in sorted(covered[i]):
                assert start == at
                at += length
            assert at == n


def lcs(a, b):
    t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
    return t[-1][-1]


def test_banded_alignment():
    rng = random.Random(2)
    for _ in range(300):
        a = rng.sample(range(1000), rng.randint(1, 60))  # labelled shingles are distinct
        b = list(a)
        for j in range(rng.randint(0, 8)):
            k = rng.randrange(len(b) + 1)
            b[k : k + rng.randint(0, 1)] = [2000 + j] * rng.randint(0, 1)
        if not b:
            continue
        n = lcs(a, b)
        want = n / (len(a) + len(b) - n)
        got = order_minhash.aligned(np.array(a, np.uint64), np.array(b, np.uint64))
        assert (got >= 0.8) == (want >= 0.8)
        if want >= 0.8:
            assert abs(got - want) < 1e-12


def test_banded_alignment_of_repeated_shingles():
    rng = random.Random(12)
    for _ in range(200):
        a = [rng.randrange(6) for _ in range(rng.randint(1, 60))]
        b = list(a)
        for _ in range(rng.randint(0, 8)):
            k = rng.randrange(len(b) + 1)
            b[k : k + rng.randint(0, 1)] = [rng.randrange(8)] * rng.randint(0, 1)
        if not b:
            continue
        n = lcs(a, b)
        want = n / (len(a) + len(b) - n)
        got = order_minhash.aligned(np.array(a, np.uint64), np.array(b, np.uint64))
        assert (got >= 0.8) == (want >= 0.8)
        if want >= 0.8:
            assert abs(got - want) < 1e-12


def test_sketches_feel_order_and_edits():
    words = WordTable(order_minhash._word_hash)
    base = [f"w{i}" for i in range(400)]
    s = lambda w: order_minhash.sketches(order_minhash.shingles(" ".join(w), words))
    near = base[:200] + ["new"] + base[200:]
    assert (s(base) == s(near)).mean() > 0.6
    assert (s(base) == s(base[200:] + base[:200])).mean() < (s(base) == s(near)).mean()
    assert len(order_minhash.shingles("a b c d", words)) == 0


def test_bins_bound_the_shared_shingles():
    rng = np.random.default_rng(4)
    words = WordTable(order_minhash._word_hash)
    base = rng.integers(0, 40, 300).astype(str)
    for cut in (0, 5, 40, 299):
        other = base.copy()
        other[:cut] = rng.integers(0, 40, cut).astype(str)
        a, b = (order_minhash.shingles(" ".join(w), words) for w in (base, other))
        x, y = (np.frombuffer(order_minhash.bins(s), np.uint8).astype(int) for s in (a, b))
        shared = np.minimum(x, y).sum()
        assert shared / (len(a) + len(b) - shared) >= order_minhash.aligned(a, b, 0.0) - 1e-12
    assert set(order_minhash.bins(np.zeros(255, np.uint64))) == {255}


def test_svm_separates():
    rng = np.random.default_rng(0)
    rows, y = [], np.array([0.0, 1.0] * 100)
    for c in y:
        rows.append(np.unique(np.concatenate((rng.integers(100, 400, 20), rng.integers(0, 3, 2) + int(c) * 10))).astype(np.int32))
    m = nbsvm.train(rows, y, np.ones(200))
    assert np.mean([(m.score(r) >= 0.5) == (c == 1) for r, c in zip(rows, y, strict=True)]) > 0.97
    assert nbsvm.train([], np.zeros(0), np.zeros(0)).score(np.zeros(0, np.int32)) == 0.5


def test_shapes_and_bins():
    assert shape("Thnd***") == "Xx*" and shape("THE!!") == "X!" and shape("a1b22") == "x9x9"
    t = WordTable(word_and_shape)
    assert len(ngram_bins([], t)) == 0 and ngram_bins("a b a b".split(), t).max() < DIM


def test_mil_finds_the_sentence():
    rng = np.random.default_rng(1)
    docs, y = [], []
    for i in range(200):
        n = 6
        at = np.repeat(np.arange(n), 3)
        f = rng.integers(1, 30, 18)
        if i % 2:
            f[rng.integers(0, 18)] = 0
        docs.append((at, f, n))
        y.append(float(i % 2))
    w, b = toxicity.train(docs, np.array(y), np.ones(200), np.zeros(30))
    assert w[0] > 3 and w[0] > w[1:].max() + 2 and b < 0


def test_class_exchange_raises_likelihood():
    rng = np.random.default_rng(2)
    k, v = 5, 40
    hidden = rng.integers(0, 2, v)
    seq = [0]
    while len(seq) < 6000:
        want = 1 - hidden[seq[-1]]
        w = rng.integers(1, v)
        if hidden[w] == want or rng.random() < 0.05:
            seq.append(int(w))
    seq, cls = np.array(seq), np.zeros(v, int)
    cls[1:] = 1 + np.arange(v - 1) % (k - 1)
    worth = []
    for _ in range(4):
        before, after = np.zeros((v, k)), np.zeros((v, k))
        np.add.at(before, (seq[1:], cls[seq[:-1]]), 1)
        np.add.at(after, (seq[:-1], cls[seq[1:]]), 1)
        big = np.zeros((k, k))
        np.add.at(big, cls, after)
        worth.append(brown_lm.likelihood(big))
        cls = brown_lm.exchange(cls, before, after, big)
    assert max(worth[1:]) > worth[0] * 2


def test_itq_codes_are_balanced_and_tables_enough():
    rng = np.random.default_rng(3)
    x = rng.standard_normal((2000, 16))
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    mean, proj = itq.learn_rotation(unit, 2)
    share = ((unit - mean) @ proj > 0).mean(0)
    assert abs(share - 0.5).max() < 0.1
    assert itq.tables_needed(8, 0.98) < itq.tables_needed(16, 0.98)


def test_topk_block_selection():
    rng = np.random.default_rng(4)
    ids, scores = np.tile(rng.permutation(500), (7, 1)), rng.integers(-20, 20, (7, 500))
    got_ids, got = topk._best(ids, scores, 5)
    for r in range(7):
        want = sorted(zip(-scores[r], ids[r], strict=True))[:5]
        assert [(-s, i) for s, i in zip(got[r], got_ids[r], strict=True)] == [(a, b) for a, b in want]


def test_endings_are_stable():
    assert brown_lm.ending(b"walking") == brown_lm.ending(b"talking")
    assert 0 <= brown_lm.ending("é".encode()) < brown_lm.ENDINGS and zlib.crc32(b"") == 0


def test_pieces_encoded_together_equal_the_library():
    from pathreach.llm import tokens

    assert PieceEncoder().between is not None
    words = ["the", "Weltall", "naïve", "ÿÀ", "zzqxjk", "a", "I", "x" * 300, "end.", "so,", "don't", "3.14", "a.b", "été.", "Тест,", "漢字", "..", "."]
    texts = [" ".join(words[i % len(words)] + "ab"[: i % 3] for i in range(k, k + 90)) for k in range(40)] + ["a b", "a　", " a", "a\n", "a\n\nb", "a\x1cb", "\x85", "a\nb c", "Ā ĠĀ", "", None]
    tok = PieceEncoder().tokenizer
    for together in (tokens.TOGETHER, 1):
        encoder = PieceEncoder()
        encoder.between = encoder.between if together > 1 else None
        ids, offsets = encoder.encode(pa.array(texts, pa.string()))
        assert [ids[a:b].tolist() for a, b in zip(offsets[:-1], offsets[1:], strict=True)] == [tok.encode(t or "", add_special_tokens=False).ids for t in texts]


def test_tasks_of_a_worker_share_the_token_encoder(monkeypatch):
    from types import SimpleNamespace

    from pyspark import TaskContext

    from pathreach.llm import token_files, tokens

    made = []
    monkeypatch.setattr(TaskContext, "get", classmethod(lambda cls: SimpleNamespace(partitionId=lambda: 3)))
    monkeypatch.setattr(tokens.PieceEncoder, "_whole", lambda self, texts, own=tokens.PieceEncoder._whole: (made.append(len(texts)), own(self, texts))[1])
    texts = [f"Line {i} of a text, 12{i}%" for i in range(9)] + ["two  spaces", "", None]
    batch = pa.RecordBatch.from_arrays([pa.array(range(12)), pa.array(texts)], names=["doc_id", "text"])
    first, second = ([b.to_pydict() for b in token_files._encoder(None, 2)(iter([batch]))] for _ in range(2))
    assert first == second and len(made) == 4 and made[0] > made[2] == 0  # the second task meets no new piece
    want = tokens.PieceEncoder().tokenizer.encode_batch([t or "" for t in texts], add_special_tokens=False)
    assert first[0]["tokens"] == [[*e.ids, 2] for e in want]
