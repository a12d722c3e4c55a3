import zlib
from collections import defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

from evenmine.llm import packing
from evenmine.llm.tokens import encoder


@pytest.fixture(scope="module")
def slow():
    return Tokenizer.from_file(packing.tokenizer_path())


ODD = ["", " ", "a<|endoftext|>b", "a  \n\n b　 c 1234 '’s don't", "́x", "🙂 tab\t\t", "\r\n\r\n", "x" * 3000, "it's we'll I'M"]


def test_encoder_equals_the_reference_library(slow, documents):
    fast = encoder(packing.tokenizer_path())
    for t in ODD + [r["text"] for r in documents.collect()]:
        assert list(fast(t)) == slow.encode(t, add_special_tokens=False).ids


def check(rows, docs, slow):
    """Every id in exactly one piece, windows gapless, padding only where no power of two."""
    whole = sorted(([*slow.encode(t or "", add_special_tokens=False).ids, 0] for t in docs), key=str)
    by_row, seqs = [], defaultdict(list)
    for r in rows:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
        assert zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"] and len(r["ids"]) == r["length"]
    joined = defaultdict(dict)
    for r in rows:
        joined[r["doc_id"], r["doc_tokens"]].setdefault(r["start"], []).append(r["ids"])
    for (_, n), parts in joined.items():
        copies = len(parts[0])
        for c in range(copies):
            at, ids = 0, []
            while at < n:
                piece = parts[at][c if c < len(parts[at]) else -1]
                ids += piece
                at += len(piece)
            by_row.append(ids)
    assert sorted(map(len, by_row)) == sorted(map(len, whole))
    assert sum(r["length"] for r in rows) == sum(map(len, whole))
    for parts in seqs.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 1024 and (at == 1024 or at & (at - 1) == 0)


def test_documents_are_packed_whole(documents, slow):
    rows = packing.pack(documents, packing.tokenizer_path(), shard_bytes=100_000).collect()
    check(rows, [r["text"] for r in documents.collect()], slow)


def test_messy_rows_and_empty_table(messy, empty, slow):
    check(packing.pack(messy, packing.tokenizer_path()).collect(), [r["text"] for r in messy.collect()], slow)
    assert packing.pack(empty, packing.tokenizer_path()).count() == 0


def brute_scores(docs, seed):
    """BM25 of every document for all ids of the seed, in whole units."""
    n, mean = len(docs), np.mean([len(d) for d in docs])
    out = np.zeros(n)
    for t in np.unique(docs[seed]):
        df = sum(t in d for d in docs)
        for i, d in enumerate(docs):
            if f := int((d == t).sum()):
                out[i] += round(np.log1p((n - df + 0.5) / (df + 0.5)) * f * 2.2 / (f + 1.2 * (0.25 + 0.75 * len(d) / mean)) / packing.UNIT)
    return out


@pytest.mark.parametrize("n", [40, 150])
def test_neighbours_by_brute_force_score(n):
    rng = np.random.default_rng(n)
    docs = [np.concatenate([rng.integers(1, 60, rng.integers(5, 80)), [0]]).astype(np.uint16) for _ in range(n)]
    docs += [d.copy() for d in docs[: n // 2]]  # ties
    index = packing.Index(docs)
    assert (index.matrix.shape[1] > 0) == (len(docs) > 64)
    for seed in range(0, len(docs), 7):
        free = rng.random(len(docs)) < 0.7
        score = brute_scores(docs, seed)
        assert np.abs(index.scores(seed) - score).max() <= 60  # one rounding a posting
        exact = index.scores(seed)
        order = sorted((i for i in range(len(docs)) if free[i]), key=lambda i: (-exact[i], i))
        assert index.neighbours(seed, free, 9) == order[:9]


def test_ties_go_to_the_earlier_document():
    rng = np.random.default_rng(1)
    for _ in range(300):
        n = int(rng.integers(70, 140))
        docs = [rng.integers(1, 4, 3).astype(np.uint16) for _ in range(n)]
        index, free = packing.Index(docs), rng.random(n) < 0.8
        score = index.scores(0)
        assert index.neighbours(0, free, 8) == sorted(np.flatnonzero(free).tolist(), key=lambda i: (-score[i], i))[:8]


def test_copies_meet_however_many_shards_there_are(spark):
    rng = np.random.default_rng(9)
    words = [f"w{i}" for i in range(4000)]
    texts = {i: " ".join(rng.choice(words, 120)) for i in range(600)}
    rows = [(i, t) for i, t in texts.items()] + [(1000 + i, texts[i]) for i in range(0, 600, 6)]
    rng.shuffle(rows)
    docs = spark.createDataFrame([(int(i), t) for i, t in rows], "doc_id long, text string")
    windows = defaultdict(set)
    for r in packing.pack(docs, packing.tokenizer_path(), shard_bytes=20_000).collect():
        windows[r["doc_id"]].add(r["sequence_id"])
    shard = {d: {q >> 32 for q in w} for d, w in windows.items()}
    assert len(set().union(*shard.values())) > 8
    together = [bool(windows[i] & windows[1000 + i]) for i in range(0, 600, 6)]
    assert np.mean(together) > 0.9


def test_a_hot_text_is_shared_out(spark):
    docs = spark.createDataFrame([(1, "one and the same text " * 20)] * 400, "doc_id long, text string")
    rows = packing.pack(docs, packing.tokenizer_path(), shard_bytes=4_000).collect()
    per = defaultdict(int)
    for r in rows:
        per[r["sequence_id"] >> 32] += r["length"]
    assert len(per) > 4 and max(per.values()) < 0.5 * sum(per.values())


def test_copies_share_a_window():
    rng = np.random.default_rng(4)
    docs = [rng.integers(1, 5000, 300).astype(np.uint32) for _ in range(30)]
    docs += [docs[3].copy()]
    windows = defaultdict(set)
    for d, _, _, q, _ in packing.fill(docs):
        windows[q].add(d)
    assert any({3, 30} <= w for w in windows.values())


def test_an_index_leaves_out_what_is_packed():
    """Scores of the documents left are those of the whole index, and it shrinks with them."""
    rng = np.random.default_rng(7)
    docs = [np.concatenate([rng.integers(1, 60, rng.integers(5, 80)), rng.integers(60, 900, 9), [0]]).astype(np.uint16) for _ in range(200)]
    whole, index, free = packing.Index(docs), packing.Index(docs), np.ones(200, bool)
    for _ in range(4):
        free[rng.choice(np.flatnonzero(free), 40, replace=False)] = False
        index.narrow(free)
        assert len(index.matrix) == free.sum() and len(index.docs) == free[whole.docs].sum()
        for seed in range(0, 200, 9):
            assert (index.scores(seed)[free] == whole.scores(seed)[free]).all()
            assert index.neighbours(seed, free, 9) == whole.neighbours(seed, free, 9)


def test_places_of_many_documents_at_once():
    rng = np.random.default_rng(3)
    weight = np.where(rng.random(500) < 0.8, rng.random(500), 0)
    arrival = packing.races(weight)
    docs = [rng.integers(0, 500, rng.integers(1, 9)).astype(np.uint16) for _ in range(300)]
    out = []
    for d in docs:
        number = 0
        for when in arrival:
            best = min(d.tolist(), key=lambda i, when=when: when[i])
            number = number << 16 | (best if np.isfinite(when[best]) else 0)
        out.append(number >> 1)
    assert packing.place(docs, *packing.ranked(arrival)).tolist() == out
