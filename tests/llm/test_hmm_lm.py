import math
import zlib
from collections import Counter
from itertools import product

import numpy as np
import pytest

from evenmine.llm import hmm_lm as h


def brute_base(rows):
    counts = Counter()
    train = [(i, t) for i, t in rows if i is not None and zlib.crc32(str(i).encode()) % 10]
    for _, t in train:
        counts.update((t or "").encode().lower().split())
        counts[b""] += 1
    n, v = sum(counts.values()), len(counts)
    out = {}
    for i, t in rows:
        w = (t or "").encode().lower().split() + [b""]
        out[i, t or ""] = (len(w), sum(counts[x] > 0 for x in w), n, sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w))
    return out


def check(docs):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    expected = brute_base(rows)
    got = h.score(docs).collect()
    assert len(got) == len(expected)
    by = Counter((r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"], f"{r['base_score']:.5f}", r["held_out"]) for r in got)
    assert by == Counter((i, a, b, c, f"{d:.5f}", i is None or zlib.crc32(str(i).encode()) % 10 == 0) for (i, _), (a, b, c, d) in expected.items())
    return got


def test_base_against_brute_force(documents):
    got = check(documents)
    held = [r for r in got if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)


def test_messy_rows(messy):
    assert all(math.isfinite(r["score"]) for r in check(messy))


def test_small_lexicon_gives_equal_base_scores(documents, monkeypatch):
    expected = {r["doc_id"]: r["base_score"] for r in h.score(documents).collect()}
    monkeypatch.setattr(h, "LEXICON", 500)
    got = {r["doc_id"]: r["base_score"] for r in h.score(documents).collect()}
    assert got == pytest.approx(expected)


def test_empty_table(empty):
    assert h.score(empty).count() == 0


@pytest.fixture
def model():
    rng = np.random.default_rng(1)
    unit = lambda x, axis: x / x.sum(axis=axis, keepdims=True)
    return h.Model(unit(rng.random(3), 0), unit(rng.random(3), 0), unit(rng.random((3, 3)), 1), unit(rng.random((5, 3)), 0))


def paths(m, seq, first):
    for s in product(range(3), repeat=len(seq)):
        p = first[s[0]] * m.emit[seq[0], s[0]]
        for a, b, x in zip(s, s[1:], seq[1:], strict=False):
            p *= m.move[a, b] * m.emit[x, b]
        yield s, p


def test_forward_sums_over_all_paths(model):
    seqs = [np.array(x) for x in ([0], [4, 1, 2], [3, 3, 3, 1, 0], [2, 4])]
    assert h.forward(model, seqs) == pytest.approx([math.log(sum(p for _, p in paths(model, s, model.first))) for s in seqs])


def test_expected_counts_against_all_paths(model):
    seqs, begins = [np.array(x) for x in ([0, 2], [4, 1, 2, 2], [3])], np.array([True, False, True])
    starts, moves, emits = np.zeros(3), np.zeros((3, 3)), np.zeros((5, 3))
    for seq, b in zip(seqs, begins, strict=True):
        every = list(paths(model, seq, model.first if b else model.later))
        total = sum(p for _, p in every)
        for s, p in every:
            w = p / total
            if b:
                starts[s[0]] += w
            for a, c in zip(s, s[1:], strict=False):
                moves[a, c] += w
            for x, c in zip(seq, s, strict=True):
                emits[x, c] += w
    got = h.expected(model, seqs, begins)
    assert got[0] == pytest.approx(starts) and got[1] == pytest.approx(moves) and got[2] == pytest.approx(emits)


def test_training_raises_the_likelihood(model):
    rng = np.random.default_rng(2)
    seqs = [rng.integers(0, 5, 30) for _ in range(20)]
    begins = np.ones(20, bool)
    before = h.expected(model, seqs, begins)
    after = h.expected(h.Model(before[0] / before[0].sum(), model.later, before[1] / before[1].sum(axis=1, keepdims=True), before[2] / before[2].sum(axis=0)), seqs, begins)
    assert after[3] > before[3]


def test_model_is_a_distribution(documents):
    lex = h.lexicon(h.vocabulary(documents))
    m = h.train_model(h.encode(documents, lex), lex.symbols)
    assert m.emit.sum(axis=0) == pytest.approx(np.ones(h.STATES)) and m.move.sum(axis=1) == pytest.approx(np.ones(h.STATES)) and (m.emit > 0).all()


def test_training_ends_when_the_likelihood_of_all_texts_stops_rising(documents):
    lex = h.lexicon(h.vocabulary(documents))
    coarse, fine = [], []
    h.train_model(h.encode(documents, lex), lex.symbols, history=coarse)
    h.train_model(h.encode(documents, lex), lex.symbols, 1e-5, fine)
    assert fine[: len(coarse)] == pytest.approx(coarse) and len(fine) >= len(coarse) >= 2
    for seen, tolerance in ((coarse, 1e-3), (fine, 1e-5)):
        rises = [(b - a) / abs(b) for a, b in zip(seen, seen[1:], strict=False)]
        assert all(r > tolerance for r in rises[:-1]) and rises[-1] <= tolerance


def test_scores_end_to_end_against_plain_loops(documents, messy, monkeypatch):
    """Class shares and forward recursion, word by word, with a lexicon so small that every kind of word occurs."""
    monkeypatch.setattr(h, "LEXICON", 600)
    monkeypatch.setattr(h, "WORDS", 200)
    monkeypatch.setattr(h, "END", 200 + h.CLASSES)
    kept = {}

    def train(*a, inner=h.train_model, **k):
        kept["model"] = inner(*a, **k)
        return kept["model"]

    monkeypatch.setattr(h, "train_model", train)
    docs = documents.select("doc_id", "text").limit(60).union(messy.select("doc_id", "text").where("length(text) < 1000 OR text IS NULL"))
    docs = docs.sparkSession.createDataFrame(docs.collect(), "doc_id long, text string")
    got = Counter((r["doc_id"], r["n_tokens"], round(r["score"], 6)) for r in h.score(docs).collect())
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    counts = Counter()
    for i, t in rows:
        if i is not None and zlib.crc32(str(i).encode()) % 10:
            counts.update((t or "").encode().lower().split())
    single = [w for w, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0])) if len(w) <= h.LONGEST][:200]
    symbol = {w: i for i, w in enumerate(single)}
    of_class = {k: [w for w in counts if w not in symbol and h.word_class(w.decode()) == k] for k in range(h.CLASSES)}
    m, expected = kept["model"], Counter()
    for i, t in dict.fromkeys((i, t or "") for i, t in rows):
        total, state = 0.0, m.first
        words = t.encode().lower().split()
        for at, w in enumerate([*words, None]):
            if w is None:
                emit = m.emit[-1]
            elif w in symbol:
                emit = m.emit[symbol[w]]
            else:
                k = h.word_class(w.decode())
                emit = m.emit[200 + k] * (counts[w] + 0.1) / (sum(counts[x] for x in of_class[k]) + 0.1 * (len(of_class[k]) + 1))
            state = (state if at == 0 else state @ m.move) * emit
            total += math.log10(state.sum())
            state = state / state.sum()
        expected[i, len(words) + 1, round(total, 6)] += 1
    near = lambda c: sorted(((str(i), n, s) for i, n, s in c.elements()))
    for a, b in zip(near(got), near(expected), strict=True):
        assert a[:2] == b[:2] and a[2] == pytest.approx(b[2], abs=1e-4)
