import math
import time
from collections import Counter

import numpy as np
import pytest
from xxhash import xxh64_intdigest

from evenmine.llm import spm_sampling as s


@pytest.fixture(scope="module")
def vocab():
    return s.vocabulary(s.model_path())


def every(v, text):
    """All segmentations with their log weights."""
    t = s.BLANK + text.replace(" ", s.BLANK)
    piece = {v.surface[i].decode(): i for i in range(len(v.surface)) if v.surface[i] and not v.sp.is_byte(i)}

    def rec(p):
        if p == len(t):
            yield (), 0.0
            return
        for n in range(1, min(16, len(t) - p) + 1):
            if (i := piece.get(t[p : p + n])) is not None:
                for rest, w in rec(p + n):
                    yield (i, *rest), w + v.logp[i]
        if t[p] not in piece:
            b = t[p].encode()
            for rest, w in rec(p + 1):
                yield (*(v.byte_id[x] for x in b), *rest), w + len(b) * v.byte_logp

    return dict(rec(0))


def keys(n):
    return np.array([xxh64_intdigest(str(i).encode(), 42) for i in range(n)], np.uint64)


def test_first_and_second_samples_have_the_right_chances(vocab):
    weights = every(vocab, "thaned, on")
    z = np.logaddexp.reduce(list(weights.values()))
    p = {k: math.exp(w - z) for k, w in weights.items()}
    n = 4000
    out = s.sample_slice(s.Lattices(vocab), ["thaned, on"] * n, keys(n), 3)
    first, second = (Counter(tuple(o[j][3].tolist()) for o in out) for j in (0, 1))
    q = Counter()
    for a in p:
        for b in p:
            if a != b:
                q[b] += p[a] * p[b] / (1 - p[a])
    for seen, true in ((first, p), (second, q)):
        for k in p:
            assert abs(seen[k] / n - true[k]) < 4 * math.sqrt(true[k] / n) + 2e-3
    for o in out[:200]:
        assert len({tuple(x[3].tolist()) for x in o}) == 3
        assert o[0][1] >= o[1][1] >= o[2][1]
        assert all(math.exp(x[0]) == pytest.approx(p[tuple(x[3].tolist())], rel=1e-3) for x in o)
    # Inclusion scores make sums unbiased.
    assert np.mean([sum(math.exp(x[0]) / x[2] for x in o) for o in out]) == pytest.approx(1.0, abs=0.02)


@pytest.mark.parametrize("text", ["①", " ", "\n", "é①", "é x", "a", "the", "on ", "hi ②"])
def test_few_segmentations_are_all_given(vocab, text):
    """However small a segmentation's share: as many as there are, once each, with inclusion one."""
    weights = every(vocab, text)
    z = np.logaddexp.reduce(list(weights.values()))
    out = s.sample_slice(s.Lattices(vocab), [text], keys(1), 5000)[0]
    assert len(out) == len(weights) and {tuple(x[3].tolist()) for x in out} == set(weights)
    assert all(x[2] == 1.0 and x[0] == pytest.approx(weights[tuple(x[3].tolist())] - z, abs=1e-6) for x in out)
    assert [x[1] for x in out] == sorted((x[1] for x in out), reverse=True)


def test_exhaustive_search_has_the_right_chances(vocab):
    weights = every(vocab, "thaned")
    z = np.logaddexp.reduce(list(weights.values()))
    p = {k: math.exp(w - z) for k, w in weights.items()}
    n = 4000
    out = [s.exhaustive(vocab, "thaned", int(x), 2) for x in keys(n)]
    first, second = (Counter(tuple(o[j][3].tolist()) for o in out) for j in (0, 1))
    q = Counter()
    for a in p:
        for b in p:
            if a != b:
                q[b] += p[a] * p[b] / (1 - p[a])
    for seen, true in ((first, p), (second, q)):
        for k in p:
            assert abs(seen[k] / n - true[k]) < 4 * math.sqrt(true[k] / n) + 2e-3
    assert np.mean([sum(math.exp(x[0]) / x[2] for x in o) for o in out]) == pytest.approx(1.0, abs=0.02)


def test_seeded_by_row_key_alone(spark, documents):
    one = {(r["doc_id"], r["sample_no"]): r["ids_crc32"] for r in s.sample(documents, s.model_path()).collect()}
    two = {(r["doc_id"], r["sample_no"]): r["ids_crc32"] for r in s.sample(documents.repartition(7), s.model_path()).collect()}
    other = {(r["doc_id"], r["sample_no"]): r["ids_crc32"] for r in s.sample(documents, s.model_path(), seed=1).collect()}
    assert one == two and one != other


def test_round_trips_and_messy_rows(messy, empty, vocab):
    out = s.sample(messy, s.model_path(), k=3).collect()
    assert all(r["round_trip"] for r in out)
    assert {r["n_pieces"] for r in out if r["doc_id"] in (5, 6)} == {0}
    assert s.sample(empty, s.model_path()).count() == 0
    for r in s.encode(messy, s.model_path()).join(messy.distinct().select("doc_id", "text"), "doc_id").collect():
        assert s.decode(vocab, r["ids"]) == (r["text"] or "")


def test_lattices_survive_their_capacity(vocab, documents, monkeypatch):
    texts = [r["text"] or "" for r in documents.limit(60).collect()]
    whole = [x[0][3].tolist() for x in s.sample_slice(s.Lattices(vocab), texts, keys(60), 1)]
    monkeypatch.setattr(s, "CAPACITY", 3000)
    lat, out = s.Lattices(vocab), []
    for i in range(0, 60, 10):
        out += [x[0][3].tolist() for x in s.sample_slice(lat, texts[i : i + 10], keys(60)[i : i + 10], 1)]
    assert out == whole


def test_extreme_random_words_stay_inside_the_lattice(vocab, documents, monkeypatch):
    """Draws with every random bit set, and with none, still end where the text ends."""
    texts = [r["text"] or "" for r in documents.limit(30).collect()]
    for word in ((1 << 64) - 1, 0):
        monkeypatch.setattr(s, "mixed", lambda x, word=word: np.full_like(x, np.uint64(word)))
        lat = s.Lattices(vocab)
        for t, rows in zip(texts, s.sample_slice(lat, texts, keys(30), 1), strict=True):
            assert s.decode(vocab, rows[0][3]) == t.replace(s.BLANK, " ") and rows[0][0] <= 0


def test_query_searches_the_agenda_beyond_its_first_split(spark):
    """Eight different segmentations of every text of some length, best perturbed value first; all of a short one."""
    from tests.conftest import SF

    by_doc: dict = {}
    for r in s.query(spark, SF).collect():
        by_doc.setdefault(r["doc_id"], []).append(r)
    sizes = {r["doc_id"]: r["n"] for r in spark.read.parquet(f"{SF}/documents.parquet").selectExpr("doc_id", "length(coalesce(text, '')) AS n").collect()}
    assert set(by_doc) == set(sizes)
    for doc, rows in by_doc.items():
        rows.sort(key=lambda r: r["sample_no"])
        assert len(rows) == 8 or sizes[doc] < 20
        assert len({r["ids_crc32"] for r in rows}) == len(rows) and all(r["round_trip"] for r in rows)
        assert [r["perturbed"] for r in rows] == sorted((r["perturbed"] for r in rows), reverse=True)


def test_eight_samples_cost_few_best_encodings(vocab, spark):
    """Drawing and decoding eight samples of every text stays within a few times what the library takes for one encoding."""
    from tests.conftest import SF01

    texts = [r["text"] or "" for r in spark.read.parquet(f"{SF01}/documents.parquet").select("text").collect()]

    def cost(f):
        best = math.inf
        for _ in range(3):
            began = time.process_time()
            f()
            best = min(best, time.process_time() - began)
        return best

    one = cost(lambda: vocab.sp.encode(texts, num_threads=1))
    eight = cost(lambda: all(x[4] for rows in s.sample_slice(s.Lattices(vocab), texts, keys(len(texts)), 8) for x in rows))
    assert eight < 5 * one


def test_samples_say_whether_they_decode_to_their_text(vocab):
    texts = ["", "é① x ② and y " * 20, " a  b\n\n c", "▁a▁b", "\U0001f600 thaned, on " * 9]
    for t, rows in zip(texts, s.sample_slice(s.Lattices(vocab), texts, keys(len(texts)), 8), strict=True):
        assert all(x[4] and s.decode(vocab, x[3]) == t.replace(s.BLANK, " ") for x in rows)
