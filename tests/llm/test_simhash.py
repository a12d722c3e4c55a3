import numpy as np
import pytest
import xxhash

from evenmine.llm import simhash as sh
from evenmine.llm.components import components


def fingerprint(text, width):
    w = (text or "").encode().lower().split()
    runs = [b" ".join(w[i : i + width]) for i in range(len(w) - width + 1)] if len(w) >= width else [b" ".join(w)] if w else []
    hashes = [xxhash.xxh64_intdigest(r, 42) for r in runs]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def roots(n, linked):
    lab = list(range(n))

    def find(x):
        while lab[x] != x:
            x = lab[x]
        return x

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                lab[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def check(spark, docs, width=3, radius=3):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    f = [fingerprint(t, width) for _, t in rows]
    group = roots(len(rows), lambda i, j: (f[i] ^ f[j]).bit_count() <= radius)
    least = {}
    for (i, _), g in zip(rows, group, strict=True):
        if i is not None:
            least[g] = min(i, least.get(g, i))
    expected = sorted(((i, f"{x:016x}", least.get(g)) for (i, _), x, g in zip(rows, f, group, strict=True)), key=str)
    got = sh.link_equal_or_near(docs, width, radius).collect()
    assert sorted(((r["doc_id"], f"{r['f0'] & (1 << 64) - 1:016x}", r["component_id"]) for r in got), key=str) == expected


def test_against_brute_force(spark, documents):
    check(spark, documents)


def test_messy_rows(spark, messy):
    check(spark, messy)


def test_empty_table(spark, empty):
    assert sh.link_equal_or_near(empty, 3, 3).count() == 0
    assert sh.keep_one(empty).count() == 0


def planted(rng, n, words, radius):
    f = rng.integers(0, 1 << 62, size=(n, words), dtype=np.int64).astype(np.uint64) * np.uint64(3)
    for _ in range(n):
        a, b = rng.integers(0, n, 2)
        x = f[a].copy()
        for bit in rng.integers(0, 64 * words, rng.integers(0, radius + 2)):
            x[bit // 64] ^= np.uint64(1) << np.uint64(bit % 64)
        f[b] = x
    return f


@pytest.mark.parametrize("words,radius", [(1, 0), (1, 3), (1, 7), (4, 46)])
def test_bit_sliced_groups_against_popcounts(words, radius):
    rng = np.random.default_rng(radius)
    for n in (2, 63, 64, 65, 128, 200):
        f = planted(rng, n, words, radius)
        expected = roots(n, lambda i, j: int(np.bitwise_count(f[i] ^ f[j]).sum()) <= radius)  # noqa: B023
        found = dict(sh.spanning(f, radius))
        assert [found.get(i, i) for i in range(n)] == expected
    sizes = np.array([2, 64, 17, 33])
    f = np.concatenate([planted(rng, s, words, radius) for s in sizes])
    found, at = dict(sh.spanning_small(f, sizes, radius)), 0
    for s in sizes:
        part = f[at : at + s]
        expected = roots(s, lambda i, j: int(np.bitwise_count(part[i] ^ part[j]).sum()) <= radius)  # noqa: B023
        assert [found.get(at + i, at + i) - at for i in range(s)] == expected
        at += s


@pytest.mark.parametrize("n", [10, 1 << 23, 1 << 34])
def test_masks_are_complete_for_the_radius(n):
    masks = sh.by_bits(n, 3)
    rng = np.random.default_rng(1)
    for _ in range(200):
        diff = sum(1 << int(b) for b in rng.choice(64, 3, replace=False))
        assert any(not diff & m for m in masks)


def test_hot_block_is_tiled_without_losing_links(spark):
    rng = np.random.default_rng(9)
    base = int(rng.integers(1, 1 << 60))
    prints = sorted({base ^ sum(1 << int(b) for b in rng.choice(30, 2, replace=False)) for _ in range(120)})
    frame = spark.createDataFrame([(p, p) for p in prints], "f0 long, id long")
    found = sh.links(frame, sh.bit_keys(frame, 3, len(prints)), 1, 3, tile=16)
    linked = components(found).collect()
    group = roots(len(prints), lambda i, j: (prints[i] ^ prints[j]).bit_count() <= 3)
    assert len({r["root"] for r in linked}) == len({g for g in group if group.count(g) > 1})


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(7, 7), (200, 201), (201, 200)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[i] == 100 for i in range(100, 130)) and got[201] == 200


def test_near_copies_go_and_others_stay(spark):
    rng = np.random.default_rng(2)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 6))
    texts = [[word() for _ in range(300)] for _ in range(12)]
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)]
    for i in range(6):  # three words of 300 changed: similarity of five-word shingles about 0.9
        t = list(texts[i])
        for at in (40, 150, 260):
            t[at] = "changed"
        rows.append((100 + i, " ".join(t)))
    rows += [(200, rows[11][1]), (200, rows[11][1])]
    kept = {r["doc_id"] for r in sh.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert kept == set(range(12))


def jaccard(a, b, width=5):
    a, b = ({tuple(t.lower().split()[i : i + width]) for i in range(max(1, len(t.split()) - width + 1))} if t.split() else set() for t in (a, b))
    return len(a & b) / len(a | b) if a | b else 1.0


def around(rng, base, changes):
    t = base.split()
    for at in rng.choice(len(t), changes, replace=False):
        t[at] = f"x{rng.integers(1 << 30)}"
    return " ".join(t)


def near_check(spark, texts):
    group = roots(len(texts), lambda i, j: jaccard(texts[i], texts[j]) >= 0.8)
    got = {r["doc_id"]: r["component_id"] for r in sh.near_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [got[i] for i in range(len(texts))] == group


@pytest.mark.parametrize("tile", [16, 2048])
def test_near_groups_are_those_of_brute_force_around_the_bound(spark, monkeypatch, tile):
    monkeypatch.setattr(sh, "confirmed", lambda sets, f=sh.confirmed: f(sets, tile=tile))
    rng = np.random.default_rng(11)
    texts = []
    for _ in range(40):
        base = " ".join(f"w{rng.integers(1 << 30)}" for _ in range(120))
        texts += [base] + [around(rng, base, int(rng.integers(1, 8))) for _ in range(3)]
    hot = " ".join(f"w{rng.integers(1 << 30)}" for _ in range(120))
    texts += [around(rng, hot, int(rng.integers(0, 3))) for _ in range(60)]
    near = [jaccard(texts[i], texts[j]) for g in range(0, 160, 4) for i in range(g, g + 4) for j in range(g, i)]
    assert sum(0.65 <= x < 0.8 for x in near) > 20 and sum(0.8 <= x < 0.9 for x in near) > 20
    near_check(spark, texts)


def test_short_texts_at_the_bound(spark):
    rng = np.random.default_rng(12)
    texts = []
    for _ in range(60):  # four shingles of five: similarity 0.8
        w = [f"w{rng.integers(1 << 30)}" for _ in range(9)]
        texts += [" ".join(w), " ".join(w[:-1]), " ".join(w[:-2])]
    near_check(spark, texts)


def test_repeated_lines_do_not_part_equal_sets(spark):
    rng = np.random.default_rng(13)
    texts = []
    for _ in range(10):
        w = [f"w{rng.integers(1 << 30)}" for _ in range(300)]
        block = w[100:116]
        texts += [" ".join(w), " ".join(w + block * 10)]
    assert all(jaccard(texts[i], texts[i + 1]) > 0.9 for i in range(0, 20, 2))
    near_check(spark, texts)
