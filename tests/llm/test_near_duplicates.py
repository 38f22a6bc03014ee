import random

import numpy as np
import pandas as pd
import pytest

from isoband.llm import jaccard_join, lattice_hash, units, words
from isoband.llm.components import Forest, components, contract


def reach(n, pairs):
    forest = Forest(n)
    for a, b in pairs:
        forest.join(a, b)
    return [forest.find(i) for i in range(n)]


@pytest.mark.parametrize("seed,one_task", [(1, 0), (2, 0), (2, 500)])
def test_components_of_random_graphs(spark, monkeypatch, seed, one_task):
    monkeypatch.setattr("isoband.llm.components.ONE_TASK", one_task)
    rng = random.Random(seed)
    pairs = [(rng.randrange(120), rng.randrange(120)) for _ in range(90)] + [(k, k + 1) for k in range(150, 190)]
    edges = spark.createDataFrame(pairs, "u long, v long").repartition(3)
    want = reach(200, pairs)
    got = {r.node: r.component for r in components(edges).collect()}
    touched = {x for a, b in pairs if a != b for x in (a, b)}
    assert set(got) == touched and all(want[k] == c for k, c in got.items())
    assert contract(edges).count() <= len(pairs)
    assert components(edges.where("u < 0")).count() == 0


def test_nearest_lattice_point():
    rng = np.random.default_rng(0)
    roots = lattice_hash.shortest()
    assert len(roots) == 240 and np.allclose((roots**2).sum(1), 2)
    x = rng.standard_normal((400, 8)) * 2
    near = lattice_hash.nearest_e8(x) / 2.0
    whole = np.abs(near - np.rint(near)).max(1) < 1e-9
    assert (np.rint(near[whole].sum(1)) % 2 == 0).all() and np.allclose(near[~whole] % 1, 0.5)
    gap = ((x - near) ** 2).sum(1)
    # no neighbouring lattice point is nearer, and the covering radius is one
    assert (gap[:, None] <= ((x[:, None] - near[:, None] - roots[None]) ** 2).sum(2) + 1e-9).all() and gap.max() <= 1 + 1e-9


def test_embedding_links_against_brute_force(spark):
    rng = np.random.default_rng(4)
    centre = rng.standard_normal((20, 64))
    x = np.concatenate([c + rng.standard_normal((30, 64)) * s for c, s in zip(centre, np.linspace(0.02, 0.5, 20))] + [rng.standard_normal((60, 64))])
    x[5] = x[6]
    rows = [(k, v.astype(np.float32).tolist()) for k, v in enumerate(x)]
    odd = [(1000, None), (1001, [0.0] * 64), (1002, [float("nan")] * 64), (1003, [None] + [1.0] * 63), (1004, []), (1005, [1.0, 2.0]), (1006, [2.0, 4.0])]
    vectors = spark.createDataFrame([(k, e, "l", "c") for k, e in rows + odd], "vec_id long, embedding array<float>, label string, kept string")
    out = {r.vec_id: r for r in lattice_hash.near_duplicates(spark, vectors, block=8).collect()}
    assert len(out) == len(rows) + len(odd)
    u = x.astype(np.float32).astype(float)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    hit = u @ u.T >= 0.9
    np.fill_diagonal(hit, False)
    found = sum(out[k].n_links for k, _ in rows)
    assert found <= hit.sum() and found >= 0.98 * hit.sum()
    assert all(out[k].n_links == 0 and out[k].kept for k in range(1000, 1005)) and out[1005].n_links == 1 and out[1006].component_id == 1005
    assert out[5].component_id == out[6].component_id and all(r.kept == (r.vec_id == r.component_id) for r in out.values())
    assert lattice_hash.near_duplicates(spark, vectors.where("vec_id < 0")).count() == 0


def brute_links(vectors):
    """(links, smallest reachable id) per row of (id, vector), all vectors usable."""
    u = np.array([v for _, v in vectors], np.float64)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    hit = u @ u.T >= 0.9
    np.fill_diagonal(hit, False)
    root = reach(len(vectors), np.argwhere(np.triu(hit)).tolist())
    name = {}
    for (k, _), r in zip(vectors, root):
        name[r] = min(name.get(r, k), k)
    return sorted((k, int(n), name[r]) for (k, _), n, r in zip(vectors, hit.sum(1), root))


def test_repeated_ids_keep_their_links(spark):
    """One id with two vectors, each near another id's: no class gets lost, and components carry the smallest id."""
    rng = np.random.default_rng(9)
    a, b, c = rng.standard_normal((3, 64)).astype(np.float32)
    near = lambda v: (v + rng.standard_normal(64) * 0.05).astype(np.float32)
    rows = [(1, a), (1, b), (2, near(a)), (3, near(b)), (3, c), (4, c), (4, c), (0, near(near(a)))]
    rows = [(k, v.tolist()) for k, v in rows]
    frame = spark.createDataFrame([(k, v, "x") for k, v in rows] + [(None, a.tolist(), "x"), (None, None, "x")], "vec_id long, embedding array<float>, node string")
    got = lattice_hash.near_duplicates(spark, frame).collect()
    with_null = sorted((r.vec_id, r.n_links, r.component_id) for r in got if r.vec_id is not None)
    want = brute_links([*rows, (10**6, a.tolist())])
    assert with_null == [w for w in want if w[0] != 10**6]
    assert sorted((r.n_links, r.component_id is None, r.kept) for r in got if r.vec_id is None) == [(0, True, True), (3, False, False)]


def test_recall_at_the_limit(spark):
    """Pairs at a cosine just above 0.9, the hardest there are, and just below it."""
    rng = np.random.default_rng(2)
    n = 1500
    a = rng.standard_normal((n, 64))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    b = rng.standard_normal((n, 64))
    b -= (b * a).sum(1, keepdims=True) * a
    b /= np.linalg.norm(b, axis=1, keepdims=True)
    cos = np.where(np.arange(n) % 2 == 0, 0.9001, 0.8999)[:, None]
    x = np.concatenate([a, cos * a + np.sqrt(1 - cos * cos) * b])
    frame = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>").repartition(4)
    links = {r.vec_id: r.n_links for r in lattice_hash.near_duplicates(spark, frame).collect()}
    found = np.array([links[k] for k in range(n)])
    assert found[::2].mean() >= 0.98 and not found[1::2].any()


def test_hot_buckets_leave_in_pieces(spark, monkeypatch):
    monkeypatch.setattr(lattice_hash, "WHOLE_LIST", 5)
    rng = np.random.default_rng(6)
    base = rng.standard_normal((3, 64))
    rows = [(k, (base[k % 3] + rng.standard_normal(64) * 0.03).astype(np.float32).tolist()) for k in range(90)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = lattice_hash.near_duplicates(spark, frame, block=7).collect()
    assert sorted((r.vec_id, r.n_links, r.component_id) for r in got) == brute_links(rows)


def brute_groups(texts):
    words = [(t or "").encode().lower().split() for t in texts]
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in words]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if sets[i] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j])]
    return [len(s) for s in sets], reach(len(sets), pairs)


def test_jaccard_groups_against_brute_force(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(rng.randrange(1, 4)))
    texts = [None, "", " ", "a", "A", "a b", "a b c d e", "É b c d e", "é b c d e"]
    for size in (8, 30, 120, 1300):
        for _ in range(3):
            base = [word() for _ in range(size)]
            for _ in range(14):
                copy = list(base)
                for _ in range(rng.randrange(0, max(2, size // 25))):
                    copy[rng.randrange(size)] = word()
                texts.append(" ".join(copy))
    passage = " ".join(word() for _ in range(60))
    texts += [passage + " " + " ".join(word() for _ in range(80)) for _ in range(40)] + [passage] * 5
    rng.shuffle(texts)
    docs = spark.createDataFrame([(k, t, "x") for k, t in enumerate(texts)], "doc_id long, text string, component_id string").repartition(5)
    sizes, groups = brute_groups(texts)
    got = {r.doc_id: r for r in jaccard_join.similar_groups(spark, docs, block=16).collect()}
    assert len(got) == len(texts)
    assert [got[k].n_shingles for k in range(len(texts))] == sizes and [got[k].component_id for k in range(len(texts))] == groups
    assert jaccard_join.similar_groups(spark, docs.limit(0)).count() == 0


def test_sketches_lose_no_pair_and_search_is_exact():
    rng = np.random.default_rng(0)
    for n in (10, 900, 1100, 3000):
        base = rng.integers(0, 1 << 62, n).astype(np.uint64)
        sets = []
        for share in (0, 0.02, 0.05, 0.1, 0.11, 0.12, 0.2, 0.5, 1):
            s, k = base.copy(), int(share * n)
            s[rng.choice(n, k, replace=False)] = rng.integers(0, 1 << 62, k).astype(np.uint64)
            sets.append(np.unique(s))
        size, rows = np.array([len(s) for s in sets]), np.arange(len(sets))
        true = np.array([[jaccard_join.similar(len(np.intersect1d(a, b)), len(a), len(b)) for b in sets] for a in sets])
        assert (jaccard_join.may_be_similar([jaccard_join.sketch(s) for s in sets], size, rows, rows) >= true).all()
        index = jaccard_join.TOccurrence(sets)
        for i, s in enumerate(sets):
            found, count = index.overlaps(s)
            assert set(found) == set(np.flatnonzero(true[i])) and all(c == len(np.intersect1d(s, sets[f])) for f, c in zip(found, count))
    assert jaccard_join.shingle_set(None).size == 0


def test_word_hashes_tell_words_apart(monkeypatch):
    rng = random.Random(3)
    texts = ["", " ", "a", "A  a\tb\n", "É é x\x0by\x1cz", "ab ba aab aba baa", "\x00 \x01 \ud800 " + "q" * 2000 + " " + "q" * 1999 + "r"]
    texts += ["".join(rng.choice("abAB \t\n\r\x0b\x0c\x1c\x85é") for _ in range(rng.randrange(200))) for _ in range(200)]
    texts.append(" ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randrange(1, 9))) for _ in range(60_000)))
    known = {}
    for piece in (words.PIECE, 50):
        monkeypatch.setattr(words, "PIECE", piece)
        for t in texts if piece > 50 else texts[:-1]:
            split, hashes = words.split_lower(t), words.word_hashes(t).tolist()
            assert len(split) == len(hashes)
            for w, h in zip(split, hashes):
                assert known.setdefault(w, h) == h
    assert len(set(known.values())) == len(known) > 30_000
    # strings that collide under plain polynomials modulo 2^64
    a = "a"
    for _ in range(11):
        a += a.translate({97: 98, 98: 97})
    pair = words.word_hashes(a + " " + a.translate({97: 98, 98: 97}))
    assert pair[0] != pair[1]


def test_hot_prefix_lists_are_pieced_together(spark, monkeypatch):
    """Lists longer than a batch's share come out in pieces under their token and still link everything."""
    monkeypatch.setattr(jaccard_join, "WHOLE_LIST", 4)
    base = " ".join(f"w{k}" for k in range(60))
    texts = [base + f" tail{k}" for k in range(20)] + ["other text of its own that nobody shares at all"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    monkeypatch.setattr(jaccard_join, "SKETCH_BLOCKS", 1)
    got = {r.doc_id: r.component_id for r in jaccard_join.similar_groups(spark, docs, block=3).collect()}
    assert got == {**{k: 0 for k in range(20)}, 20: 20}


@pytest.mark.parametrize("seed", [0, 1, 2])
def test_large_groups_lose_no_connection(spark, seed):
    """Points of a line, connected when they are at most one apart: chains, crowds and loners in groups of many blocks."""
    rng = random.Random(seed)
    place, rows = {}, []
    for g in range(4):
        spots = [rng.randrange(0, [10, 60, 200, 400][g]) for _ in range([40, 60, 60, 5][g])] + [1000 + k for k in range(12)]
        for x in spots:
            place[len(place)] = x
            rows.append((g, len(place) - 1))
    known = spark.createDataFrame(list(place.items()), "node long, x long")

    def work(pdf, starts):
        nodes, x, out = pdf["node"].to_numpy(), pdf["x"].to_numpy(), []
        for left, right, same in units.sides(pdf, starts):
            units.forest_rows(nodes, [(i, j) for i in left for j in right if nodes[i] != nodes[j] and abs(x[i] - x[j]) <= 1], out)
        if out:
            yield pd.DataFrame(out, columns=["u", "v"])

    grouped = spark.createDataFrame(rows, "g long, node long").repartition(3)
    edges = units.linked(grouped, "g", lambda u: u.join(known, "node"), work, block=4)
    pairs = [(a, b) for ga, a in rows for gb, b in rows if a < b and ga == gb and abs(place[a] - place[b]) <= 1]
    assert reach(len(place), [(r.u, r.v) for r in edges.collect()]) == reach(len(place), pairs)
