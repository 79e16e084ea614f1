import random
import re
from collections import defaultdict

import numpy as np
import pytest

from binflow.llm import bit_sliced, components, count_tree, jaccard_join, lattice_dedup
from binflow.llm.jaccard_join import shingle_sets

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def closure(nodes, links):
    up = {n: n for n in nodes}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {n: root(n) for n in nodes}


def shingles(text):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset([tuple(w)] if 0 < len(w) < 5 else (tuple(w[i : i + 5]) for i in range(len(w) - 4)))


def brute_join(docs):
    s = {i: shingles(t) for i, t in docs}
    ids = sorted(s)
    links = [(a, b) for x, a in enumerate(ids) for b in ids[x + 1 :] if s[a] and s[b] and 100 * len(s[a] & s[b]) >= 80 * len(s[a] | s[b])]
    comp = closure(ids, links)
    return sorted((i, len(s[i]), comp[i]) for i in ids)


def corpus(seed, n=250):
    r = random.Random(seed)
    words = [f"w{k}" for k in range(400)]
    out, line = [], " ".join(r.choices(words, k=14))
    for i in range(n):
        kind = r.random()
        if kind < 0.35 or not out:
            t = r.choices(words, k=r.randint(1, 120))
        elif kind < 0.75:  # a copy with edits, links near the threshold included
            t = WORD.findall(r.choice(out)[1] or "x")
            for _ in range(r.randint(0, max(1, len(t) // 25))):
                t[r.randrange(len(t))] = r.choice(words)
        elif kind < 0.85:
            t = WORD.findall(line) + r.choices(words, k=r.randint(0, 40))
        else:
            t = WORD.findall(r.choice(out)[1] or "y")
        out.append((i * 3 + 1, "\t".join(t) if r.random() < 0.1 else " ".join(t).upper() if r.random() < 0.1 else " ".join(t)))
    return out + [(9000, None), (9001, ""), (9002, " \n "), (9003, "one two"), (9004, "ONE  two"), (9005, "two one"), (9006, "lang " * 3000)]


@pytest.mark.parametrize("seed,options", [(1, {}), (2, {"group": 4, "split": 6, "table_bits": 8, "filter_bits": 8}), (3, {"group": 2, "split": 4, "table_bits": 20})])
def test_join_against_brute_force(spark, seed, options):
    docs = corpus(seed)
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3).selectExpr("*", "1 AS sig", "2 AS token", "3 AS component", "4 AS n")
    assert sorted(map(tuple, jaccard_join.join(df, **options).collect())) == brute_join(docs)


def test_join_of_repeated_rows_null_ids_and_nothing(spark):
    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (None, "q r s t u v"), (2, "a b c d e f"), (3, None)]
    got = sorted(map(repr, map(tuple, jaccard_join.join(spark.createDataFrame(rows, "doc_id long, text string")).collect())))
    assert got == sorted(map(repr, [(1, 2, 1), (1, 2, 1), (None, 2, None), (2, 2, 1), (3, 0, 3)]))
    assert jaccard_join.join(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_one_of_each_group_stays(spark):
    docs = corpus(4)
    kept = {r["doc_id"] for r in jaccard_join.keep_one(spark.createDataFrame(docs, "doc_id long, text string"), filter_bits=8).collect()}
    assert kept == {i for i, _, c in brute_join(docs) if i == c}


def test_rows_that_stay_keep_every_column(spark):
    rows = [(7, "en", "a b c d e f g h"), (3, None, "a b c d e f g h"), (5, "de", None), (6, "fr", "")]
    kept = jaccard_join.keep_one(spark.createDataFrame(rows, "doc_id long, lang string, text string"), filter_bits=8)
    assert kept.columns == ["doc_id", "lang", "text"]
    assert sorted(map(tuple, kept.collect())) == [rows[1], rows[2], rows[3]]


def bound(x, y):
    if len(x) > len(y):
        x, y = y, x
    return int(np.minimum(x, y.reshape(-1, len(x)).sum(0)).sum())


def near_copies(r, n, edits):
    """Sets of which some are edited copies of others."""
    base = [np.unique(r.integers(0, 1 << 63, int(k), dtype=np.uint64)) for k in r.integers(20, 1500, n)]
    for s in list(base):
        for _ in range(int(r.integers(0, 4))):
            keep = s[r.random(len(s)) > r.random() * edits]
            base.append(np.unique(np.r_[keep, r.integers(0, 1 << 63, len(s) - len(keep), dtype=np.uint64)]))
    return base


def test_tree_search_misses_no_pair_and_leaves_most_unvisited():
    sets = near_copies(np.random.default_rng(2), 120, 0.3)
    n, vectors = np.array([len(s) for s in sets]), [count_tree.count_vector(s, count_tree.groups_for(len(s))) for s in sets]
    want = {(x, y) for x in range(len(sets)) for y in range(x + 1, len(sets)) if 9 * bound(vectors[x], vectors[y]) >= 4 * (n[x] + n[y]) and 5 * min(n[x], n[y]) >= 4 * max(n[x], n[y])}
    got = [(min(p), max(p)) for i, j in count_tree.candidate_pairs(n, vectors, [], leaf=4) for p in zip(i.tolist(), j.tolist())]
    assert len(got) == len(set(got)) and set(got) == want
    links = {(x, y) for x, y in want if count_tree.reaches(count_tree.overlap(sets[x], sets[y]), n[x] + n[y])}
    assert links and links <= want and len(want) < 1.5 * len(links)
    label = np.array(list(closure(range(len(sets)), links).values()))
    found, after = count_tree.joining_links(n, vectors, sets, np.arange(len(sets)))
    assert (after == label).all() and set(map(tuple, map(sorted, found))) <= links and len(found) == len(sets) - len(set(label.tolist()))
    group = count_tree.candidate_groups(n, vectors, np.arange(len(sets)))
    assert all(group[x] == group[y] for x, y in links)


def test_clusters_are_pruned_above_the_points():
    r = np.random.default_rng(3)
    clusters = [np.unique(r.integers(0, 1 << 63, 400, dtype=np.uint64)) for _ in range(40)]
    sets = [c[r.random(len(c)) > 0.02] for c in clusters for _ in range(24)]
    n = np.array([len(s) for s in sets])
    points = np.stack([count_tree.count_vector(s, 256) for s in sets]).astype(np.int16)
    tree = count_tree.CountTree(points, n)
    pairs = sum(len(i) for i, _ in tree.pairs([]))
    assert pairs == 40 * 24 * 23 // 2 and tree.visited < 0.25 * len(sets) * (len(sets) - 1) / 2


@pytest.mark.parametrize("size", [3000, 5000, 12000])
def test_large_unrelated_sets_are_no_candidates(size):
    r = np.random.default_rng(size)
    sets = [np.unique(r.integers(0, 1 << 63, size, dtype=np.uint64)) for _ in range(64)]
    vectors = [count_tree.count_vector(s, count_tree.groups_for(len(s))) for s in sets]
    assert not list(count_tree.candidate_pairs(np.array([len(s) for s in sets]), vectors, []))


def test_bounds_never_undercut_the_overlap():
    from binflow.llm.common import utf8_view
    import pyarrow as pa

    docs = [t or "" for _, t in corpus(5)]
    sets = shingle_sets(*utf8_view(pa.array(docs)))
    assert [len(s) for s in sets] == [len(shingles(t)) for t in docs]
    for x, y in zip(sets[:-1], sets[1:]):
        if len(x) and len(y):
            assert bound(*[count_tree.count_vector(s, count_tree.groups_for(len(s))) for s in (x, y)]) >= count_tree.overlap(x, y) == len(np.intersect1d(x, y))


def test_long_texts_are_hashed_by_stretches(monkeypatch):
    r = random.Random(1)
    text = " ".join(r.choice(["a", "bb", "c" * 50, "Dd\t", "é"]) + str(r.randrange(99)) for _ in range(400)).encode() + b"x" * 200
    data, whole = np.frombuffer(text, np.uint8), shingle_sets(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    monkeypatch.setattr(jaccard_join, "STRETCH", 64)
    assert (shingle_sets(data, np.array([0, len(text)]))[0] == whole[0]).all()


def test_blocks_yield_memberships_not_pairs():
    """Near misses: all pairs are candidates, none is a link; rows stay linear."""
    import pyarrow as pa

    r = np.random.default_rng(5)
    core = np.unique(r.integers(0, 1 << 63, 300, dtype=np.uint64))
    sets = [np.sort(np.r_[core, np.unique(r.integers(0, 1 << 63, 45, dtype=np.uint64))]) for _ in range(60)]
    counts = [jaccard_join.narrow(count_tree.count_vector(s, count_tree.groups_for(len(s)))) for s in sets]
    sig = list(range(100, 160))
    block = pa.record_batch([pa.array([1] * 60), pa.array([0] * 60), pa.array(sig), pa.array(sig), pa.array([len(s) for s in sets], pa.int32()), pa.array(counts, pa.binary())], names=["token", "part", "sig", "component", "n", "counts"])
    rows = sum(b.num_rows for b in jaccard_join.block_groups([block]))
    assert 0 < rows <= 60


def test_components_of_paths_and_hubs(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + k) for k in range(1, 40)] + [(500, 400), (500, 450)]
    got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == closure(sorted({x for e in edges for x in e}), edges)


def vectors(seed):
    r = np.random.default_rng(seed)
    rows = []
    for k in range(120):
        v = r.standard_normal(64).astype(np.float32)
        rows.append((len(rows), v.tolist(), k % 3))
        for _ in range(k % 4):  # neighbours on both sides of the threshold
            w = v + r.standard_normal(64).astype(np.float32) * r.choice([0.02, 0.1, 0.19, 0.2, 0.21, 0.25])
            rows.append((len(rows), (w * r.choice([1.0, 3.0])).astype(np.float32).tolist(), (k % 3) if r.random() < 0.9 else (k + 1) % 3))
        if k % 10 == 0:
            rows.append((len(rows), rows[-1][1], rows[-1][2]))
    bad = [None, [0.0] * 64, [float("nan")] + [1.0] * 63, [float("inf")] + [1.0] * 63, [None] + [1.0] * 63, [1.0] * 3]
    return rows + [(5000 + i, v, 0) for i, v in enumerate(bad)] + [(6000, rows[0][1], None)]


def brute_vectors(rows, t=0.98):
    ok = {i: np.array(v, np.float64) for i, v, label in rows if v and label is not None and len(v) == 64 and None not in v and np.isfinite(v).all() and np.any(v)}
    label = {i: x for i, _, x in rows}
    ids, links = sorted(ok), []
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            if label[a] == label[b] and ok[a] @ ok[b] / np.sqrt((ok[a] @ ok[a]) * (ok[b] @ ok[b])) >= t:
                links.append((a, b))
    comp, n = closure([i for i, _, _ in rows], links), defaultdict(int)
    for a, b in links:
        n[a] += 1
        n[b] += 1
    return sorted((i, n[i], comp[i], comp[i] == i) for i, _, _ in rows)


@pytest.mark.parametrize("seed,split", [(1, 4096), (2, 8)])
def test_lattice_links_are_exact(spark, seed, split):
    rows = vectors(seed)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").selectExpr("*", "1 AS cell", "2 AS rep", "3 AS weight")
    assert sorted(map(tuple, lattice_dedup.dedup(df, split=split).collect())) == brute_vectors(rows)


def test_lattice_links_of_any_length_and_doubles(spark):
    r = np.random.default_rng(9)
    rows = []
    for d in (3, 32, 128):
        for k in range(40):
            v = r.standard_normal(d) * r.choice([1e-200, 1.0, 1e250])
            rows += [(len(rows) + j, (v * (1 + j) + (r.standard_normal(d) * abs(v).max() * s)).tolist(), k % 2) for j, s in enumerate((0, 0.03, 0.1))]
    rows += [(9000, [1e300] * 128, 7), (9001, [1e300] * 128, 7), (9002, [1e300] * 64, 7), (9003, [], 7), (9004, [0.0, -0.0, 1.0], 8), (9005, [-0.0, 0.0, 2.0], 8)]

    def unit(v):
        v = np.array(v) / np.abs(v).max()
        return v / np.sqrt(v @ v)

    u = {i: unit(v) for i, v, _ in rows if v}
    label, ids, links = {i: x for i, _, x in rows}, sorted(u), []
    for x, a in enumerate(ids):
        links += [(a, b) for b in ids[x + 1 :] if label[a] == label[b] and len(u[a]) == len(u[b]) and u[a] @ u[b] >= 0.98]
    comp, n = closure([i for i, _, _ in rows], links), defaultdict(int)
    for a, b in links:
        n[a] += 1
        n[b] += 1
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    assert sorted(map(tuple, lattice_dedup.dedup(df).collect())) == sorted((i, n[i], comp[i], comp[i] == i) for i, _, _ in rows)


def test_vectors_without_an_id_link_with_nothing(spark):
    df = spark.createDataFrame([(None, [1.0, 2.0], "a"), (1, [1.0, 2.0], "a"), (2, [2.0, 4.0], "a"), (3, [1.0, 2.0], None)], "vec_id long, embedding array<double>, label string")
    got = sorted(map(repr, map(tuple, lattice_dedup.dedup(df).collect())))
    assert got == sorted(map(repr, [(None, 0, None, False), (1, 1, 1, True), (2, 1, 1, False), (3, 0, 3, True)]))


def test_lattice_points(spark):
    v = lattice_dedup.lattice_offsets()
    assert len(v) == 2400 and sorted(set(np.round((v * v).sum(1)).astype(int).tolist())) == [2, 4]
    r = np.random.default_rng(0)
    x = r.standard_normal((300, 8)) * 2
    own = lattice_dedup.nearest(x)
    near = ((x - own) ** 2).sum(1)
    assert near.max() <= 1 + 1e-9 and all(((x[:, None] - own[:, None] - v[None]) ** 2).sum(2).min(1) >= near - 1e-9)
    assert lattice_dedup.dedup(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def brute_top(rows, every, k):
    v = {i: np.floor(np.array(e, np.float64) * 256).astype(np.int64) for i, e, *_ in rows if e and len(e) == 64 and None not in e and np.isfinite(e).all()}
    out = []
    for q in v:
        if q % every == 0:
            best = sorted((-int(v[q] @ v[c]), c) for c in v if c != q)[:k]
            out += [(q, r + 1, c, -s) for r, (s, c) in enumerate(best)]
    return sorted(out)


@pytest.mark.parametrize("block", [1 << 16, 50])
def test_top_k_is_exact(spark, block):
    rows = vectors(3)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").selectExpr("*", "1 AS id", "2 AS v", "3 AS rank", "4 AS dim", "5 AS block")
    got = sorted(map(tuple, bit_sliced.top_k(df, every=5, block=block).collect()))
    assert got == brute_top(rows, 5, 5)


def test_top_k_of_any_length_and_doubles(spark):
    r = np.random.default_rng(8)
    rows = [(i, r.standard_normal(d).tolist()) for i, d in enumerate([32] * 40 + [128] * 50 + [3] * 30)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    v = {i: np.floor(np.array(e) * 256).astype(np.int64) for i, e in rows}
    want = []
    for q in v:
        if q % 5 == 0:
            best = sorted((-int(v[q] @ v[c]), c) for c in v if c != q and len(v[c]) == len(v[q]))[:5]
            want += [(q, k + 1, c, -s) for k, (s, c) in enumerate(best)]
    assert sorted(map(tuple, bit_sliced.top_k(df, every=5, block=30).collect())) == sorted(want)


def test_top_k_of_wide_scores(spark):
    rows = [(0, [1e7, 3.0]), (1, [1e7, 1.0]), (2, [-1e7, 2.0]), (5, [2.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    v = {i: [int(np.floor(x * 256)) for x in e] for i, e in rows}
    dot = {c: sum(a * b for a, b in zip(v[0], v[c])) for c in (1, 2, 5)}
    want = [(0, k + 1, c, dot[c]) for k, c in enumerate(sorted(dot, key=lambda c: -dot[c]))]
    assert sorted(map(tuple, bit_sliced.top_k(df).where("query_id = 0").collect())) == want
    huge = spark.createDataFrame([(0, [1e12, 1.0]), (1, [1e12, 1.0])], "vec_id long, embedding array<double>")
    with pytest.raises(Exception, match="does not fit a long"):
        bit_sliced.top_k(huge).collect()
    near = spark.createDataFrame([(0, [2e16, 0.0]), (1, [1 / 256, 0.0])], "vec_id long, embedding array<double>")  # one factor is wide, the score is not
    assert [r["score"] for r in bit_sliced.top_k(near).collect()] == [2 * 10**16 * 256]


def test_top_k_of_repeated_query_ids(spark):
    rows = [(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [2.0, 1.0]), (2, [1.0, 3.0])]
    got = [tuple(r) for r in bit_sliced.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).orderBy("rank").collect()]
    assert [(v, s) for _, _, v, s in got] == [(2, 3 << 16), (1, 2 << 16), (1, 1 << 16), (2, 1 << 16)]


def test_top_k_of_few_and_none(spark):
    schema = "vec_id long, embedding array<float>"
    few = [(0, [0.5] * 64), (1, [0.25] * 64), (2, None)]
    assert sorted(map(tuple, bit_sliced.top_k(spark.createDataFrame(few, schema)).collect())) == [(0, 1, 1, 64 * 128 * 64)]
    assert bit_sliced.top_k(spark.createDataFrame([], schema)).count() == 0


def test_sums_of_slices_are_products():
    r = np.random.default_rng(4)
    v = r.integers(-140, 150, (200, 64))
    index = bit_sliced.SlicedBlock(v, np.arange(200), drop=0)
    q = r.integers(-140, 150, 64)
    slices, slack = index.sum_slices(q)
    value = sum(np.unpackbits(s.view(np.uint8), bitorder="little")[:200].astype(np.int64) << w for w, s in enumerate(slices))
    full = (1 << index.bits) - 1
    assert slack == 0 and (value == (v - index.low) @ q + full * int(-q[q < 0].sum())).all()
