import random
from collections import defaultdict

import numpy as np
import pytest

from treewindow.llm import parity_join
from treewindow.llm.components import components
from treewindow.llm.parity_join import bit_sketches, near_duplicates, shingle_sets, sketches


def shingles(t):
    w = (t or "").encode("utf-8", "surrogatepass").lower().split()
    return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()


def brute(rows):
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 80 * len(sets[i] | sets[j]):
                up[top(i)] = top(j)
    by = defaultdict(list)
    for i in range(len(rows)):
        by[top(i)].append(rows[i][0])
    return sorted((rows[i][0], len(sets[i]), min(by[top(i)])) for i in range(len(rows)))


def edited(r, words, n):
    out = list(words)
    for _ in range(n):
        out[r.randrange(len(out))] = f"w{r.randrange(10**6)}"
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_equals_brute_force(spark, seed):
    r = random.Random(seed)
    rows = []
    passage = [f"p{i}" for i in range(40)]
    for size in (3, 5, 6, 8, 9, 12, 20, 60, 200):
        base = [f"b{size}_{i}" for i in range(size)]
        for k in range(14):
            rows.append(" ".join(edited(r, base, r.randrange(0, max(2, size // 20)) if k else 0)))
            rows.append(" ".join(base + [f"t{j}" for j in range(k * size // 20)]))
    rows += [" ".join(edited(r, [f"u{r.randrange(10**6)}" for _ in range(50)], 0) + passage) for _ in range(40)]
    rows += [" ".join(passage + [f"v{k}_{j}" for j in range(k % 12)]) for k in range(40)]
    rows += ["", None, "  ", "A b C", "a B c", "a b"]
    rows = list(enumerate(rows))
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((x.doc_id, x.n_shingles, x.component_id) for x in got) == brute(rows)


def test_large_family_is_one_component(spark, monkeypatch):
    monkeypatch.setattr(parity_join, "CHUNK", 16)  # lanes in several chunks
    r = random.Random(3)
    base = [f"b{i}" for i in range(150)]
    rows = list(enumerate(" ".join(edited(r, base, r.randrange(0, 5))) for _ in range(150)))
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((x.doc_id, x.n_shingles, x.component_id) for x in got) == brute(rows)


def test_last_set_of_a_piece_meets_the_band_below(spark):
    rows = []
    for size, less in ((30, 4), (76, 12), (120, 17), (200, 36)):
        for k in range(6):
            words = [f"w{size}_{k}_{i}" for i in range(size)]
            rows += [" ".join(words), " ".join(words[:-less])]
    rows = list(enumerate(rows))
    docs = spark.sparkContext.parallelize(rows, len(rows)).toDF("doc_id long, text string")  # each row a piece of its own
    got = near_duplicates(docs).collect()
    assert sorted((x.doc_id, x.n_shingles, x.component_id) for x in got) == brute(rows)


def test_odd_rows(odd_docs):
    docs = odd_docs.filter("doc_id IS NOT NULL")
    got = near_duplicates(docs).collect()
    assert sorted((x.doc_id, x.n_shingles, x.component_id) for x in got) == brute([(r.doc_id, r.text) for r in docs.collect()])
    assert near_duplicates(odd_docs).count() == odd_docs.count()
    assert near_duplicates(odd_docs.limit(0)).count() == 0


def test_large_ids_stay_whole(spark):
    text = " ".join(f"w{i}" for i in range(60))
    ids = [2**60 + 1, 2**60 + 3]
    got = near_duplicates(spark.createDataFrame([(ids[0], text), (ids[1], text + " x")], "doc_id long, text string")).collect()
    assert sorted((x.doc_id, x.component_id) for x in got) == [(ids[0], ids[0]), (ids[1], ids[0])]


def test_rows_of_one_id_with_other_texts_link_it(spark):
    base = [f"w{i}" for i in range(80)]
    other = [f"v{i}" for i in range(80)]
    rows = [(5, " ".join(base)), (5, " ".join(other)), (7, " ".join([*base, "x"])), (3, " ".join([*other, "y"])), (9, " ".join(f"u{i}" for i in range(80)))]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((x.doc_id, x.component_id) for x in got) == [(3, 3), (5, 3), (5, 3), (7, 3), (9, 9)]


@pytest.mark.parametrize("n", [4, 9, 30, 200, 1500, 6000])
def test_need_is_a_bound_not_a_chance(n):
    """Sets at the threshold whose changes spread over as many lanes as they can still share what each needs."""
    r = np.random.default_rng(n)
    a = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
    less = (len(a) - len(a) * 4 // 5) if n >= 5 else 0
    b = a[less:]
    value, bounds = np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)])
    of, key, owner, need = sketches(value, bounds)
    mine = [{(o, k) for o, k in zip(owner[of == s], key[of == s])} for s in (0, 1)]
    shared = {k for _, k in mine[0]} & {k for _, k in mine[1]}
    if 5 * len(b) >= 4 * len(a):
        best = max(sum(k in shared for o, k in mine[0] if o == x) - need[x] for x in {o for o, _ in mine[0]})
        assert best >= 0 and shared


def test_sketches_bound_the_difference():
    r = np.random.default_rng(5)
    for n in (4, 9, 30, 200, 1500):
        a = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[n // 9 :], r.integers(0, 2**63, n // 9).astype(np.uint64)]))
        value, bounds = np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)])
        apart = len(np.setxor1d(a, b))
        bits = np.unpackbits(bit_sketches(value, bounds), axis=1)
        assert (bits[0] != bits[1]).sum() <= apart
        of, key, _, _ = sketches(value, bounds)
        if 5 * len(np.intersect1d(a, b)) >= 4 * len(np.union1d(a, b)):
            assert set(key[of == 0].tolist()) & set(key[of == 1].tolist())


def test_short_texts_are_one_shingle():
    value, bounds = shingle_sets(["a b", "A\tB", "b a", "a b c d e", "", None])
    assert np.diff(bounds).tolist() == [1, 1, 1, 1, 0, 0]
    assert value[0] == value[1] != value[2]


def test_components(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 102), (101, 102), (7, 7)]
    got = {r.id: r.label for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[100] == got[101] == got[102] == 100
