from collections import Counter

import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.functions import pairs
from treewindow.operators.job import WindowJob
from treewindow.plans.model import is_leaf
from treewindow.plans.shapes import FoldingShape
from treewindow.sources import storage
from treewindow.workloads import apps


def brute(texts, distance):
    out = Counter()
    for text in texts:
        words = (text or "").encode().split()
        out.update((words[i].decode(), words[j].decode()) for i in range(len(words)) for j in range(i + 1, min(i + 1 + distance, len(words))))
    return out


def said(states, common):
    out = []
    for state in states:
        size, words, a, b, n = pairs.unpacked(state)
        assert size == len(common)
        words = pa.concat_arrays([common, words])
        out += [((words[i].as_py(), words[j].as_py()), k) for i, j, k in zip(a.tolist(), b.tolist(), n.tolist(), strict=True)]
    assert len(out) == len(dict(out))
    return Counter(dict(out))


TEXTS = st.lists(st.none() | st.text("ab é\x0b\x1c \n", max_size=12), max_size=6)


@settings(max_examples=150, deadline=None)
@given(TEXTS, TEXTS, st.sampled_from([1, 2, 5]), st.sampled_from([1, 3, 50]), st.sampled_from([[], ["a"], ["b", "a", "none"]]))
def test_packed_counts_equal_brute_force(one, two, distance, buckets, common):
    common = pa.array(common, pa.string())
    parts = [dict(pairs.dealt(*pairs.close_pairs(pa.array(t, pa.string()), distance), buckets, common)) for t in (one, two)]
    assert said(parts[0].values(), common) == brute(one, distance)
    both = [pairs.added([p[k] for p in parts if k in p]) for k in parts[0].keys() | parts[1].keys()]
    assert said(both, common) == brute(one, distance) + brute(two, distance)


def test_matrix_goes_through_few_small_states(spark, sf, monkeypatch):
    """All windows as the job over rows of pairs has them, with texts cut into many pieces; a node has a row a bucket."""
    monkeypatch.setattr(pairs, "PIECE", 10_000)
    jobs = []
    own = apps.job_for
    monkeypatch.setattr(apps, "job_for", lambda *args, **kwargs: jobs.append(own(*args, **kwargs)) or jobs[-1])
    rows = storage.written(apps.cooccur_matrix(spark, sf, mode="append", buckets=5), "matrix")
    want = storage.written(apps.cooccur(spark, sf, mode="append").results(), "matrix-rows")
    assert rows.columns == want.columns and rows.count() == want.count() and rows.exceptAll(want).isEmpty()
    assert jobs[0].root_states().count() == 5


@pytest.mark.parametrize("mode", ["fixed", "variable"])
def test_matrix_keeps_few_levels_and_merges_without_exchange(spark, sf, monkeypatch, mode):
    """Windows that drop splits: nodes of eight splits and leaves, buckets in place, roots merged when asked for."""
    jobs = []
    own = apps.job_for
    monkeypatch.setattr(apps, "job_for", lambda *args, **kwargs: jobs.append(own(*args, **kwargs)) or jobs[-1])
    rows = storage.written(apps.cooccur_matrix(spark, sf, mode=mode, buckets=5), "matrix")
    want = storage.written(apps.cooccur(spark, sf, mode=mode).results(), "matrix-rows")
    assert rows.columns == want.columns and rows.count() == want.count() and rows.exceptAll(want).isEmpty()
    job = jobs[0]
    inner = [n for n in job.memo.index if not is_leaf(n)]
    assert len(inner) <= 7 and not {r.root for r in job.log} & set(inner)
    assert job.root_states().count() == 5
    assert "Exchange" not in job.results()._jdf.queryExecution().executedPlan().toString()
    job.memo.close()


def test_dealt_work_follows_pairs_not_buckets():
    """Words are numbered for all buckets at once: as many buckets as pairs, and each state has its own words only."""
    texts = pa.array([f"w{i} w{i + 1} w{i + 2}" for i in range(0, 3_000, 3)], pa.string())
    states = dict(pairs.dealt(*pairs.close_pairs(texts, 2), 70_000, pa.array(["w1", "w5"], pa.string())))
    assert said(states.values(), pa.array(["w1", "w5"], pa.string())) == brute(texts.to_pylist(), 2)
    assert max(len(pairs.unpacked(x)[1]) for x in states.values()) < 20


@settings(max_examples=100, deadline=None)
@given(TEXTS, TEXTS, st.sampled_from([1, 3]), st.sampled_from([[], ["a"], ["b", "a", "none"]]), st.lists(st.sets(st.integers(0, 2)), min_size=2, max_size=2))
def test_all_windows_in_one_sort_equal_brute_force(one, two, buckets, common, windows):
    common = pa.array(common, pa.string())
    parts = [dict(pairs.dealt(*pairs.close_pairs(pa.array(t, pa.string()), 2), buckets, common)) for t in (one, two)]
    got = [Counter() for _ in range(3)]
    for k in parts[0].keys() | parts[1].keys():
        have = [i for i in (0, 1) if k in parts[i]]
        words, a, b, n = pairs.of_windows([parts[i][k] for i in have], [windows[i] for i in have], 3)
        words = pa.concat_arrays([common, words])
        codes = list(zip(a.tolist(), b.tolist(), strict=True))
        assert len(codes) == len(set(codes))
        for w in range(3):
            got[w].update({(words[i].as_py(), words[j].as_py()): x for (i, j), x in zip(codes, n[w].tolist(), strict=True) if x})
    want = [sum((brute(t, 2) for i, t in enumerate((one, two)) if w in windows[i]), Counter()) for w in range(3)]
    assert got == want


def test_labels_deal_as_many_buckets_to_each_part(spark):
    labels = pairs.even_labels(spark, 60, 12)
    assert len(set(labels)) == 60
    of = spark.createDataFrame([(x,) for x in labels], "bucket int").repartition(12, "bucket").rdd.glom().map(len).collect()
    assert of == [5] * 12


def test_a_pair_leaves_python_once_for_all_windows(spark, sf):
    """What comes from Python is each pair of the table once, in no exchange, and not once for every window."""
    rows = apps.cooccur_matrix(spark, sf, mode="variable", buckets=5)
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan and "stack(" in plan and "Exchange" not in plan and "MapInArrow" not in plan


def test_leaves_stay_as_counted_and_a_root_that_is_one_is_merged(spark, monkeypatch):
    monkeypatch.setattr(pairs, "PIECE", 10)
    texts = ["x y z", "y z x", "z z"] * 4
    rows = spark.createDataFrame([(0, t) for t in texts], "split long, text string")
    common = spark.sparkContext.broadcast(["z"])
    algebra = pairs.PairCounts(2, 4, common, 2)
    with pytest.raises(ValueError):
        WindowJob(rows, ["bucket"], algebra, FoldingShape())
    job = WindowJob(rows, ["bucket"], algebra, FoldingShape(), lowering="apart", keep_roots=False)
    job.initial(1)
    assert job.memo.read(["0-1"]).count() > job.root_states().count() > 0
    assert said([r.pairs for r in job.result().collect()], pa.array(["z"])) == brute(texts, 2)
    got = pairs.as_rows_of_windows(*job.answering(), 1, common).collect()
    assert Counter({(r.a, r.b): r.n for r in got}) == brute(texts, 2) and {r.slide_id for r in got} == {0}
