"""Hash, metrics, ladders and local kernels."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from farspread.functions.hashing import P, hash_col, hash_np
from farspread.functions.metrics import METRICS, check_metric, levenshtein, triangle_violations
from farspread.operators import baselines
from farspread.operators.bmis import local_max_np, replay_np
from farspread.operators.farthest import farthest_first_np
from farspread.operators.ladder import find_flip, ladder_down, ladder_supplier, ladder_up
from farspread.plans.cost import explain_cost

NINE = np.array([0, 1, 2, 10, 11, 12, 20, 21, 22]).reshape(-1, 1)
IDS = np.arange(9)
LINE = METRICS["abs1d"]


def test_hash_agrees_and_is_even(spark):
    assert hash_np(np.array([0, 1, 2]), 42).tolist() == [333690721, 1848919023, 1450422406]
    got = spark.range(0, 5000, 7).select(hash_col(F.col("id"), 5, 3, 9).alias("h")).toPandas()["h"].to_numpy()
    assert (got == hash_np(np.arange(0, 5000, 7), 5, 3, 9)).all()
    h = hash_np(np.arange(100_000), 42)
    counts = np.bincount(h // (P // 100 + 1), minlength=100)
    assert ((counts - 1000) ** 2 / 1000).sum() < 170
    assert abs(np.corrcoef(h, hash_np(np.arange(100_000), 42, 0, 1))[0, 1]) < 0.02


@pytest.mark.parametrize("name", ["abs1d", "l1", "linf", "l2", "angular", "hamming", "discrete", "hierarchy", "mixed", "jaccard", "levenshtein"])
def test_column_and_kernel_agree(spark, name):
    rng = np.random.default_rng(3)
    metric = METRICS[name]
    if metric.kind == "scalar":
        coords, kind = rng.integers(0, 9, 12).tolist(), "bigint"
    elif metric.kind == "set":
        coords, kind = [sorted(set(rng.integers(0, 6, rng.integers(0, 5)).tolist())) for _ in range(12)], "array<bigint>"
    elif metric.kind == "text":
        coords, kind = ["".join(rng.choice(list("ab"), rng.integers(0, 6))) for _ in range(12)], "string"
    elif name == "hierarchy":
        coords, kind = [[v, v // 3] for v in rng.integers(0, 9, 12).tolist()], "array<bigint>"
    elif metric.integer:
        coords, kind = rng.integers(0, 4, (12, 2)).tolist(), "array<bigint>"
    else:
        x = rng.normal(size=(12, 3))
        coords, kind = (x / np.linalg.norm(x, axis=1, keepdims=True)).tolist(), "array<double>"
    df = spark.createDataFrame(list(enumerate(coords)), f"id bigint, coord {kind}")
    x = metric.pack(df.orderBy("id").toArrow()["coord"])
    d = metric.block(x, x)
    pairs = df.alias("a").join(df.alias("b")).select("a.id", F.col("b.id").alias("o"), metric.column(F.col("a.coord"), F.col("b.coord")).alias("d")).collect()
    for r in pairs:
        assert abs(float(d[r["id"], r["o"]]) - float(r["d"])) < 1e-6
    assert triangle_violations(df, metric).count() == 0


def test_refused_metrics(spark):
    for bad in ("cosine", "sq_l2", "nonsense"):
        with pytest.raises(ValueError):
            check_metric(bad)
    assert levenshtein("kitten", "sitting") == 3


def test_ladders():
    assert ladder_up(11, 0.5) == [11, 16.5, 24.75, 37.125, 55.6875]
    assert ladder_up(1, 0.5)[-1] > 4 and ladder_down(1, 0.25)[-1] < 0.25
    s = ladder_supplier(9, 0.5)
    assert s[0] == 1 and s[-1] >= 9
    assert [len(ladder_up(1, e)) - 1 for e in (0.05, 0.1, 0.25, 0.5, 1)] == [29, 15, 7, 4, 3]
    assert [len(ladder_supplier(1, e)) - 1 for e in (0.05, 0.1, 0.25, 0.5, 1)] == [46, 24, 10, 6, 4]


@pytest.mark.parametrize("mode", ["bisect", "all"])
def test_find_flip(mode):
    for n in range(1, 9):
        for pattern in itertools.product([True, False], repeat=n - 1):
            seen = [True, *pattern, False]
            j = find_flip(lambda i: seen[i], 0, n, True, mode)
            assert seen[j] and not seen[j + 1]
            back = [not v for v in seen]
            j = find_flip(lambda i: back[i], 0, n, False, mode)
            assert back[j] and not back[j - 1]


def test_traversal_example():
    at, gained, near = farthest_first_np(NINE, IDS, 3, LINE)
    assert NINE[at, 0].tolist() == [0, 22, 11] and gained.tolist() == [-1, 22, 11] and near.max() == 2
    at, _, _ = farthest_first_np(NINE, IDS, 3, LINE, start=4)
    assert at[0] == 4
    assert len(farthest_first_np(NINE, IDS, 99, LINE)[0]) == 9
    assert len(farthest_first_np(NINE[:0], IDS[:0], 3, LINE)[0]) == 0
    for seed in range(5):
        at, gained, _ = farthest_first_np(NINE, IDS, 3, LINE, start="hash", seed=seed)
        assert at[0] == hash_np(IDS, seed).argmin() and gained[0] == -1 and (np.diff(gained[1:]) <= 0).all()
    same = np.zeros((5, 1), np.int64)
    assert farthest_first_np(same, np.arange(5), 3, LINE)[0].tolist() == [0, 1, 2]


def test_local_maximum():
    two = np.full(9, 2)
    assert not local_max_np(NINE, IDS, two, 2, LINE, "strict").any()
    assert IDS[local_max_np(NINE, IDS, two, 2, LINE, "id")].tolist() == [2, 5, 8]
    pv = np.array([1, 2, 1] * 3)
    for rule in ("strict", "id"):
        assert IDS[local_max_np(NINE, IDS, pv, 1, LINE, rule)].tolist() == [1, 4, 7]
    rng = np.random.default_rng(0)
    for _ in range(30):
        x, p = rng.integers(0, 40, (25, 1)), rng.integers(0, 6, 25)
        strict, by_id = (local_max_np(x, np.arange(25), p, 3, LINE, r) for r in ("strict", "id"))
        assert (by_id | ~strict).all()
        d = LINE.block(x[by_id], x[by_id])
        np.fill_diagonal(d, 99)
        assert d.min() > 3


def test_inclusion_frequency():
    """A star: the hub stays in a filtered sample at least 1/(5 p) of the time."""
    x = np.array([[0]] + [[1 + (i % 2)] for i in range(0)] + [[v] for v in range(-10, 11) if v])
    ids, pv = np.arange(len(x)), np.array([20] + [3] * 20)
    kept = np.zeros(len(x))
    for s in range(3000):
        inside = np.array([hash_np(ids, s)[i] < P // (2 * pv[i]) for i in range(len(x))])
        at = np.flatnonzero(inside)
        kept[at[local_max_np(x[at], ids[at], pv[at], 1, LINE)]] += 1
    bound = 1 / (5 * pv)
    assert (kept / 3000 >= bound - 3 * np.sqrt(bound / 3000)).all()


def test_replay_is_independent_and_stops():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 200, (60, 1))
    js = [sorted(set(rng.integers(1, 9, 3).tolist())) for _ in range(60)]
    at = replay_np(x, np.arange(60), np.full(60, 3), js, 5, LINE, 60)
    d = LINE.block(x[at], x[at])
    np.fill_diagonal(d, 99)
    assert d.min() > 5
    assert len(replay_np(x, np.arange(60), np.full(60, 3), js, 5, LINE, 4)) == 4


def test_brute_force_and_line_optima():
    rng = np.random.default_rng(2)
    for _ in range(20):
        v = rng.integers(0, 60, 9)
        x = v.reshape(-1, 1)
        for k in (2, 3):
            assert baselines.line_kcenter(v, k) == baselines.brute_kcenter(np.arange(9), x, LINE, k)
            assert baselines.line_diversity(v, k) == baselines.brute_diversity(np.arange(9), x, LINE, k)
    # adding a point to a traversal: covering radius is at most the best k+1 diversity, which only grows with the set
    for _ in range(20):
        x = rng.integers(0, 50, (10, 1))
        at, _, near = farthest_first_np(x, np.arange(10), 3, LINE)
        assert near.max() <= baselines.brute_diversity(np.arange(10), x, LINE, 4)
        assert baselines.brute_diversity(np.arange(8), x[:8], LINE, 3) <= baselines.brute_diversity(np.arange(10), x, LINE, 3)
    assert baselines.neighbourhood_independence(NINE, LINE, 1) == 2


def test_cost_explain():
    c = explain_cost(10**6, 100, 10, 100)
    assert c["rungs"] == 5 and c["coreset_rows"] == 1000 and c["memory_rows"] == 11_000
    assert any("tree_merge" in w for w in explain_cost(10**11, 1000, 100, 31_600)["warnings"])
