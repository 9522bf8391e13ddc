"""Worked examples and brute force for the methods that SQL does not check."""

import inspect
import itertools
import math

import numpy as np
import pytest

from relaxrank.model import cat, num, where
from relaxrank.operators import baselines, clustering, metrics, ordering, preferences, ranking, relax, weights
from relaxrank.plans import study


def test_sub_thresholds_keep_the_sum():
    w = [1 / 2, 1 / 6, 1 / 6, 1 / 6]
    assert relax.sub_thresholds(w, 0.7) == pytest.approx([1, 0.4, 0.4, 0.4])
    assert relax.sub_thresholds(w, 0.7, "clamp") == pytest.approx([1, 0.35, 0.35, 0.35])
    assert relax.sub_thresholds([0.5, 0.5], 0.7) == pytest.approx([0.7, 0.7])
    with pytest.raises(ValueError):
        relax.sub_thresholds(w, 0.7, "error")


def test_half_width():
    assert relax.half_width(2, 0.5) == pytest.approx(2)
    assert relax.half_width(2, 0.8) == pytest.approx(1)
    assert relax.half_width(2, 1) == 0
    assert math.isinf(relax.half_width(2, 0))


def test_weights_when_nothing_weighs():
    assert weights.normalise([0.0, 0.0]) == [0.5, 0.5]


def _example():
    names = "abcd"
    w = np.zeros((4, 4))
    for pair, x in {"ab": 0.6, "ba": 0.3, "ac": 0.5, "bc": 0.7, "cd": 0.4, "da": 0.1}.items():
        w[names.index(pair[0]), names.index(pair[1])] = x
    return w, np.array([2, 1, 1, 1])


def test_greedy_and_exact_order():
    w, c = _example()
    assert ordering.greedy_turns(w, c) == [1, 0, 2, 3]
    assert ordering.best_turns(w, c) == [0, 1, 2, 3]


def test_groups_order_as_their_rows_do():
    rng = np.random.default_rng(1)
    for _ in range(100):
        n = int(rng.integers(2, 6))
        c = rng.integers(1, 5, n)
        w = rng.integers(0, 4, (n, n)) / 4 * (1 - np.eye(n))
        of = np.repeat(np.arange(n), c)
        rows = ordering.greedy_turns(w[np.ix_(of, of)], np.ones(len(of), int))
        assert [k for k, _ in itertools.groupby(of[rows])] == ordering.greedy_turns(w, c)


def test_tournament_is_recovered():
    w = np.triu(np.ones((6, 6)), 1)
    assert ordering.greedy_turns(w, np.ones(6, int)) == list(range(6))


def test_clustering_example():
    x = np.array([[1, 2, 3, 4], [2, 1, 3, 4], [1, 2, 4, 3], [4, 3, 2, 1], [3, 4, 2, 1], [4, 3, 1, 2]], float)
    d = np.linalg.norm(x[:, None] - x[None], axis=2)
    assert clustering.star_greedy(d, 2, "balanced") == [0, 3]
    assert clustering.cost(d, [0, 3]) == pytest.approx(4 * math.sqrt(2))
    assert clustering.exact_kmedian(d, 2) == [0, 3]
    for pick in (clustering.forward_greedy, clustering.farthest_first):
        assert clustering.cost(d, pick(d, 2)) >= 4 * math.sqrt(2) - 1e-9
    assert sorted(clustering.star_greedy(d, 6, "ratio")) != []


def test_threshold_algorithm_stops_early_and_agrees_with_a_scan():
    first = [(t, 0.8 * s) for t, s in zip(["t1", "t2", "t3", "t4", "t5"], (5, 4, 3, 2, 1))]
    second = [(t, 0.4 * s) for t, s in zip(["t3", "t5", "t1", "t2", "t4"], (5, 4, 3, 2, 1))]
    best, reads = ranking.topk_threshold([first, second], {"t1", "t2", "t3", "t4", "t5"}, 2)
    assert [t for t, _ in best] == ["t1", "t3"] and reads["depth"] == 3 and reads["sorted"] == 6
    best, _ = ranking.topk_threshold([first, second], {"t2", "t3", "t4"}, 2)
    assert [t for t, _ in best] == ["t3", "t2"]
    rng = np.random.default_rng(2)
    for _ in range(50):
        lists = []
        for _ in range(3):
            s = rng.random(20)
            lists.append(sorted(((f"i{j}", float(v)) for j, v in enumerate(s)), key=lambda p: -p[1]))
        total = {}
        for one in lists:
            for t, v in one:
                total[t] = total.get(t, 0) + v
        admitted = {f"i{j}" for j in range(0, 20, 2)}
        want = sorted(admitted, key=lambda t: (-total[t], t))[:4]
        assert [t for t, _ in ranking.topk_threshold(lists, admitted, 4)[0]] == want
    assert ranking.topk_threshold([], set(), 3)[0] == []


def test_half_life(spark):
    rows = [(1, r, int(r in (1, 2, 10))) for r in range(1, 11)]
    got = metrics.half_life(spark.createDataFrame(rows, "query_id int, rank int, relevant int")).first()
    assert got["raw"] == pytest.approx(2.425875, abs=1e-6)
    assert got["normalised"] == pytest.approx(0.871639, abs=1e-6)


def test_order_accuracy(spark):
    def frame(keys):
        return spark.createDataFrame([(k, i) for i, k in enumerate(keys)], "key int, pos int")

    assert metrics.order_accuracy(frame([1, 3, 2, 4, 5]), frame([1, 2, 3, 4, 5])).first()[0] == pytest.approx(0.6)


def test_cosine_of_query_and_context(spark):
    vector = spark.createDataFrame([("A", "a", 0.6), ("A", "b", 0.3), ("B", "x", 0.4)], "attr string, value string, weight double")
    contexts = spark.createDataFrame([("A=b&B=x",), ("C=z",)], "context_id string")
    got = {r[0]: r[1] for r in ranking.context_similarity(vector, contexts).collect()}
    assert got["A=b&B=x"] == pytest.approx(0.633750, abs=1e-6) and got["C=z"] == 0


def test_context_flips_the_order(spark):
    prefs = preferences.parse(spark, ["brand=x > brand=y, 0.6 | band=2", "brand=y > brand=x, 0.8 | band=7"])
    df = spark.createDataFrame([("x", "2"), ("y", "2"), ("x", "7"), ("y", "7")], "brand string, band string")
    sigs = preferences.signatures(df, ["brand", "band"])
    orders = ordering.greedy(preferences.edges(prefs, sigs, ["brand", "band"]), sigs)
    first = {r["context_id"]: r["sig"] for r in orders.where("turn = 1").collect()}
    assert first == {"band=2": "x|2", "band=7": "y|7"}


def test_empty_relation_and_null_values(spark):
    df = spark.createDataFrame([], "a string, b string, x double")
    q = where(cat("a", "v"), num("x", "=", 1.0))
    r = relax.rewrite(df, q, 0.7, ["b"])
    assert relax.answer(df, r).count() == 0
    df = spark.createDataFrame([("v", "p", 1.0), (None, "p", None), ("w", None, 1.0)], "a string, b string, x double")
    r = relax.rewrite(df, q, 0.7, ["b"])
    assert [x["a"] for x in relax.answer(df, r).collect()] == ["v"]


def test_rewriting_is_sound(spark):
    rng = np.random.default_rng(4)
    rows = [(f"a{rng.integers(4)}", f"b{rng.integers(3)}", float(rng.normal())) for _ in range(300)]
    df = spark.createDataFrame(rows, "a string, b string, x double")
    r = relax.rewrite(df, where(cat("a", "a1"), num("x", "=", 0.3)), 0.7, ["a", "b"])
    assert relax.answer(df, r).where("similarity < 0.7 - 1e-9").count() == 0


def test_dependency_baseline_relaxes_more_than_one_condition(spark):
    df = spark.createDataFrame([("v", 1.0, 1.0), ("v", 1.01, 1.01), ("v", 9.0, 9.0), ("w", 1.01, 1.01)], "a string, x double, y double")
    q = where(cat("a", "v"), num("x", "=", 1.0), num("y", "=", 1.0))
    r = relax.Relaxation(q, q, [0.2, 0.4, 0.4], [], {}, {})
    got = baselines.dependency_relax(df, r, {"a": 0.2, "x": 0.4, "y": 0.4}, 0.7)
    assert sorted((x["a"], x["x"]) for x in got.collect()) == [("v", 1.0), ("v", 1.01), ("w", 1.01)]


def test_cluster_noise_takes_all_published_levels():
    assert inspect.signature(study.cluster_noise).parameters["noises"].default == (2, 4, 8, 16, 32, 64, 128)
