"""Variants against literal renderings of their definitions, and sources and streams on small input."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from relaxrank.model import cat, num, where
from relaxrank.operators import clustering, metrics, ordering, preferences, ranking, select, stats, weights
from relaxrank.sources import files, form
from relaxrank.streaming import stateful


@pytest.mark.parametrize("potential", ["out", "net"])
def test_rows_are_taken_one_by_one(potential):
    rng = np.random.default_rng(3)
    for _ in range(60):
        n = int(rng.integers(2, 6))
        counts = rng.integers(1, 4, n)
        w = rng.integers(0, 5, (n, n)) / 4 * (1 - np.eye(n))
        of = np.repeat(np.arange(n), counts)
        full, alive, want = w[np.ix_(of, of)], list(range(len(of))), []
        while alive:
            gain = {u: round(sum(full[u, v] - (full[v, u] if potential == "net" else 0) for v in alive if v != u), 9) for u in alive}
            best = max(alive, key=lambda u: (gain[u], -of[u], -u))
            want.append(int(of[best]))
            alive.remove(best)
        got = [g for g, k in ordering.greedy_rows(w, counts, potential) for _ in range(k)]
        assert got == want


def test_rules_by_counting_and_by_growing_equal_brute_force(spark):
    rng = np.random.default_rng(4)
    logs = [sorted({f"a={rng.integers(3)}", f"b={rng.integers(2)}", f"c={rng.integers(2)}", f"b={rng.integers(2)}"}) for _ in range(120)]
    tx = spark.createDataFrame([(x,) for x in logs], "items array<string>")
    want = {}
    for size in (1, 2):
        for ctx in itertools.combinations(sorted({i for x in logs for i in x}), size):
            held = [x for x in logs if set(ctx) <= set(x)]
            for item in {i for x in held for i in x}:
                if item.split("=")[0] not in {c.split("=")[0] for c in ctx}:
                    support = sum(item in x for x in held)
                    want["&".join(ctx), item] = (support, round(support / len(held), 9))
    for engine in ("counts", "fpgrowth"):
        found = preferences.rules(tx, max_ctx=2, engine=engine).collect()
        assert {(r["context_id"], f"{r['attr']}={r['value']}"): (r["support"], round(r["conf"], 9)) for r in found} == want


def test_blocks_give_all_distances(spark):
    rng = np.random.default_rng(6)
    x = [rng.permutation(12).tolist() for _ in range(23)]
    orders = spark.createDataFrame(list(enumerate(x)), "order_id long, pos array<long>")
    ids, d = clustering.matrix(orders)
    got = {(r["a"], r["b"]): r["d"] for r in clustering.distance_blocks(orders, values=60).collect()}
    assert set(got) == set(itertools.combinations(ids, 2))
    assert all(abs(got[a, b] - d[a, b]) < 1e-6 for a, b in got)


@pytest.mark.parametrize("rule", ["ratio", "balanced", "gap"])
def test_stars_are_those_of_sorted_lists(rule):
    rng = np.random.default_rng(7)
    for _ in range(30):
        x = rng.normal(size=(int(rng.integers(1, 14)), 3))
        d = np.linalg.norm(x[:, None] - x[None], axis=2)
        l, alive, want = int(rng.integers(1, 5)), set(range(len(x))), []
        while alive and len(want) < l:
            left, best = l - len(want), None
            for i in sorted(alive):
                line = sorted(alive, key=lambda j: (d[i, j], j))[: max(1, len(alive) - left + 1)]
                if len(line) < 2:
                    size = 1
                elif rule == "balanced":
                    size = min(len(line), -(-len(alive) // left))
                elif rule == "gap":
                    gaps = [d[i, line[k + 1]] - d[i, line[k]] for k in range(1, len(line) - 1)]
                    size = 2 + int(np.argmax(gaps)) if gaps else len(line)
                else:
                    size = min(range(2, len(line) + 1), key=lambda s: (round(sum(d[i, j] for j in line[:s]) / s, 12), s))
                ratio = sum(d[i, j] for j in line[:size]) / size
                if best is None or ratio < best[0] - 1e-9:
                    best = (ratio, i, line[:size])
            want.append(best[1])
            alive -= set(best[2])
        assert clustering.star_greedy(d, l, rule) == want


def test_rows_of_the_threshold_algorithm_are_those_of_the_scan(spark):
    rng = np.random.default_rng(8)
    rows = [(i, f"k{rng.integers(4)}", f"s{rng.integers(5)}", float(rng.random())) for i in range(150)]
    answers = spark.createDataFrame(rows, "id long, kind string, size string, similarity double")
    sigs = sorted({f"{k}|{s}" for _, k, s, _ in rows})
    for trial in range(4):
        orders, sims = [], []
        for rep in ("x", "y", "z"):
            for turn, g in enumerate(rng.permutation(len(sigs))):
                orders.append((rep, sigs[g], turn + 1, 150 - 5 * turn))
            sims.append((rep, float(rng.random())))
        o = spark.createDataFrame(orders, "context_id string, sig string, turn int, score long")
        s = spark.createDataFrame(sims, "rep_id string, sim double")
        some = answers.where(F.col("id") % (trial + 1) == 0)
        scan = ranking.topk_scan(some, ranking.group_scores(o, s), ["kind", "size"], "id", 7).select("id").collect()
        rows_, reads = ranking.topk_threshold_rows(some, o, s, ["kind", "size"], "id", 7)
        assert [r["id"] for r in rows_.select("id").collect()] == [r["id"] for r in scan]
        assert 0 < reads["sorted"] <= reads["list_rows"]


def test_a_batch_of_weights_equals_single_queries(spark):
    rng = np.random.default_rng(9)
    df = spark.createDataFrame([(f"a{rng.integers(4)}", float(rng.normal())) for _ in range(80)] + [(None, None)], "a string, x double")
    queries = {i: where(cat("a", f"a{i}"), num("x", "in", (0.1 * i, 1.0))) for i in range(5)}
    got = {(r["query_id"], r["attr"]): r["weight"] for r in weights.batch_weights(df, queries).collect()}
    for i, q in queries.items():
        for r in weights.attribute_weights(df, q).collect():
            assert got[i, r["attr"]] == pytest.approx(r["weight"])


def test_half_life_of_lists_that_show_less_than_is_relevant(spark):
    ranked = spark.createDataFrame([("1|m", 1, 1), ("1|m", 2, 0), ("1|m", 3, 1)], "query_id string, rank int, relevant int")
    got = metrics.half_life_of(ranked, spark.createDataFrame([(1, 10)], "query_id int, n int")).first()
    assert got["raw"] == pytest.approx(1 + 2 ** (-2 / 9)) and got["normalised"] == pytest.approx(got["raw"] / (1 + 2 ** (-1 / 9) + 2 ** (-2 / 9)))


def test_a_form_shows_one_page(spark, tmp_path):
    spark.createDataFrame([(i, f"b{i % 3}", i % 2) for i in range(90)], "id long, brand string, flag int").coalesce(1).write.parquet(str(tmp_path / "t"))
    shown = form.probe(spark, str(tmp_path / "t"), "id long, brand string", [{"brand": "b1"}, {"brand": "b2", "flag": "1"}, {"brand": "none"}], page=10)
    got = [tuple(r) for r in shown.collect()]
    assert len(got) == 20 and {b for _, b in got} == {"b1", "b2"} and all(i % 2 == 1 for i, b in got if b == "b2")


def test_broken_lines_keep_their_text(spark, tmp_path):
    (tmp_path / "x.json").write_text('{"a": 1}\n{"a": \n{"a": 3}\n')
    got = files.read(spark, str(tmp_path / "x.json"), "json", "a int, _corrupt_record string").collect()
    assert sorted((r["a"] or 0) for r in got) == [0, 1, 3] and any(r["_corrupt_record"] for r in got)


def test_masks_bins_and_samples(spark):
    df = spark.range(1000).select("id", (F.col("id") / 10).alias("x"))
    q = where(num("x", "<", 50.0), num("x", ">=", 20.0))
    counts = {r[0]: r[1] for r in df.groupBy(select.condition_mask(q)).count().collect()}
    assert counts == {1: 200, 2: 500, 3: 300}
    assert stats.equi_width_cuts(df, "x", 4) == pytest.approx([24.975, 49.95, 74.925])
    a = {r["id"] for r in select.sample(df, 0.2, "id").collect()}
    assert a == {r["id"] for r in select.sample(df.repartition(5), 0.2, "id").collect()} and 140 < len(a) < 260


def test_only_counters_that_moved_are_refreshed(spark):
    before = spark.createDataFrame([("a", 10), ("b", 10)], "value string, cnt long")
    now = spark.createDataFrame([("a", 14), ("b", 16), ("c", 1)], "value string, cnt long")
    assert {r["value"] for r in stateful.moved(before, now, "value", "cnt", 0.5).collect()} == {"b", "c"}


def test_cycles_are_seen(spark):
    edge = spark.createDataFrame([("x", "a", "b", 1.0), ("x", "b", "c", 1.0), ("y", "a", "b", 1.0), ("y", "b", "a", 0.5)], "context_id string, src string, dst string, w double")
    got = {r["context_id"]: (r["nodes"], r["edges"], r["acyclic"]) for r in ordering.graph(edge).collect()}
    assert got == {"x": (3, 2, True), "y": (2, 2, False)}
