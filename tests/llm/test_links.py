"""Near copies of the pipeline by links between fingerprints."""

import numpy as np
from pyspark.sql import functions as F

from relaxrank.llm import simhash


def _parts(pairs, nodes):
    root = {n: n for n in nodes}
    for a, b in pairs:
        a, b = root[a], root[b]
        root = {n: min(a, b) if r in (a, b) else r for n, r in root.items()}
    return root


def test_links_of_nodes_connect_what_all_pairs_connect(spark):
    rng = np.random.default_rng(2)
    base = [int(x) for x in rng.integers(0, 1 << 62, 6)]
    fps = [b ^ sum(1 << int(k) for k in rng.choice(60, int(rng.integers(0, 6)), replace=False)) for b in base for _ in range(9)]
    nodes = spark.createDataFrame([(i, f) for i, f in enumerate(fps)], "node long, fp long")
    got = [tuple(r) for r in simhash.fingerprint_links(nodes, 4).collect()]
    want = [(i, j) for i in range(len(fps)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4]
    assert _parts(got, range(len(fps))) == _parts(want, range(len(fps)))


def test_linked_nodes_without_a_common_key_are_checked_and_joined(spark):
    met = spark.createDataFrame([(k, n, 1, [0] * simhash.PARITY) for n, k in enumerate([10, 11, 12, 12])], "key long, node long, size long, odd array<long>")
    linked = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    roots = simhash.confirmed_components(met, lambda ends: ends, lambda pairs, sets: pairs.where(F.col("dst") != 2), 0.8, linked)
    assert {r["node"]: r["root"] for r in roots.collect() if r["node"] < 2} == {0: 0, 1: 0}
    assert {r["node"]: r["root"] for r in roots.collect() if r["node"] == 3}[3] == 2
