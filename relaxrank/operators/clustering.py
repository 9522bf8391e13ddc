"""Representative orders: distances, star clustering and the algorithms it is compared with."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Most orders whose distance matrix one process holds (800 MB of doubles).
MAX_ORDERS = 10000


def vectors(order: DataFrame) -> DataFrame:
    """First positions per order as an array in the order of group names: ``order_id, pos, cnts``."""
    packed = F.array_sort(F.collect_list(F.struct("sig", "first_pos", "cnt")))
    return order.groupBy(F.col("context_id").alias("order_id")).agg(packed.alias("p")).select(
        "order_id", F.col("p.first_pos").alias("pos"), F.col("p.cnt").alias("cnts")
    )


def matrix(orders: DataFrame) -> tuple[list, np.ndarray]:
    """Order ids and their Euclidean distances over all rows; rows of a group keep their offsets."""
    rows = orders.limit(MAX_ORDERS + 1).collect()
    if len(rows) > MAX_ORDERS:
        raise ValueError(f"over {MAX_ORDERS} orders; cluster a part of them and assign the rest")
    rows.sort(key=lambda r: r["order_id"])
    x = np.array([r["pos"] for r in rows], float)
    if rows and "cnts" in orders.columns:
        x *= np.sqrt(np.array(rows[0]["cnts"], float))
    gram = x @ x.T
    norm = np.diag(gram)
    d = np.sqrt(np.maximum(norm[:, None] + norm[None, :] - 2 * gram, 0.0))
    np.fill_diagonal(d, 0.0)
    return [r["order_id"] for r in rows], d


def distances(spark: SparkSession, ids: list, d: np.ndarray) -> DataFrame:
    i, j = np.triu_indices(len(ids), 1)
    frame = pd.DataFrame({"a": [ids[k] for k in i], "b": [ids[k] for k in j], "d": d[i, j]})
    kind = "long" if ids and isinstance(ids[0], int) else "string"
    return spark.createDataFrame(frame, f"a {kind}, b {kind}, d double")


def distance_blocks(orders: DataFrame, values: int = 1 << 21) -> DataFrame:
    """All distances ``a, b, d`` (a < b) of orders ``order_id, pos[, cnts]``, by blocks that meet in pairs.

    A block holds as many vectors as come to ``values`` numbers; every pair of blocks is one small task, and neither the
    vectors nor the distances pass through the driver.
    """
    kind = orders.schema["order_id"].dataType.simpleString()
    size = orders.agg(F.max(F.size("pos")).alias("n"), F.count("*").alias("m")).first()
    blocks = max(1, -(-(size["m"] or 0) * (size["n"] or 0) // values))
    scaled = F.zip_with("pos", "cnts", lambda p, c: p * F.sqrt(c)) if "cnts" in orders.columns else F.col("pos").cast("array<double>")
    rows = orders.select("order_id", scaled.alias("x"), F.pmod(F.xxhash64("order_id"), F.lit(blocks)).cast("int").alias("block"))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    met = rows.withColumn("other", other).select(F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "order_id", "x")

    def pairs(pdf: pd.DataFrame) -> pd.DataFrame:
        i, j = pdf["i"].iloc[0], pdf["j"].iloc[0]
        one, two = pdf[pdf["block"] == i], pdf[pdf["block"] == j]
        if not len(one) or not len(two):
            return pd.DataFrame({"a": [], "b": [], "d": []})
        x, y = np.stack(one["x"].to_numpy()).astype(float), np.stack(two["x"].to_numpy()).astype(float)
        far = np.sqrt(np.maximum((x * x).sum(1)[:, None] + (y * y).sum(1)[None, :] - 2 * x @ y.T, 0.0))
        a, b = np.meshgrid(one["order_id"].to_numpy(), two["order_id"].to_numpy(), indexing="ij")
        use = a < b if i == j else np.ones(far.shape, bool)
        low, high = np.where(a < b, a, b), np.where(a < b, b, a)
        return pd.DataFrame({"a": low[use], "b": high[use], "d": far[use]})

    return met.groupBy("i", "j").applyInPandas(pairs, f"a {kind}, b {kind}, d double")


def neighbours(pairs: DataFrame, digits: int = 6) -> DataFrame:
    """Sorted neighbour lists with the cost and ratio of every star that a prefix makes: ``a, b, d, rank, star_cost,
    star_ratio``. Distances are rounded first, so that equal ones tie whatever order they were summed in."""
    both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "d")).withColumn("d", F.round("d", digits))
    by = Window.partitionBy("a").orderBy("d", "b")
    total, rank = F.sum("d").over(by.rowsBetween(Window.unboundedPreceding, 0)), F.row_number().over(by)
    return both.select("a", "b", "d", rank.alias("rank"), total.alias("star_cost"), (total / (rank + 1)).alias("star_ratio"))


def star_greedy(d: np.ndarray, l: int, size_rule: str = "ratio") -> list[int]:
    """Centres of stars taken one by one by least mean distance to their members.

    Every order sorts the others by distance once. A star takes its centre and the next living ones: two orders or more
    by least ratio (``ratio``), an equal part of what lives (``balanced``), or all before the widest step (``gap``).
    """
    if size_rule not in ("ratio", "balanced", "gap"):
        raise ValueError(size_rule)
    near = np.argsort(d, axis=1, kind="stable")  # the preparatory sort
    far = np.take_along_axis(d, near, axis=1)
    alive = np.ones(len(d), bool)
    centres: list[int] = []
    while alive.any() and len(centres) < l:
        left, living = l - len(centres), int(alive.sum())
        largest = max(1, living - left + 1)
        ids = np.flatnonzero(alive)
        # all living lists at once: each keeps its order, so no list is sorted again
        here = alive[near[ids]]
        line = near[ids][here].reshape(len(ids), living)[:, :largest]
        dist = far[ids][here].reshape(len(ids), living)[:, :largest]
        ratios = np.cumsum(dist, axis=1) / np.arange(1, dist.shape[1] + 1)
        if dist.shape[1] < 2:
            size = np.ones(len(ids), int)
        elif size_rule == "balanced":
            size = np.full(len(ids), min(dist.shape[1], -(-living // left)))
        elif size_rule == "gap":
            size = np.full(len(ids), dist.shape[1]) if dist.shape[1] < 3 else 2 + np.argmax(np.diff(dist[:, 1:], axis=1), axis=1)
        else:
            size = 2 + np.argmin(ratios[:, 1:], axis=1)
        least = ratios[np.arange(len(ids)), size - 1]
        best = int(np.flatnonzero(least <= least.min() + 1e-12)[0])
        centres.append(int(ids[best]))
        alive[line[best, : size[best]]] = False
    return centres


def forward_greedy(d: np.ndarray, l: int) -> list[int]:
    """Centres added one by one, each the one that lowers the cost most."""
    now, centres = np.full(len(d), np.inf), []
    for _ in range(min(l, len(d))):
        cost = np.minimum(now, d).sum(axis=1)
        cost[centres] = np.inf
        centres.append(int(np.argmin(cost)))
        now = np.minimum(now, d[centres[-1]])
    return centres


def farthest_first(d: np.ndarray, l: int, first: int = 0) -> list[int]:
    """Centres each farthest from those before."""
    if not len(d):
        return []
    centres, now = [first], d[first].copy()
    while len(centres) < min(l, len(d)):
        centres.append(int(np.argmax(now)))
        now = np.minimum(now, d[centres[-1]])
    return centres


def exact_kmedian(d: np.ndarray, l: int) -> list[int]:
    if len(d) > 14:
        raise ValueError("exact centres are for 14 orders at most")
    return list(min(combinations(range(len(d)), min(l, len(d))), key=lambda c: d[list(c)].min(axis=0).sum()))


def assign(d: np.ndarray, centres: list[int]) -> np.ndarray:
    """Nearest centre of every order."""
    return np.array(centres)[np.argmin(d[centres], axis=0)]


def cost(d: np.ndarray, centres: list[int]) -> float:
    return float(d[centres].min(axis=0).sum())


def rand_index(a, b) -> float:
    """Share of pairs of orders that two groupings treat alike."""
    a, b = np.asarray(a), np.asarray(b)
    same = (a[:, None] == a[None, :]) == (b[:, None] == b[None, :])
    i, j = np.triu_indices(len(a), 1)
    return float(same[i, j].mean()) if len(i) else 1.0


def planted(spark: SparkSession, n: int, m: int, l: int, noise: int, seed: int = 1, uneven: bool = False) -> DataFrame:
    """``m`` orders of ``n`` items, each a random centre with ``noise`` swaps: ``order_id, cluster, pos``. Clusters have
    equal sizes, or sizes that fall like 1, 1/2, 1/3, ... (``uneven``)."""
    share = np.cumsum(1 / np.arange(1, l + 1))

    def make(batches):
        for pdf in batches:
            out = []
            for k in pdf["id"]:
                c = int(np.searchsorted(share, (int(k) + 0.5) / m * share[-1])) if uneven else int(k) % l
                pos = np.random.default_rng([seed, 0, c]).permutation(n) + 1
                rng = np.random.default_rng([seed, 1, noise, int(k)])
                for _ in range(noise):
                    a, b = rng.integers(0, n, 2)
                    pos[a], pos[b] = pos[b], pos[a]
                out.append((int(k), c, pos.tolist()))
            yield pd.DataFrame(out, columns=["order_id", "cluster", "pos"])

    return spark.range(m).mapInPandas(make, "order_id long, cluster int, pos array<int>")


def planted_cost(orders: DataFrame, n: int, l: int, seed: int = 1) -> float:
    """Cost of the planted centres themselves."""
    centre = {c: (np.random.default_rng([seed, 0, c]).permutation(n) + 1).astype(float) for c in range(l)}

    def part(batches):
        for pdf in batches:
            yield pd.DataFrame({"cost": [float(sum(np.linalg.norm(np.array(p) - centre[c]) for p, c in zip(pdf["pos"], pdf["cluster"])))]})

    return float(orders.select("cluster", "pos").mapInPandas(part, "cost double").agg(F.sum("cost")).first()[0] or 0.0)
