"""What the methods are compared with: random order, dependency-based weights, uniform and no relaxation."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relaxrank.functions.kernels import relative_similarity
from relaxrank.model import Query
from relaxrank.operators.relax import Relaxation, rewrite
from relaxrank.sources.staging import save_model


def shuffle_rank(df: DataFrame, key: str, k: int, seed: str = "1") -> DataFrame:
    """A random order that repeats: by the hash of seed and key."""
    mark = F.md5(F.concat(F.lit(seed), F.col(key).cast("string")))
    return df.withColumn("mark", mark).orderBy("mark", key).limit(k)


def approx_fds(df: DataFrame, attrs: list[str], max_lhs: int = 1) -> DataFrame:
    """Error of each dependency ``lhs -> rhs``: the least share of rows to remove so that it holds."""
    n = float(df.count())
    out = None
    for size in range(1, max_lhs + 1):
        for lhs in combinations(attrs, size):
            for rhs in (a for a in attrs if a not in lhs):
                kept = df.groupBy(*lhs, rhs).agg(F.count("*").alias("c")).groupBy(*lhs).agg(F.max("c").alias("c"))
                one = kept.agg((1 - F.sum("c") / n).alias("error")).select(
                    F.lit(",".join(lhs)).alias("lhs"), F.lit(rhs).alias("rhs"), "error"
                )
                out = one if out is None else out.unionByName(one)
    return out


def approx_keys(df: DataFrame, attrs: list[str], max_size: int = 2) -> DataFrame:
    """Error of each set of attributes as a key, all sets in one scan."""
    sets = [c for size in range(1, max_size + 1) for c in combinations(attrs, size)]
    n = F.count("*").alias("n")
    row = df.agg(n, *(F.count_distinct(F.struct(*s)).alias(f"d{i}") for i, s in enumerate(sets)))
    pairs = F.array(
        *(
            F.struct(F.lit(",".join(s)).alias("attrs"), (1 - F.col(f"d{i}") / F.col("n")).alias("error"))
            for i, s in enumerate(sets)
        )
    )
    return row.select(F.explode(pairs).alias("k")).select("k.*")


#: Most combinations of values for which rows are counted before pairs of attributes are.
MAX_CELLS = 1 << 20


def dependency_errors(df: DataFrame, attrs: list[str]) -> tuple[dict[tuple[str, str], float], dict[tuple[str, ...], float]]:
    """The errors of ``approx_fds`` with single left sides and of ``approx_keys`` with one and two attributes.

    The rows of each pair of attributes are counted once for both directions and the key; attributes of few values are
    counted together first, so that only pairs with another attribute go over all rows.
    """
    sizes = df.agg(*[F.approx_count_distinct(a).alias(f"d{i}") for i, a in enumerate(attrs)]).first()
    few, product = [], 1
    for size, a in sorted((sizes[f"d{i}"] + 1, a) for i, a in enumerate(attrs)):
        if product * size <= MAX_CELLS:
            few, product = [*few, a], product * size
    cells = save_model(df.groupBy(*few).agg(F.count("*").alias("cnt"))) if few else None
    parts = []
    for x, y in combinations(attrs, 2):
        if x in few and y in few:
            pairs = cells.groupBy(x, y).agg(F.sum("cnt").alias("c"))
        else:
            pairs = df.groupBy(x, y).agg(F.count("*").alias("c"))
        for lhs, rhs in ((x, y), (y, x)):
            of = pairs.groupBy(lhs).agg(F.max("c").alias("m"), F.sum("c").alias("c"), F.count("*").alias("k"))
            parts.append(of.agg(F.sum("m").alias("kept"), F.sum("c").alias("rows"), F.sum("k").alias("pairs"), F.count("*").alias("groups")).select(F.lit(lhs).alias("lhs"), F.lit(rhs).alias("rhs"), "*"))
    fds, keys = {}, {}
    for r in reduce(DataFrame.unionByName, parts).collect():
        n = r["rows"]
        fds[r["lhs"], r["rhs"]] = 1 - r["kept"] / n
        keys[(r["lhs"],)] = 1 - r["groups"] / n
        keys[tuple(sorted((r["lhs"], r["rhs"]), key=attrs.index))] = 1 - r["pairs"] / n
    return fds, keys


def dependency_weights(df: DataFrame, attrs: list[str], max_error: float = 0.99) -> list[tuple[str, float]]:
    """Importance of every attribute, the first to relax first; the same for all queries.

    The best approximate key decides; attributes outside it depend on it and are relaxed first. Within both parts
    the attribute that others decide less comes first. Weights grow with the turn and with what the attribute decides.
    """
    errors, keys = dependency_errors(df, attrs)
    deciding = set(min(keys, key=lambda k: (round(keys[k], 9), ",".join(k))))
    power = {a: sum(1 - e for (lhs, _), e in errors.items() if lhs == a and e <= max_error) for a in attrs}
    turn = sorted(attrs, key=lambda a: (a in deciding, round(power[a], 9), a))
    raw = {a: (i + 1) / len(attrs) * (power[a] or 1.0) for i, a in enumerate(turn)}
    total = sum(raw.values())
    return [(a, raw[a] / total) for a in turn]


def dependency_similarity(query: Query, weights: dict[str, float], known: dict[str, dict[str, float]]):
    """Weighted similarity with relative differences of numbers; weights of the bound attributes sum to one."""
    bound = [weights.get(c.attr, 0.0) for c in query.conditions]
    total = sum(bound)
    out = F.lit(0.0)
    for c, w in zip(query.conditions, bound):
        w = w / total if total else 1 / len(bound)
        if c.numeric:
            ends = [v for v in c.bounds if v is not None] if c.op != "in" else list(c.value)
            near = [relative_similarity(F.col(c.attr), float(v)) for v in ends]
            sim = F.greatest(*near, F.lit(0.0))
        else:
            lookup = F.create_map(*(F.lit(x) for kv in known.get(c.attr, {"": 0.0}).items() for x in kv))
            sim = F.try_element_at(lookup, F.col(c.attr).cast("string"))
        out += F.lit(w) * F.when(c.column(), F.lit(1.0)).otherwise(F.coalesce(sim, F.lit(0.0)))
    return out


def dependency_predicate(query: Query, weights: dict[str, float], known: dict[str, dict[str, float]], threshold: float, steps: int | None = None):
    """Whether a row meets all conditions, or misses at most ``steps`` (by default any number: one dropped, then pairs, up to
    all) and is more similar than the threshold: the union of all relaxations, whatever order they are taken in."""
    steps = len(query.conditions) if steps is None else steps
    missed = F.lit(0)
    for c in query.conditions:
        missed += F.when(c.column(), 0).otherwise(1)
    return (missed <= steps) & ((missed == 0) | (dependency_similarity(query, weights, known) > threshold))


def dependency_relax(df: DataFrame, r: Relaxation, weights: dict[str, float], threshold: float, steps: int | None = None) -> DataFrame:
    """The rows of ``dependency_predicate`` with their similarity, in one scan."""
    scored = df.withColumn("similarity", dependency_similarity(r.original, weights, r.known))
    return scored.where(dependency_predicate(r.original, weights, r.known, threshold, steps))


def uniform_relax(df: DataFrame, query: Query, threshold: float, others: list[str]) -> Relaxation:
    """Every condition relaxed alike: the threshold of the query for each."""
    k = len(query.conditions)
    return rewrite(df, query, threshold, others, weights=[1 / k] * k, psi=[threshold] * k)
