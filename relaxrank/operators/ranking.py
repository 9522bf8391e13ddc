"""Online ranking: similarity of query and contexts, scores, and the best answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relaxrank.operators.preferences import context_items
from relaxrank.operators.relax import Relaxation
from relaxrank.operators.similarity import condition_similarity
from relaxrank.operators.stats import value_frequencies


def query_vector(df: DataFrame, r: Relaxation, bins: dict[str, str] | None = None) -> DataFrame:
    """Weight times similarity of every value that satisfies a relaxed condition: ``attr, value, weight``.

    ``bins`` names, for a numeric attribute, the column of its bins; a bin is worth its best value.
    """
    bins = bins or {}
    out = None
    for c, w in zip(r.original.conditions, r.weights):
        relaxed = [x.column() for x in r.relaxed.conditions if x.attr == c.attr]
        rows = df.where(relaxed[0]) if relaxed else df
        sim = condition_similarity(c, r.bands[c.attr][1] if c.numeric else 0.0, r.known.get(c.attr, {}))
        name = bins.get(c.attr, c.attr)
        part = (
            rows.where(F.col(name).isNotNull())
            .groupBy(F.lit(name).alias("attr"), F.col(name).cast("string").alias("value"))
            .agg((F.lit(w) * F.max(sim)).alias("weight"))
        )
        out = part if out is None else out.unionByName(part)
    return out.groupBy("attr", "value").agg(F.max("weight").alias("weight"))


def context_similarity(vector: DataFrame, contexts: DataFrame) -> DataFrame:
    """Cosine of the query and each context; zero where they share nothing."""
    items = context_items(contexts)
    norm = vector.agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    dots = (
        items.join(vector, ["attr", "value"], "left")
        .groupBy("context_id")
        .agg(F.sum(F.coalesce("weight", F.lit(0.0))).alias("dot"), F.count("*").alias("size"))
    )
    length = norm.first()["norm"] or 0.0
    sim = F.col("dot") / (F.lit(length) * F.sqrt("size")) if length else F.lit(0.0)
    return dots.select("context_id", sim.alias("sim"))


def group_similarity(sims: DataFrame, groups: DataFrame) -> DataFrame:
    """Sum over the contexts of each representative: ``groups`` has ``context_id, rep_id``."""
    return groups.join(sims, "context_id").groupBy("rep_id").agg(F.sum("sim").alias("sim"))


def group_scores(orders: DataFrame, rep_sims: DataFrame) -> DataFrame:
    """Score of the rows of each group, summed over representatives: ``sig, score``."""
    weighted = orders.join(rep_sims, orders["context_id"] == rep_sims["rep_id"])
    return weighted.groupBy("sig").agg(F.sum(F.col("sim") * F.col("score")).alias("score"))


def topk_scan(answers: DataFrame, scores: DataFrame, attrs: list[str], key: str, k: int) -> DataFrame:
    """The best answers: one join to the groups' scores and a heap of ``k`` rows per partition.

    Rows of a group score alike here; ties go to the row more similar to the query, then to the smaller key.
    """
    sig = F.concat_ws("|", *(F.coalesce(F.col(a).cast("string"), F.lit("")) for a in attrs))
    scored = answers.withColumn("sig", sig).join(scores, "sig")
    return scored.orderBy(F.desc("score"), F.desc("similarity"), key).limit(k)


def topk_threshold(lists: list[list[tuple[str, float]]], admitted: set, k: int) -> tuple[list, dict[str, int]]:
    """The ``k`` best of ``admitted`` by sums over lists that fall in score, reading no deeper than needed.

    Returns (item, score) pairs and counts of sorted and random accesses and the depth reached. The lists hold groups,
    not rows, so they are of bounded length.
    """
    lookup = [dict(one) for one in lists]
    seen: dict = {}
    sorted_reads = random_reads = depth = 0
    longest = max(map(len, lists), default=0)
    while depth < longest:
        bound = 0.0
        for i, one in enumerate(lists):
            if depth >= len(one):
                continue
            item, score = one[depth]
            sorted_reads += 1
            bound += score
            if item in admitted and item not in seen:
                seen[item] = sum(other.get(item, 0.0) for other in lookup)
                random_reads += len(lists) - 1
        depth += 1
        best = sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:k]
        if len(best) == k and best[-1][1] >= bound:
            break
    best = sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:k]
    return best, {"sorted": sorted_reads, "random": random_reads, "depth": depth}


def topk_threshold_rows(answers: DataFrame, orders: DataFrame, rep_sims: DataFrame, attrs: list[str], key: str, k: int, digits: int | None = None) -> tuple[DataFrame, dict[str, int]]:
    """The rows of ``topk_scan`` by the threshold algorithm over the representatives' lists of groups, with its reads.

    Lists of groups and the number of answers in each group are of bounded size; they say how deep the lists must be read.
    Only the rows of groups that were met are then fetched and sorted, so answers further down are never touched.
    """
    sig = F.concat_ws("|", *(F.coalesce(F.col(a).cast("string"), F.lit("")) for a in attrs))
    weighted = orders.join(rep_sims, orders["context_id"] == rep_sims["rep_id"]).select("rep_id", "sig", "turn", (F.col("sim") * F.col("score")).alias("s"))
    held = {r["sig"]: r["n"] for r in answers.groupBy(sig.alias("sig")).agg(F.count("*").alias("n")).collect()}
    lists: dict[str, list[tuple[str, float]]] = {}
    for r in weighted.orderBy("rep_id", "turn").collect():
        lists.setdefault(r["rep_id"], []).append((r["sig"], r["s"]))
    lookup = [dict(one) for one in lists.values()]
    seen: dict[str, float] = {}
    reads = {"sorted": 0, "random": 0, "depth": 0, "list_rows": sum(map(len, lists.values()))}
    for depth in range(max(map(len, lists.values()), default=0)):
        bound = 0.0
        for one in lists.values():
            if depth < len(one):
                group, s = one[depth]
                reads["sorted"] += 1
                bound += s
                if group in held and group not in seen:
                    seen[group] = sum(other.get(group, 0.0) for other in lookup)
                    reads["random"] += len(lookup) - 1
        reads["depth"] = depth + 1
        # rows of a group tie, so the k-th score is that of the group in which the counts reach k
        above = 0
        for group, s in sorted(seen.items(), key=lambda x: -x[1]):
            above += held[group]
            if above >= k:
                break
        if seen and above >= k and s > bound + 1e-9:
            break
    scores = answers.sparkSession.createDataFrame([(g, float(s if digits is None else round(s, digits))) for g, s in seen.items()], "sig string, score double")
    return topk_scan(answers.where(sig.isin(list(seen))), F.broadcast(scores), attrs, key, k), reads


def domain(df: DataFrame, attrs: list[str]) -> DataFrame:
    """All pairs of attribute and value that occur."""
    return value_frequencies(df, attrs).select("attr", "value")
