"""Orders of rows that agree with preferences, on groups of equal rows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Most groups of rows one order is made of; over it, bin attributes or mention fewer.
MAX_GROUPS = 20000
ORDER = "context_id string, sig string, turn int, first_pos long, cnt long, score long"


def greedy_turns(weights: np.ndarray, counts: np.ndarray, potential: str = "out") -> list[int]:
    """Groups in the order that taking the row of highest potential gives; ties go to the first group.

    With outgoing weight alone a group's rows follow one another, so whole groups are taken. With ``net`` (outgoing less
    incoming) another group can overtake midway, so that needs one node per row.
    """
    if potential not in ("out", "net"):
        raise ValueError(potential)
    if potential == "net" and (counts != 1).any():
        raise ValueError("net potential needs groups of one row")
    pot = weights @ counts - (counts @ weights if potential == "net" else 0.0)
    alive = np.ones(len(counts), bool)
    turns = []
    for _ in range(len(counts)):
        # Rounding makes ties of potentials that differ by float noise only.
        g = int(np.argmax(np.where(alive, np.round(pot, 9), -np.inf)))
        turns.append(g)
        alive[g] = False
        pot = pot - counts[g] * weights[:, g]
        if potential == "net":
            pot = pot + counts[g] * weights[g, :]
    return turns


def greedy_rows(weights: np.ndarray, counts: np.ndarray, potential: str = "out") -> list[tuple[int, int]]:
    """The order of single rows as (group, how many of its rows in a run), each row a node of its own.

    Rows of a group are alike, so a step takes one of them and changes the potentials of all groups by one row's weights.
    """
    if potential not in ("out", "net"):
        raise ValueError(potential)
    left = counts.astype(np.int64).copy()
    pot = weights @ left - (left @ weights if potential == "net" else 0.0)
    out: list[tuple[int, int]] = []
    for _ in range(int(left.sum())):
        g = int(np.argmax(np.where(left > 0, np.round(pot, 9), -np.inf)))
        left[g] -= 1
        pot = pot - weights[:, g] + (weights[g, :] if potential == "net" else 0.0)
        if out and out[-1][0] == g:
            out[-1] = (g, out[-1][1] + 1)
        else:
            out.append((g, 1))
    return out


def best_turns(weights: np.ndarray, counts: np.ndarray) -> list[int]:
    """An order of greatest agreement, by dynamic programming over subsets of at most 14 groups."""
    n = len(counts)
    if n > 14:
        raise ValueError("exact orders are for 14 groups at most")
    gain = weights * np.outer(counts, counts)
    best, last = np.full(1 << n, -np.inf), np.zeros(1 << n, int)
    best[0] = 0.0
    for done in range(1 << n):
        rest = [i for i in range(n) if not done >> i & 1]
        for i in rest:
            value = best[done] + sum(gain[i, j] for j in rest)
            if value > best[done | 1 << i] + 1e-12:
                best[done | 1 << i], last[done | 1 << i] = value, i
    turns, state = [], (1 << n) - 1
    while state:
        turns.append(int(last[state]))
        state ^= 1 << turns[-1]
    return turns[::-1]


def greedy(edge: DataFrame, sigs: DataFrame, potential: str = "out", exact: bool = False) -> DataFrame:
    """One order of all groups per context; contexts are ordered in parallel.

    ``first_pos`` is the position of a group's first row and ``score`` that row's score. Groups without edges come last.
    """
    rows = sigs.select("sig", "cnt").limit(MAX_GROUPS + 1).collect()
    if len(rows) > MAX_GROUPS:
        raise ValueError(f"over {MAX_GROUPS} groups")
    listed = sorted((r["sig"], r["cnt"]) for r in rows)
    names = [s for s, _ in listed]
    counts = np.array([c for _, c in listed], dtype=np.int64)
    at = {s: i for i, s in enumerate(names)}

    def order(pdf: pd.DataFrame) -> pd.DataFrame:
        # Only groups with an edge need the quadratic matrix; the others keep a potential of zero and end the order.
        used = sorted({at[s] for s in pdf["src"]} | {at[s] for s in pdf["dst"]})
        slot = {g: i for i, g in enumerate(used)}
        w = np.zeros((len(used), len(used)))
        w[[slot[at[s]] for s in pdf["src"]], [slot[at[s]] for s in pdf["dst"]]] = pdf["w"]
        turns = [used[t] for t in (best_turns if exact else greedy_turns)(w, counts[used], *([] if exact else [potential]))]
        in_use = set(used)
        turns += [i for i in range(len(names)) if i not in in_use]
        if not exact and potential == "out":
            turns = _zeros_by_name(turns, w, counts, used)
        first = 1 + np.concatenate([[0], np.cumsum(counts[turns])[:-1]]).astype(np.int64)
        return pd.DataFrame(
            {
                "context_id": pdf["context_id"].iloc[0],
                "sig": [names[t] for t in turns],
                "turn": np.arange(1, len(turns) + 1, dtype=np.int32),
                "first_pos": first,
                "cnt": counts[turns],
                "score": counts.sum() - first + 1,
            }
        )

    return edge.groupBy("context_id").applyInPandas(order, ORDER)


def _zeros_by_name(turns: list[int], w: np.ndarray, counts: np.ndarray, used: list[int]) -> list[int]:
    """Put groups whose potential was zero when taken, edges or none, into the order of their names."""
    slot = {g: i for i, g in enumerate(used)}
    pot, cut = w @ counts[used], len(turns)
    for k, t in enumerate(turns):
        if t not in slot or round(pot[slot[t]], 9) <= 0:
            cut = k
            break
        pot = pot - counts[t] * w[:, slot[t]]
    return turns[:cut] + sorted(turns[cut:])


def positions(order: DataFrame, df: DataFrame, attrs: list[str], key: str, ties: str = "key") -> DataFrame:
    """Position and score of every row in every order: ``context_id, key, pos, score``.

    ``ties``: rows of a group follow one another by ``key``, or all take the mean of their positions (``bucket``). The
    group's rows are numbered once, whatever the number of orders.
    """
    if ties not in ("key", "bucket"):
        raise ValueError(ties)
    sig = F.concat_ws("|", *(F.coalesce(F.col(a).cast("string"), F.lit("")) for a in attrs))
    rows = df.select(F.col(key).alias("key"), sig.alias("sig"))
    if ties == "key":
        rows = rows.withColumn("off", F.row_number().over(Window.partitionBy("sig").orderBy("key")) - 1)
        pos = F.col("first_pos") + F.col("off")
    else:
        pos = F.col("first_pos") + (F.col("cnt") - 1) / 2
    total = df.count()
    placed = order.select("context_id", "sig", "first_pos", "cnt").join(rows, "sig").withColumn("pos", pos)
    return placed.select("context_id", "key", "pos", (F.lit(total) - F.col("pos") + 1).alias("score"))


def graph(edge: DataFrame) -> DataFrame:
    """Nodes and edges of each context's graph, and whether it is free of cycles, by peeling nodes nothing points at."""

    def report(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes = sorted(set(pdf["src"]) | set(pdf["dst"]))
        incoming = dict.fromkeys(nodes, 0)
        after: dict[str, list[str]] = {n: [] for n in nodes}
        for a, b in zip(pdf["src"], pdf["dst"]):
            incoming[b] += 1
            after[a].append(b)
        free, peeled = [n for n in nodes if not incoming[n]], 0
        while free:
            peeled += 1
            for b in after[free.pop()]:
                incoming[b] -= 1
                if not incoming[b]:
                    free.append(b)
        return pd.DataFrame({"context_id": [pdf["context_id"].iloc[0]], "nodes": [len(nodes)], "edges": [len(pdf)], "acyclic": [peeled == len(nodes)]})

    return edge.groupBy("context_id").applyInPandas(report, "context_id string, nodes long, edges long, acyclic boolean")


def agreement(order: DataFrame, edge: DataFrame) -> DataFrame:
    """Weight of the preferences that an order respects, and of all: ``context_id, agree, total``."""
    head = order.select("context_id", F.col("sig").alias("src"), F.col("turn").alias("ts"), F.col("cnt").alias("cs"))
    tail = order.select("context_id", F.col("sig").alias("dst"), F.col("turn").alias("td"), F.col("cnt").alias("cd"))
    w = F.col("w") * F.col("cs") * F.col("cd")
    return (
        edge.join(head, ["context_id", "src"])
        .join(tail, ["context_id", "dst"])
        .groupBy("context_id")
        .agg(F.sum(F.when(F.col("ts") < F.col("td"), w).otherwise(0.0)).alias("agree"), F.sum(w).alias("total"))
    )


def objective(agreed: DataFrame, sims: DataFrame) -> DataFrame:
    """Agreement summed over classes, each as much as its context is like the query."""
    return agreed.join(sims, "context_id").agg(F.sum(F.col("sim") * F.col("agree")).alias("objective"))
