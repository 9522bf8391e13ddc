"""Sharding by a k-d tree over document metadata: every split is a distributed weighted median.

A node that is to become k shards is split along the dimension in which its documents spread widest (relative to the
whole table's spread), where its bytes fall apart as the shards on either side do, and so on until each leaf is one
shard. Several levels are settled in one round, all nodes side by side and without the driver:

1. each node's bytes and the range of each dimension;
2. its bytes by cell of a grid of at most ``CELLS`` over the dimensions; a cell is sliced further by the text's hash, into as many
   slices as its share of ``SLICES`` asks for, so a node has a bounded number of slices of about equal bytes at most;
3. per node, the tree over these slices down to ``FAN`` children, in one task of bounded size;
4. documents meet their slice's child by a join.

Only narrow rows (size, hashes, dimensions) take part, written between rounds. Documents in the cell that a median falls
into are told apart by text hash. Equal texts have equal values and one hash, so they stay in one shard. A text whose
copies weigh more than ``tolerance`` of a child is divided, by the hash of the id, only where every cut beside it would
miss by more than that.

Defined results: null text counts 0 bytes; the size of a document is its bytes plus 1; an empty table gives an empty
result; repeated rows and null ids are placed like any other and get slots of their own (rows that agree in id and text
share a shard); extra columns stay as they are.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from relaxrank.llm.common import fresh, staged

#: Cells of a node's grid, slices of a node beyond its cells, children that a node gets in one round.
CELLS, SLICES, FAN = 1 << 15, 8192, 64


def _tree(dims: int, tolerance: float):
    """pandas function over one node's slices: the child (its first shard and number of shards) of each slice."""

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        bins = [pdf[f"b{i}"].to_numpy() for i in range(dims)]
        scale = [float(pdf[f"s{i}"].iloc[0]) for i in range(dims)]
        weight, slices = pdf["w"].to_numpy(), pdf["slice"].to_numpy()
        hot, row = pdf["hot"].to_numpy(), pdf["rslice"].to_numpy()
        base, k = int(pdf["base"].iloc[0]), int(pdf["k"].iloc[0])
        last = -(-k // FAN)  # a node of this few shards is left to the next round
        slack = tolerance * weight.sum() / min(k, FAN)
        child, shards = np.zeros(len(pdf), np.int64), np.zeros(len(pdf), np.int64)
        todo = [(np.arange(len(pdf)), base, k)]
        while todo:
            at, first, n = todo.pop()
            if n <= last or not len(at):
                child[at], shards[at] = first, n
                continue
            spread = [(b[at].max() - b[at].min()) * s for b, s in zip(bins, scale, strict=True)]
            d = int(np.argmax(spread))
            rest = [bins[i][at] for i in range(dims) if i != d]
            at = at[np.lexsort((row[at], hot[at], slices[at], *rest, bins[d][at]))]
            below = np.concatenate([[0], np.cumsum(weight[at])])
            miss = np.abs(below - below[-1] * (n // 2) / n)
            whole = np.ones(len(at) + 1, bool)  # cuts that divide no text
            whole[1:-1] = (hot[at][1:] == 0) | (hot[at][1:] != hot[at][:-1])
            cut = int(np.argmin(np.where(whole, miss, np.inf)))
            cut = cut if miss[cut] <= slack else int(np.argmin(miss))
            todo += [(at[:cut], first, n // 2), (at[cut:], first + n // 2, n - n // 2)]
        return pd.DataFrame({"base": base, **{f"b{i}": b for i, b in enumerate(bins)}, "slice": slices, "hot": hot, "rslice": row, "child": child, "shards": shards})

    keys = ", ".join(f"b{i} int" for i in range(dims))
    return build, f"base long, {keys}, slice int, hot long, rslice int, child long, shards long"


def _pieces(weight: Column, whole: Column) -> Column:
    """Slices that a part of a node gets: a power of two, about its share of ``SLICES``."""
    share = weight * F.lit(float(SLICES)) / whole
    return F.when(share > 1, F.pow(F.lit(2.0), F.ceil(F.log2(share)))).otherwise(1).cast("long")


def _round(rows: DataFrame, dims: list[str], ranges: list[float], tolerance: float) -> DataFrame:
    """``rows`` with ``base`` and ``k`` of the children of all nodes of more than one shard."""
    open_, done = rows.where("k > 1"), rows.where("k <= 1")
    steps = int(CELLS ** (1 / len(dims)) + 1e-9)
    node = open_.groupBy("base", "k").agg(F.sum("size").alias("all"), *[f(d).alias(f"{n}{i}") for i, d in enumerate(dims) for n, f in (("lo", F.min), ("hi", F.max))])
    cur = open_.join(node.drop("k"), "base")
    for i, d in enumerate(dims):
        step = F.floor((F.col(d) - F.col(f"lo{i}")) / (F.col(f"hi{i}") - F.col(f"lo{i}")) * steps)
        cur = cur.withColumn(f"b{i}", F.when(F.col(f"hi{i}") > F.col(f"lo{i}"), F.least(F.lit(steps - 1), step)).otherwise(0).cast("int"))
        cur = cur.withColumn(f"s{i}", (F.col(f"hi{i}") - F.col(f"lo{i}")) / F.lit(ranges[i] or 1.0))
    bins = [f"b{i}" for i in range(len(dims))]
    cur = staged(cur.drop(*[f"{n}{i}" for i in range(len(dims)) for n in ("lo", "hi")]))
    cells = cur.groupBy("base", "all", *bins).agg(F.sum("size").alias("w")).select("base", *bins, _pieces(F.col("w"), F.col("all")).alias("pieces"))
    heavy = F.col("w") > tolerance * F.col("all") / F.least("k", F.lit(FAN))
    hot = cur.groupBy("base", "k", "all", "text_hash").agg(F.sum("size").alias("w")).where(heavy).select("base", "text_hash", _pieces(F.col("w"), F.col("all")).alias("parts"))
    met = cur.join(cells, ["base", *bins]).join(hot, ["base", "text_hash"], "left")
    met = met.withColumns({
        "slice": F.pmod("text_hash", "pieces").cast("int"),
        "hot": F.when(F.col("parts").isNotNull(), F.col("text_hash")).otherwise(F.lit(0)).cast("long"),
        "rslice": F.coalesce(F.pmod("row_hash", "parts"), F.lit(0)).cast("int"),
    }).drop("pieces", "parts")
    met = staged(met, cur)
    scales = [f"s{i}" for i in range(len(dims))]
    slices = met.groupBy("base", *bins, "slice", "hot", "rslice").agg(F.sum("size").alias("w"), F.first("k").alias("k"), *[F.first(s).alias(s) for s in scales])
    build, schema = _tree(len(dims), tolerance)
    children = slices.groupBy("base").applyInPandas(build, schema)
    named = met.join(children, ["base", *bins, "slice", "hot", "rslice"]).withColumns({"base": F.col("child"), "k": F.col("shards")})
    return staged(done.unionByName(named.select(*rows.columns)), met)


def kd_shards(rows: DataFrame, dims: list[str], shards: int, tolerance: float = 0.02) -> DataFrame:
    """``rows``: longs ``size``, ``text_hash`` and ``row_hash``, the numeric ``dims``, and what else is to be kept. Gives
    the columns of ``rows`` but ``dims``, and ``shard`` (0 .. shards - 1, numbered as the tree's leaves stand)."""
    keep = [c for c in rows.columns if c not in dims]
    lows = rows.agg(*[f(d).cast("double").alias(f"{n}{i}") for i, d in enumerate(dims) for n, f in (("lo", F.min), ("hi", F.max))]).first()
    ranges = [(lows[f"hi{i}"] or 0.0) - (lows[f"lo{i}"] or 0.0) for i in range(len(dims))]
    cur = rows.withColumns({"base": F.lit(0).cast("long"), "k": F.lit(int(shards)).cast("long")})
    left = shards
    while left > 1:
        cur = _round(cur, dims, ranges, tolerance)
        left = -(-left // FAN)
    return cur.select(*keep, F.col("base").cast("int").alias("shard"))


def with_slots(df: DataFrame, key: Column, parts: int) -> DataFrame:
    """``slot``: gapless from 0 within ``shard``. Rows are numbered inside ``parts`` ranges of ``key`` per shard, whose
    counts (at most shards * parts rows) give the offsets, so no shard passes through one task."""
    part, offset = fresh(df, "part"), fresh(df, "offset")
    cur = df.withColumn(part, F.pmod(F.xxhash64(key), F.lit(parts)).cast("int"))
    counts = cur.groupBy("shard", part).count()
    before = Window.partitionBy("shard").orderBy(part).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", part, F.coalesce(F.sum("count").over(before), F.lit(0)).alias(offset))
    number = F.row_number().over(Window.partitionBy("shard", part).orderBy(key))
    return cur.withColumn("slot", number.cast("long") - 1).join(F.broadcast(offsets), ["shard", part]).withColumn("slot", F.col("slot") + F.col(offset)).drop(part, offset)


#: Dimensions that follow from the text alone: log of its bytes, bytes a character (scripts differ), words a byte.
OF_TEXT = ["log_size", "width", "density"]


def of_text(text: Column) -> dict[str, Column]:
    t = F.coalesce(text, F.lit(""))
    size = F.octet_length(t)
    return {
        "size": (size + F.lit(1)).cast("long"), "text_hash": F.xxhash64(t), "log_size": F.log2(size + F.lit(1.0)),
        "width": F.coalesce(F.try_divide(size, F.length(t)), F.lit(0.0)).cast("double"),
        "density": F.coalesce(F.try_divide(F.regexp_count(t, F.lit(" ")), size), F.lit(0.0)).cast("double"),
    }


def place(value: Column) -> Column:
    """A number in the code point order of strings, from their first six bytes; null comes first."""
    head = F.rpad(F.hex(F.substring(F.encode(value.cast("string"), "UTF-8"), 1, 6)), 12, "0")
    return F.coalesce(F.conv(head, 16, 10).cast("double") + 1, F.lit(0.0))


def _hash_of(doc_id: Column) -> Column:
    return F.xxhash64(doc_id.cast("string"))


def assign(docs: DataFrame, shards: int = 8, *, doc_id: str = "doc_id", text: str = "text", tolerance: float = 0.02, rows_a_part: int = 200_000) -> DataFrame:
    """doc_id, size, text_crc32, shard (0 .. shards - 1, near equal bytes) and slot."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.crc32(F.coalesce(F.col(text), F.lit(""))).alias("text_crc32"), *[c.alias(n) for n, c in of_text(F.col(text)).items()], _hash_of(F.col(doc_id)).alias("row_hash"))
    rows = staged(rows)
    parts = max(8, math.ceil(rows.count() / shards / rows_a_part))
    return with_slots(kd_shards(rows, OF_TEXT, shards, tolerance), F.struct("text_hash", "row_hash"), parts)


def shard_documents(docs: DataFrame, target_bytes: int, *, text: str = "text", doc_id: str = "doc_id", metadata: tuple[str, ...] = ("lang", "source"), tolerance: float = 0.02) -> DataFrame:
    """``docs`` with a column ``shard`` (named afresh on a clash): as many leaves as keep each at ``target_bytes``, but for
    ``tolerance``. Columns named in ``metadata`` are dimensions beside those of the text, where ``docs`` has them."""
    extra = {f"m{i}": place(F.col(f"`{c}`")) for i, c in enumerate(c for c in metadata if c in docs.columns)}
    rows = docs.select(*[c.alias(n) for n, c in (of_text(F.col(f"`{text}`")) | extra).items()], _hash_of(F.col(f"`{doc_id}`")).alias("row_hash"))
    rows = staged(rows)
    total = rows.agg(F.sum("size").alias("w")).first()["w"] or 0
    shards = max(1, math.ceil(total * (1 + tolerance) / target_bytes))
    mark, row, name = fresh(docs, "text_mark"), fresh(docs, "row_mark"), fresh(docs, "shard")
    named = kd_shards(rows, ["log_size", "width", *extra] if extra else OF_TEXT, shards, tolerance)
    of = named.groupBy(F.col("text_hash").alias(mark), F.col("row_hash").alias(row)).agg(F.min("shard").alias(name))
    marked = docs.withColumns({mark: F.xxhash64(F.coalesce(F.col(f"`{text}`"), F.lit(""))), row: _hash_of(F.col(f"`{doc_id}`"))})
    return marked.join(of, [mark, row]).select(*[F.col(f"`{c}`") for c in docs.columns], name)
