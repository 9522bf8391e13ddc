"""Contextual preferences: mined from a workload or written by hand, and the edges they put between groups of rows."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relaxrank.operators.stats import av_pairs
from relaxrank.sources.staging import save_model

SCHEMA = "context_id string, attr string, winner string, loser string, degree double, support long"
_WRITTEN = re.compile(r"\s*(\w+)=(.+?)\s*>\s*\1=(.+?)\s*,\s*([\d.]+)\s*\|\s*(.+?)\s*$")


def transactions(df: DataFrame, attrs: list[str]) -> DataFrame:
    """Each row as a set of ``attr=value`` items; nulls give none."""
    items = (F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) for a in attrs)
    return df.select(F.array_sort(F.array_distinct(F.array_compact(F.array(*items)))).alias("items"))


def sessions(events: DataFrame, gap: str, key: str = "user_id", time: str = "ts", tie: str = "event_id") -> DataFrame:
    """``events`` with ``session``, numbered per key: a new one starts where nothing came within ``gap`` before."""
    by = Window.partitionBy(key).orderBy(time, tie)
    before = F.lag(time).over(by)
    first = before.isNull() | (F.col(time) > before + F.expr(f"INTERVAL {gap}"))
    return events.withColumn("__first", first.cast("int")).withColumn("session", F.sum("__first").over(by)).drop("__first")


def session_transactions(events: DataFrame, gap: str, item: str = "event_type", key: str = "user_id") -> DataFrame:
    """The items of each session as one transaction."""
    found = sessions(events, gap, key).where(F.col(item).isNotNull())
    named = F.concat(F.lit(f"{item}="), F.col(item).cast("string"))
    return found.groupBy(key, "session").agg(F.array_sort(F.collect_set(named)).alias("items")).select("items")


def grouped(tx: DataFrame) -> DataFrame:
    """Equal transactions counted once: ``items, n``."""
    return tx.groupBy("items").agg(F.count("*").alias("n"))


def _attr(item: Column) -> Column:
    return F.substring_index(item, "=", 1)


def item_sets(counted: DataFrame, size: int, min_support: int = 1) -> DataFrame:
    """Support of every set of ``size`` items (columns i1, i2, ... in sorted order) of ``items, n``.

    Each set is met once per transaction, whatever rules are made of it; counts combine before the shuffle.
    """
    cur = counted.select("items", "n", F.posexplode("items").alias("at", "i1"))
    for k in range(2, size + 1):
        rest = F.slice("items", F.col("at") + 2, F.greatest(F.size("items") - F.col("at") - 1, F.lit(0)))
        kept = [f"i{j}" for j in range(1, k)]
        cur = cur.select("items", "n", "at", *kept, F.posexplode(rest).alias("next", f"i{k}"))
        cur = cur.select("items", "n", (F.col("at") + F.col("next") + 1).alias("at"), *kept, f"i{k}")
    names = [f"i{j}" for j in range(1, size + 1)]
    return cur.groupBy(*names).agg(F.sum("n").alias("support")).where(F.col("support") >= min_support)


def rules(tx: DataFrame, min_support: int = 1, min_conf: float = 0.2, max_ctx: int = 1, engine: str = "counts") -> DataFrame:
    """Rules ``context => attr=value`` with contexts of up to ``max_ctx`` items: ``context_id, attr, value, support, conf,
    strong``; the value's attribute is not one of the context's.

    ``counts`` counts sets of items, smaller sets giving the contexts' totals; ``fpgrowth`` grows frequent sets from
    trees, for long transactions with a high support. Both give the same rules.
    """
    if max_ctx not in (1, 2) or engine not in ("counts", "fpgrowth"):
        raise ValueError((max_ctx, engine))
    if engine == "fpgrowth":
        return _grown(tx, min_support, min_conf, max_ctx)
    counted = save_model(grouped(tx))
    out, contexts = None, save_model(item_sets(counted, 1, min_support))
    for size in range(2, max_ctx + 2):
        sets = item_sets(counted, size, min_support)
        sets = save_model(sets) if size <= max_ctx else sets
        names = [f"i{j}" for j in range(1, size + 1)]
        heads = F.array(*[F.struct(F.concat_ws("&", *[n for n in names if n != head]).alias("context_id"), F.col(head).alias("item"), F.array(*[_attr(F.col(n)) for n in names if n != head]).alias("used")) for head in names])
        spread = sets.select("support", F.explode(heads).alias("h")).select("support", "h.*").where(~F.array_contains("used", _attr(F.col("item"))))
        totals = contexts.select(F.concat_ws("&", *names[:-1]).alias("context_id"), F.col("support").alias("ctx_cnt"))
        found = spread.join(totals, "context_id")
        out = found if out is None else out.unionByName(found)
        contexts = sets
    return _as_rules(out.select("context_id", "item", "support", (F.col("support") / F.col("ctx_cnt")).alias("conf")), min_conf)


def _as_rules(found: DataFrame, min_conf: float) -> DataFrame:
    value = F.expr("substring(item, instr(item, '=') + 1)").alias("value")
    return found.select("context_id", _attr(F.col("item")).alias("attr"), value, "support", "conf").withColumn("strong", F.col("conf") >= min_conf)


def _grown(tx: DataFrame, min_support: int, min_conf: float, max_ctx: int) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    n = tx.count()
    model = FPGrowth(itemsCol="items", minSupport=max(min_support - 0.5, 0) / max(n, 1), minConfidence=0.0).fit(tx)
    own = F.transform("antecedent", lambda x: F.substring_index(x, "=", 1))
    found = model.associationRules.where(F.size("antecedent") <= max_ctx).withColumn("item", F.col("consequent")[0])
    found = found.where(~F.array_contains(own, _attr(F.col("item"))))
    named = found.select(F.array_join(F.array_sort("antecedent"), "&").alias("context_id"), "item", F.round(F.col("support") * n).cast("long").alias("support"), F.col("confidence").alias("conf"))
    return _as_rules(named, min_conf)


def from_rules(found: DataFrame, degree: str = "ratio", include_absent: bool = False) -> DataFrame:
    """One value over another where its rule is strong and its confidence higher; the loser's rule may be weak.

    ``include_absent``: values that never occur in a context lose there too, to every strong one.
    """
    cols = ["context_id", "attr", "value", "support", "conf", "strong"]
    losers = found.select(*cols)
    if include_absent:
        domain = found.select("attr", "value").distinct()
        every = found.select("context_id", "attr").distinct().join(domain, "attr")
        absent = every.join(found.select("context_id", "attr", "value"), ["context_id", "attr", "value"], "left_anti")
        losers = losers.unionByName(absent.withColumns({"support": F.lit(0).cast("long"), "conf": F.lit(0.0), "strong": F.lit(False)}).select(*cols))
    cw, cl = F.col("w.conf"), F.col("l.conf")
    degrees = {"ratio": cw / (cw + cl), "difference": cw - cl, "confidence": cw}
    same = (F.col("w.context_id") == F.col("l.context_id")) & (F.col("w.attr") == F.col("l.attr"))
    return (
        found.where("strong")
        .alias("w")
        .join(losers.alias("l"), same & (F.col("w.support") > F.col("l.support")))
        .select(
            "w.context_id",
            "w.attr",
            F.col("w.value").alias("winner"),
            F.col("l.value").alias("loser"),
            degrees[degree].alias("degree"),
            F.col("w.support").alias("support"),
        )
    )


def volume(found: DataFrame, confidences: list[float]) -> DataFrame:
    """Classes and preferences at each confidence, from one set of rules: ``min_conf, classes, preferences``."""
    levels = F.explode(F.array(*[F.lit(float(c)) for c in confidences]))
    pairs = from_rules(found.withColumn("strong", F.lit(True)), "confidence").withColumnRenamed("degree", "conf")
    at = pairs.withColumn("min_conf", levels).where(F.col("conf") >= F.col("min_conf"))
    return at.groupBy("min_conf").agg(F.count_distinct("context_id").alias("classes"), F.count("*").alias("preferences"))


def classes(prefs: DataFrame) -> DataFrame:
    """Preferences that share a context."""
    return prefs.groupBy("context_id").agg(F.count("*").alias("n_prefs"), F.sum("degree").alias("degree_sum"))


def parse(spark: SparkSession, lines: list[str]) -> DataFrame:
    """Preferences written as ``attr=a > attr=b, degree | attr=x & attr=y``."""
    rows = []
    for line in lines:
        m = _WRITTEN.match(line)
        if not m:
            raise ValueError(f"not a preference: {line!r}")
        context = "&".join(sorted(p.strip() for p in m[5].split("&")))
        rows.append((context, m[1], m[2], m[3], float(m[4]), 1))
    return spark.createDataFrame(rows, SCHEMA)


def context_items(frame: DataFrame) -> DataFrame:
    """The single equalities of each context: ``context_id, attr, value``."""
    item = F.explode(F.split("context_id", "&")).alias("item")
    split = frame.select("context_id").distinct().select("context_id", item)
    return split.select(
        "context_id",
        F.substring_index("item", "=", 1).alias("attr"),
        F.expr("substring(item, instr(item, '=') + 1)").alias("value"),
    )


def signatures(df: DataFrame, attrs: list[str]) -> DataFrame:
    """Groups of rows that agree on the attributes preferences mention: ``sig, cnt`` and the attributes."""
    sig = F.concat_ws("|", *(F.coalesce(F.col(a).cast("string"), F.lit("")) for a in attrs))
    return df.groupBy(*attrs).agg(F.count("*").alias("cnt")).withColumn("sig", sig)


def edges(
    prefs: DataFrame, sigs: DataFrame, attrs: list[str], combine: str = "sum", use_degree: bool = True, scope: str = "context"
) -> DataFrame:
    """Weighted edges between groups per context: ``context_id, src, dst, w``.

    ``combine``: ``sum`` of the degrees that speak for the edge, their ``mean``, their ``share`` of both directions, or
    the ``net`` of both. ``scope``: preferences hold among rows that satisfy the ``context`` or in the whole ``relation``.
    """
    if combine not in ("sum", "mean", "share", "net") or scope not in ("context", "relation"):
        raise ValueError((combine, scope))
    held = av_pairs(sigs, attrs, ["sig"])
    weight = F.col("degree") if use_degree else F.lit(1.0)
    p = prefs.select("context_id", "attr", "winner", "loser", weight.alias("d"))
    win = held.select(F.col("sig").alias("src"), "attr", F.col("value").alias("winner"))
    lose = held.select(F.col("sig").alias("dst"), "attr", F.col("value").alias("loser"))
    if scope == "context":
        items = context_items(prefs)
        need = items.groupBy("context_id").agg(F.count("*").alias("need"))
        inside = items.join(held, ["attr", "value"]).groupBy("context_id", "sig").agg(F.count("*").alias("got"))
        inside = inside.join(need, "context_id").where("got = need").select("context_id", "sig")
        p = p.join(win, ["attr", "winner"]).join(inside.withColumnRenamed("sig", "src"), ["context_id", "src"], "left_semi")
        p = p.join(lose, ["attr", "loser"]).join(inside.withColumnRenamed("sig", "dst"), ["context_id", "dst"], "left_semi")
    else:
        p = p.join(win, ["attr", "winner"]).join(lose, ["attr", "loser"])
    forward = p.groupBy("context_id", "src", "dst").agg(F.sum("d").alias("f"), F.avg("d").alias("mean"))
    if combine in ("sum", "mean"):
        return forward.select("context_id", "src", "dst", F.col("f" if combine == "sum" else "mean").alias("w"))
    back = forward.select("context_id", F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("f").alias("b"))
    both = forward.join(back, ["context_id", "src", "dst"], "left").withColumn("b", F.coalesce("b", F.lit(0.0)))
    w = F.col("f") / (F.col("f") + F.col("b")) if combine == "share" else F.greatest(F.col("f") - F.col("b"), F.lit(0.0))
    return both.select("context_id", "src", "dst", w.alias("w")).where("w > 0")
