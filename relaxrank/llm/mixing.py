"""Mixing sources to target weights by entropy balancing, with DataFrame functions only.

Among all non-negative rates r, the ones nearest to 1 in token-weighted relative entropy
``sum size * (r log r - r + 1)`` that give every source its target token count are exponentially tilted:
``r = exp(sum of the multipliers of the document's groups)``. The multipliers maximise the convex dual, whose gradient
is (tokens under the tilt - target) and whose curvature is the tokens under the tilt. Sums over documents enter the
dual only through the token totals of the cells (distinct combinations of groups), which one distributed aggregation
gives; Newton steps then run over the cell table, one family of constraints after another until all hold.

Rates become whole copies. In each source the ``head`` largest documents are rounded in falling order of size, each up
or down so that the running error stays smallest; the rest follow in the same order by systematic rounding, whose
error stays within one document of their size. A document is taken at most ``max_rate`` times.

Defined results: null text has size 0 and is taken 0 words; null is a source of its own, sorted last; an empty table
gives an empty result; repeated rows are documents of their own and ties are broken by id, then by text hash (fully
equal rows may swap places, which changes no column).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from relaxrank.llm.common import WORD, fresh, staged

CYCLE = (5, 2, 1)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def cyclic_weights(sources: DataFrame, cycle: tuple[int, ...] = CYCLE) -> DataFrame:
    """``weight`` for each row of ``sources`` (one row per source), going round ``cycle`` in code point order."""
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    return sources.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in cycle]), (place % len(cycle)) + 1))


def capped_targets(sources: DataFrame, max_rate: float = 3.0) -> DataFrame:
    """Targets that share all words by ``weight``; a source stops at ``max_rate`` times its words and the excess goes to
    the others by weight. ``sources``: source, source_size, weight. The stopping level is found from running sums in the
    order in which sources reach their limits."""
    limit, total = F.col("source_size") * F.lit(max_rate), F.sum("source_size").over(Window.partitionBy())
    cur = sources.withColumns({"limit": limit.cast("double"), "reach": limit / F.col("weight"), "total": total.cast("double")})
    before = Window.orderBy("reach", F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    full, light = F.coalesce(F.sum("limit").over(before), F.lit(0.0)), F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    every = F.sum("weight").over(Window.partitionBy())
    level = F.try_divide(F.col("total") - full, every - light)  # if all that reach their limit earlier are stopped there
    cur = cur.withColumn("level", level)
    nth = F.row_number().over(Window.orderBy("reach", F.col("source").asc_nulls_last()))
    cur = cur.withColumn("nth", F.when(F.col("level") <= F.col("reach"), nth))  # the first that doesn't reach its limit
    found = F.min_by("level", "nth").over(Window.partitionBy())
    return cur.withColumn("target", F.least(F.col("limit"), F.coalesce(F.col("weight") * found, F.col("limit")))).drop("limit", "reach", "total", "level", "nth")


def _newton(words: Column, target: Column, start: Column, steps: int = 60) -> Column:
    """The multiplier at which ``words * exp(m)`` meets ``target``: Newton steps on the dual, kept within one unit
    where the curvature is small."""
    step = lambda m, _: m - F.greatest(F.lit(-1.0), F.least(F.lit(1.0), F.lit(1.0) - target / (words * F.exp(m))))
    return F.when((words <= 0) | (target <= 0), F.lit(None)).otherwise(F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, step))


def balance(cells: DataFrame, families: dict[str, DataFrame], words: str = "words", rounds: int = 25, accuracy: float = 1e-9) -> DataFrame:
    """Rates for ``cells`` (one row per combination of group columns, with its words) that meet every family's targets.

    ``families``: group column -> DataFrame (that column, target). One family converges in one round; with several the
    families take turns until the largest relative miss is under ``accuracy``.
    """
    cur = cells.withColumn("rate", F.lit(1.0))
    for _ in range(1 if len(families) == 1 else rounds):
        for column, targets in families.items():
            tokens = cur.groupBy(column).agg(F.sum(F.col(words) * F.col("rate")).alias("__now"))
            tilt = tokens.join(targets.select(F.col(column).alias("__g"), "target"), F.col(column).eqNullSafe(F.col("__g"))).select(
                F.col(column).alias("__k"), F.exp(_newton(F.col("__now").cast("double"), F.col("target").cast("double"), F.lit(0.0))).alias("__tilt"))
            cur = cur.join(tilt, F.col(column).eqNullSafe(F.col("__k")), "left").withColumn("rate", F.coalesce(F.col("rate") * F.col("__tilt"), F.lit(0.0))).drop("__k", "__tilt")
        if len(families) == 1:
            break
        cur = staged(cur)
        misses = [cur.groupBy(c).agg(F.sum(F.col(words) * F.col("rate")).alias("now")).join(t.select(F.col(c).alias("__g"), "target"), F.col(c).eqNullSafe(F.col("__g"))).agg(F.max(F.abs(F.col("now") - F.col("target")) / F.greatest(F.col("target"), F.lit(1.0)))).first()[0] or 0.0 for c, t in families.items()]
        if max(misses) < accuracy:
            break
    return cur


def mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", max_rate: int = 3, weights: DataFrame | None = None, head: int = 256) -> DataFrame:
    """doc_id, size, source_size, target, rate, copies and taken (words taken, copies counted).

    ``weights``: source, weight; by default the cycle 5, 2, 1 in code point order of the sources.
    """
    rows = staged(docs.select(
        F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"),
        F.md5(F.concat_ws("|", F.lit("mix"), F.coalesce(F.col(doc_id).cast("string"), F.lit("")))).alias("tie"), F.xxhash64(F.col(text)).alias("tie2")))
    totals = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    shares = cyclic_weights(totals) if weights is None else totals.join(weights.select(F.col("source").alias("__s"), "weight"), F.col("source").eqNullSafe(F.col("__s"))).drop("__s")
    targets = staged(capped_targets(shares, float(max_rate)))
    cells = targets.select("source", F.col("source_size").alias("words"))
    rates = balance(cells, {"source": targets.select("source", "target")}).select(F.col("source").alias("__r"), F.least(F.lit(float(max_rate)), F.round("rate", 9)).alias("rate"))
    full = staged(targets.join(rates, F.col("source").eqNullSafe(F.col("__r"))).select(F.col("source").alias("__t"), "source_size", "target", "rate"))
    cur = rows.join(full, F.col("source").eqNullSafe(F.col("__t"))).drop("__t").withColumn("group", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
    return _rounded(cur, max_rate, head)


def _rounded(cur: DataFrame, max_rate: int, head: int, parts: int = 48) -> DataFrame:
    order = [F.col("tie"), F.col("doc_id"), F.col("tie2")]
    # place of each document in its source by falling size: counts of larger size classes, then the rank inside
    level = (F.lit(parts - 1) - F.least(F.lit(parts - 1), F.floor(F.log2(F.col("size") + 1.0) * 2.0))).cast("int")
    shard = F.substring("tie", 1, 1)
    cur = cur.withColumns({"level": level, "shard": shard})
    counts = cur.groupBy("group", "level", "shard").count()
    before = Window.partitionBy("group").orderBy("level", "shard").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("group", "level", "shard", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("group", "level", "shard").orderBy(F.col("size").desc(), *order)
    cur = cur.withColumn("nth", F.row_number().over(inside)).join(offsets, ["group", "level", "shard"]).withColumn("nth", (F.col("nth") + F.col("offset")).cast("double"))
    low = F.floor("rate").cast("int")
    rest = F.col("rate") - low
    cur = cur.withColumn("even", F.least(F.lit(max_rate), low + (F.floor(F.col("nth") * rest + 0.5) > F.floor((F.col("nth") - 1) * rest + 0.5)).cast("int")))
    # the largest documents of each source, whose rounding weighs most, in one bounded array
    top = cur.where(F.col("nth") <= head).groupBy("group").agg(F.first("rate").alias("rate"), F.sort_array(F.collect_list(F.struct("nth", "size"))).alias("top"))
    floor = F.floor("rate").cast("int")
    zero = F.struct(F.lit(0.0).alias("error"), F.array().cast("array<int>").alias("copies"))

    def place(acc: Column, doc: Column) -> Column:
        down = acc["error"] + (floor - F.col("rate")) * doc["size"]
        up = down + doc["size"]
        more = (F.abs(up) < F.abs(down)) & (floor < max_rate)
        return F.struct(F.when(more, up).otherwise(down).alias("error"), F.concat(acc["copies"], F.array(F.when(more, floor + 1).otherwise(floor))).alias("copies"))

    fixed = top.select("group", F.aggregate("top", zero, place)["copies"].alias("head_copies"))
    out = cur.join(fixed, "group", "left").withColumn("copies", F.coalesce(F.try_element_at("head_copies", F.when(F.col("nth") <= head, F.col("nth").cast("int")).otherwise(F.lit(head + 1))), F.col("even")))
    return out.select("doc_id", "source", "size", "source_size", "target", "rate", "copies", (F.col("copies") * F.col("size")).cast("long").alias("taken"), "tie2")


def take_mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", max_rate: int = 3, weights: DataFrame | None = None) -> DataFrame:
    """``docs`` with each document repeated as often as the mix takes it (0 to ``max_rate`` times). All columns stay.

    Rows that agree in id, source and text hash are one group, whose copies are dealt as evenly as whole copies go: row i
    of n takes what comes between i / n and (i + 1) / n of them, so none is lost and none is added.
    """
    plan = mix(docs, doc_id=doc_id, text=text, source=source, max_rate=max_rate, weights=weights)
    d, s, h, every, rows, nth, part, copy = (fresh(docs, n) for n in ("mix_id", "mix_source", "mix_hash", "mix_all", "mix_rows", "mix_nth", "mix_part", "mix_copy"))
    groups = plan.groupBy(F.col("doc_id").alias(d), F.col("source").alias(s), F.col("tie2").alias(h)).agg(F.sum("copies").alias(every), F.count("*").alias(rows))
    groups = staged(groups.where(F.col(every) > 0))
    same = F.col(f"`{doc_id}`").eqNullSafe(F.col(d)) & F.col(f"`{source}`").eqNullSafe(F.col(s)) & F.xxhash64(F.col(f"`{text}`")).eqNullSafe(F.col(h))
    names = [F.col(f"`{c}`") for c in docs.columns]
    out = docs.join(groups.where(F.col(rows) == 1), same).withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(every).cast("int")))).select(*names)
    several = groups.where(F.col(rows) > 1)
    if not several.limit(1).count():
        return out
    # rows are numbered as they are written: in each part of the table, then on from the parts before
    held = staged(docs.join(several, same).withColumn(nth, F.monotonically_increasing_id())).withColumn(part, F.shiftright(nth, 33))
    key = [d, s, h]
    before = Window.partitionBy(*key).orderBy(part).rowsBetween(Window.unboundedPreceding, -1)
    offsets = held.groupBy(*key, part).count().withColumn("before", F.coalesce(F.sum("count").over(before), F.lit(0)))
    offsets = offsets.select(*[F.col(k).alias(f"{k}_") for k in key], F.col(part).alias(f"{part}_"), F.col("before").alias(copy))
    meet = F.col(part) == F.col(f"{part}_")
    for k in key:
        meet &= F.col(k).eqNullSafe(F.col(f"{k}_"))
    inside = F.row_number().over(Window.partitionBy(*key, part).orderBy(nth)) - 1
    numbered = held.withColumn(nth, inside).join(offsets, meet).withColumn(nth, F.col(nth) + F.col(copy))
    share = F.floor((F.col(nth) + 1) * F.col(every) / F.col(rows)) - F.floor(F.col(nth) * F.col(every) / F.col(rows))
    dealt = numbered.withColumn(copy, share.cast("int")).where(F.col(copy) > 0)
    return out.unionByName(dealt.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(copy)))).select(*names))
