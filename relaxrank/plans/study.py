"""The experiments, with simulated subjects and planted orders in place of people and unpublished data."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relaxrank.model import Query, cat, num, where
from relaxrank.operators import baselines, clustering, metrics, ordering, preferences, ranking, relax, weights
from relaxrank.plans import engine
from relaxrank.sources import relations as rel
from relaxrank.sources.staging import save_model

THRESHOLD = 0.7
POOL = 30


#: The relation of the studies: five categorical and two numeric attributes, a price with real spread.
ATTRS = ["brand", "kind", "urgency", "segment", "ship_year"]
DESCRIBING = [*ATTRS, "quantity_band"]
MENTIONED = ["brand", "kind", "urgency"]
BINNED = {"quantity": "quantity_band"}
KEY = "offer_id"


def relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Offers with one key each; rows that agree in all parts of the key are one offer."""
    parts = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
    own = ["l_shipdate", "l_quantity", "l_extendedprice"]
    # dealt by the order's key, once for finding repeated keys and for the join
    line = rel.table(spark, sf_dir, "lineitem").select(*parts, *own).repartition("l_orderkey").dropDuplicates(parts)
    blank = [F.lit(None).cast("string").alias(c) for c in ("l_returnflag", "l_linestatus")]
    named = rel.offers(spark, sf_dir, line.select("*", *blank, F.lit(None).cast("double").alias("l_discount")))
    saved = save_model(named.select(*parts, *DESCRIBING, "price", "quantity"))
    return saved.select(F.concat_ws("-", *parts).alias(KEY), *DESCRIBING, "price", "quantity")


def buyers_queries(df: DataFrame, seed: int = 7) -> list[tuple[str, Query]]:
    """Three queries of each kind of buyer, 2.8 conditions on average, over values that occur."""
    values = {a: sorted(r[0] for r in df.select(a).distinct().collect()) for a in ("brand", "kind", "urgency")}
    lo, hi = df.agg(F.min("price"), F.max("price")).first()
    rng = np.random.default_rng(seed)
    out = []
    for i in range(15):
        parts = [cat("brand", str(rng.choice(values["brand"]))), num("price", "=", round(float(rng.uniform(lo, hi)), 1))]
        if i % 5:
            third = ("kind", "urgency")[i % 2]
            parts.append(cat(third, str(rng.choice(values[third]))))
        out.append((list(BUYERS)[i // 3], where(*parts)))
    return out


def _liking(attr: str, wanted: str) -> Column:
    """What a buyer thinks of a value that isn't the wanted one: fixed, and unrelated to the data."""
    mark = F.conv(F.substring(F.md5(F.concat(F.lit(f"{attr}|{wanted}|"), F.col(attr))), 1, 6), 16, 10).cast("double") / float(1 << 24)
    return F.when(F.col(attr) == wanted, F.lit(1.0)).otherwise(0.6 * mark)


#: What each kind of buyer cares about; none of it is a similarity of the methods.
BUYERS = {
    "thrifty": {"cheap": 0.6, "wanted": 0.4},
    "loyal": {"brand": 0.7, "near": 0.2, "wanted": 0.1},
    "bulk": {"large": 0.5, "near": 0.3, "wanted": 0.2},
    "recent": {"recent": 0.4, "near": 0.3, "wanted": 0.3},
    "mixed": {"near": 0.4, "wanted": 0.6},
}


def utility(buyer: str, q: Query, low: float, high: float) -> Column:
    """A buyer's utility of a row, from 0 to 1."""
    asked = next(c.value for c in q.conditions if c.attr == "price")
    likings = [_liking(c.attr, c.value) for c in q.conditions if not c.numeric]
    parts = {
        "cheap": 1 - (F.col("price") - low) / (high - low),
        "near": F.exp(-F.abs(F.col("price") - asked) / (0.1 * (high - low))),
        "large": F.col("quantity") / 50.0,
        "recent": (F.col("ship_year").cast("int") - 1995) / 6.0,
        "brand": likings[0],
        "wanted": sum(likings[1:], likings[0]) / len(likings),
    }
    return sum((w * parts[n] for n, w in BUYERS[buyer].items()), F.lit(0.0))


def _per_query(columns: list[Column], default) -> Column:
    """The column of a row's own query."""
    out = F.lit(default)
    for i, c in enumerate(columns):
        out = F.when(F.col("query_id") == i, c).otherwise(out)
    return out


def pool(lists: list[DataFrame], filler: DataFrame, key: str, size: int = POOL, seed: str = "fill") -> DataFrame:
    """``size`` keys: those of all lists without ties, in the order of the lists, filled with others at random."""
    some = baselines.shuffle_rank(filler, key, 2 * size, seed)
    parts = [one.select(F.col(key), F.lit(i).alias("turn")) for i, one in enumerate([*lists, some.select(key)])]
    every = parts[0]
    for one in parts[1:]:
        every = every.unionByName(one)
    first = every.groupBy(key).agg(F.min("turn").alias("turn"))
    mark = F.when(F.col("turn") == len(lists), F.md5(F.concat(F.lit(seed), F.col(key).cast("string")))).otherwise(F.lit(""))
    return first.orderBy("turn", mark, key).limit(size).select(key)


def least_marked(df: DataFrame, key: str, queries: int, size: int) -> DataFrame:
    """``query_id, key, n``: of each query the ``size`` rows whose hash of query and key is smallest, numbered from one.

    Only hashes below a bound are sorted, which leaves about eight times as many rows as wanted; where a query has too few
    below it the bound is raised, up to all rows.
    """
    rows = df.count()
    mark = F.md5(F.concat_ws("|", F.col("query_id").cast("string"), key))
    spread = df.select(key, F.explode(F.sequence(F.lit(0), F.lit(queries - 1))).alias("query_id")).withColumn("mark", mark)
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("mark", key))
    share = 8 * size / max(rows, 1)
    while True:
        low = spread if share >= 1 else spread.where(F.col("mark") < f"{int(share * (1 << 32)):08x}")
        got = save_model(low.withColumn("n", place).where(F.col("n") <= size).select("query_id", key, "n"))
        if share >= 1 or got.count() == queries * size:
            return got
        share *= 8


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``query_id, buyer, method, measure, value``: recall and precision of retrieval, half-life ranking precision, and the
    share of a buyer's ten preferred rows among the first ten; and the means over all queries (``query_id`` null).

    A pool joins ten rows each of the method, the dependency baseline and a random order, filled at random to thirty; the
    ten rows of most utility to the buyer are relevant and preferred. All three rank the method's relaxed answer. Pools,
    judgments and measures of all queries are one plan keyed by query; only the three lists are made query by query.
    """
    df = relation(spark, sf_dir)
    model = engine.learn(df, df, attrs=MENTIONED, min_conf=0.03)
    fixed = dict(baselines.dependency_weights(df, [*ATTRS, "price"]))
    low, high = df.agg(F.min("price"), F.max("price")).first()
    asked = buyers_queries(df)
    cells = save_model(df.groupBy(*DESCRIBING).agg(F.count("*").alias("cnt")))
    measured = weights.condition_idfs(df, [q for _, q in asked])
    rewritten = [relax.rewrite(df, q, THRESHOLD, DESCRIBING, measured=m, cells=cells) for (_, q), m in zip(asked, measured)]
    values = save_model(cells.unionByName(df.select("price").distinct(), allowMissingColumns=True))
    lists = []
    for i, r in enumerate(rewritten):
        answers = relax.answer(df, r)
        by_dependency = answers.withColumn("dep", baselines.dependency_similarity(r.original, fixed, r.known)).orderBy(F.desc("dep"), KEY).limit(10)
        ways = {
            "method": (engine.rank(df, r, model, KEY, 10, MENTIONED, BINNED, values), [F.desc("score"), F.desc("similarity"), F.col(KEY)]),
            "dependency": (by_dependency, [F.desc("dep"), F.col(KEY)]),
            "shuffle": (baselines.shuffle_rank(answers, KEY, 10), [F.col("mark"), F.col(KEY)]),
        }
        for m, (one, order) in ways.items():
            place = F.row_number().over(Window.orderBy(*order))  # ten rows
            lists.append(one.select(F.lit(i).alias("query_id"), F.lit(m).alias("method"), KEY, place.alias("rank")))
    ranked = save_model(reduce(DataFrame.unionByName, lists))
    some = least_marked(df, KEY, len(asked), 2 * POOL)
    every = ranked.select("query_id", KEY, F.lit(0).alias("n")).unionByName(some.select("query_id", KEY, "n")).groupBy("query_id", KEY).agg(F.min("n").alias("n"))
    pools = every.withColumn("at", F.row_number().over(Window.partitionBy("query_id").orderBy("n", KEY))).where(F.col("at") <= POOL)
    judged = df.join(F.broadcast(pools.select("query_id", KEY)), KEY).withColumn("utility", _per_query([utility(b, q, low, high) for b, q in asked], 0.0))
    best = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("utility"), KEY)) <= 10
    judged = save_model(judged.withColumn("relevant", best.cast("int")))
    marks = judged.select("query_id", KEY, "relevant", F.col("relevant").alias("preferred"))

    def dependent(steps: int | None) -> Column:
        return _per_query([baselines.dependency_predicate(r.original, fixed, r.known, THRESHOLD, steps) for r in rewritten], False)

    finds = {
        "method": _per_query([r.relaxed.column() for r in rewritten], False),
        "dependency, 1 dropped": dependent(1),
        "dependency, up to 2 dropped": dependent(2),
        "dependency": dependent(None),
        "boolean": _per_query([q.column() for _, q in asked], False),
    }
    out = []
    for m, found in finds.items():
        got = metrics.recall(judged.where(F.coalesce(found, F.lit(False))), marks, ["query_id", KEY])
        out += [got.select("query_id", F.lit(m).alias("method"), F.lit(n).alias("measure"), F.col(n).alias("value")) for n in ("recall", "precision")]
    placed = ranked.join(marks, ["query_id", KEY]).withColumn("of", F.col("query_id")).withColumn("query_id", F.concat_ws("|", "of", "method"))
    gains = metrics.half_life_of(placed.select("query_id", "rank", "relevant"), marks.groupBy("query_id").agg(F.sum("relevant").alias("n")))
    out.append(gains.select(F.substring_index("query_id", "|", 1).cast("int").alias("query_id"), F.substring_index("query_id", "|", -1).alias("method"), F.lit("ranking").alias("measure"), F.col("normalised").alias("value")))
    overlap = metrics.top_overlap(ranked, marks, KEY)
    out.append(overlap.select("query_id", "method", F.lit("top ten").alias("measure"), F.col("overlap").alias("value")))
    buyer = F.element_at(F.array(*[F.lit(b) for b, _ in asked]), F.col("query_id") + 1).alias("buyer")
    values = save_model(reduce(DataFrame.unionByName, out).select("query_id", buyer, "method", "measure", "value"))
    mean = metrics.means(values, ["method", "measure"], "value")
    return values.unionByName(mean.select(F.lit(None).cast("int").alias("query_id"), F.lit("all").alias("buyer"), "method", "measure", F.col("mean").alias("value")))


def online_time(spark: SparkSession, sf_dir: str, sizes=(1, 2, 4, 8, 16, 32), repeats: int = 3) -> DataFrame:
    """Seconds of each offline phase, and of a query online with growing numbers of representatives (the median of
    ``repeats`` after one run to warm up), with the sorted reads that the threshold algorithm needs for ten rows."""
    df, rows = relation(spark, sf_dir), []

    def timed(f):
        start = time.perf_counter()
        return f(), time.perf_counter() - start

    found, mining = timed(lambda: save_model(preferences.from_rules(preferences.rules(preferences.transactions(df, MENTIONED), min_conf=0.03))))
    sigs = preferences.signatures(df, MENTIONED)
    orders, ordering_s = timed(lambda: save_model(ordering.greedy(preferences.edges(found, sigs, MENTIONED), sigs)))
    (ids, d), distances = timed(lambda: clustering.matrix(clustering.vectors(orders)))
    for phase, seconds in (("mining", mining), ("orders", ordering_s), ("distances", distances)):
        rows.append((phase, 0, seconds, None, len(ids)))
    q = buyers_queries(df)[1][1]
    r = relax.rewrite(df, q, THRESHOLD, DESCRIBING)
    answers = save_model(relax.answer(df, r))
    vector = save_model(ranking.query_vector(df, r, BINNED))
    sims = save_model(ranking.context_similarity(vector, found))
    for l in [x for x in sizes if x <= len(ids)] + [len(ids)]:
        centres, picking = timed(lambda: clustering.star_greedy(d, l, "balanced"))
        of = clustering.assign(d, centres)
        groups = spark.createDataFrame([(ids[i], ids[c]) for i, c in enumerate(of)], "context_id string, rep_id string")
        reps = save_model(ranking.group_similarity(sims, groups))
        kept = save_model(orders.join(F.broadcast(reps.select(F.col("rep_id").alias("context_id"))), "context_id", "left_semi"))
        ask = lambda: ranking.topk_scan(answers, ranking.group_scores(kept, reps), MENTIONED, KEY, 10).collect()  # noqa: B023, E731
        ask()
        online = sorted(timed(ask)[1] for _ in range(repeats))[repeats // 2]
        _, reads = ranking.topk_threshold_rows(answers, kept, reps, MENTIONED, KEY, 10)
        rows += [("clustering", l, picking, None, len(ids)), ("online", l, online, reads["sorted"], reads["list_rows"])]
    return spark.createDataFrame(rows, "phase string, representatives int, seconds double, sorted_reads long, list_rows long")


def ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the parts of the method change, over the fifteen queries: ``part, answers, without, kept``, where ``kept`` is the
    share of the answers that the method gives without the part too.

    Weights by query against equal ones, numeric similarity by the spread of values against relative differences.
    """
    df = relation(spark, sf_dir)
    fixed = dict(baselines.dependency_weights(df, [*ATTRS, "price"]))
    counts = {"weights": [], "numeric": []}
    for _, q in buyers_queries(df):
        r = relax.rewrite(df, q, THRESHOLD, DESCRIBING)
        equal = baselines.uniform_relax(df, q, THRESHOLD, DESCRIBING)
        has = F.coalesce(r.relaxed.column(), F.lit(False))
        relative = baselines.dependency_predicate(q, {c.attr: w for c, w in zip(q.conditions, r.weights)} or fixed, r.known, THRESHOLD, None)
        for part, other in (("weights", equal.relaxed.column()), ("numeric", relative)):
            other = F.coalesce(other, F.lit(False))
            counts[part].append(df.agg(F.count_if(has).alias("a"), F.count_if(other).alias("b"), F.count_if(has & other).alias("c")))
    rows = [reduce(DataFrame.unionByName, ones).agg(F.lit(p).alias("part"), F.sum("a").alias("answers"), F.sum("b").alias("without"), F.try_divide(F.sum("c"), F.sum("a")).alias("kept")) for p, ones in counts.items()]
    return reduce(DataFrame.unionByName, rows)


def cluster_noise(spark: SparkSession, algorithms: dict, n: int = 300, m: int = 600, noises=(2, 4, 8, 16, 32, 64, 128), seeds=(1,), uneven: bool = False) -> DataFrame:
    """Cost ratio and recovery of each algorithm over cluster counts and noise, for several seeds; ``uneven`` clusters have
    sizes that fall like 1, 1/2, 1/3, ..."""
    rows = []
    for l, seed in ((l, seed) for l in (8, 16) for seed in seeds):
        for noise in noises:
            orders = save_model(clustering.planted(spark, n, m, l, noise, seed, uneven))
            base = clustering.planted_cost(orders, n, l, seed)
            ids, d = clustering.matrix(orders.select("order_id", "pos"))
            of = dict(orders.select("order_id", "cluster").collect())
            truth = np.array([of[i] for i in ids])
            for name, pick in algorithms.items():
                centres = pick(d, l)
                recovered = clustering.rand_index(clustering.assign(d, centres), truth)
                rows.append((l, noise, seed, name, clustering.cost(d, centres) / base, recovered))
    return spark.createDataFrame(rows, "l int, noise int, seed int, algorithm string, ratio double, recovered double")


def order_accuracy(spark: SparkSession, sf_dir: str, n: int = 50, trials: int = 20, wrong: float = 0.2, seed: int = 3) -> DataFrame:
    """Accuracy of orders from preferences with and without degrees, averaged over hidden orders.

    The first ``n`` parts (fewer where there are not as many) of the first brands, as few brands as ``preferences``
    statements about pairs of them need. Each trial takes the parts of one size: what was sold of them gives every brand
    its hidden share; a statement prefers the more frequent one with the degree that mining gives it. For a part ``wrong`` of the pairs the opposite is stated too, with what is left of the degree. The right
    order is by hidden share; rows of one value follow one another by key in all orders.
    """
    sold = rel.sales(spark, sf_dir).where((F.col("size") <= trials) & F.col("brand").isNotNull())
    lines = {(r["size"], r["brand"]): r["n"] for r in sold.groupBy("size", "brand").agg(F.count("*").alias("n")).collect()}
    first = F.row_number().over(Window.partitionBy("brand").orderBy("p_partkey"))
    parts = rel.catalog(spark, sf_dir).where("brand IS NOT NULL").select("brand", "p_partkey", first.alias("i")).where(F.col("i") <= n)
    held = sorted((r["p_partkey"], r["brand"]) for r in parts.collect())
    brands, rows = sorted({b for _, b in held}), []
    for p in range(10, 101, 10):
        v = next(k for k in range(2, n) if k * (k - 1) / 2 * (1 + wrong) >= p)
        taken = [b for _, b in held if b in brands[:v]][:n]
        present = sorted(set(taken))
        v = len(present)
        keys = [np.flatnonzero(np.array(taken) == b) for b in present]
        counts = np.array([len(k) for k in keys])
        got = {True: 0.0, False: 0.0}
        for trial in range(trials):
            rng = np.random.default_rng([seed, p, trial])
            share = np.array([lines.get((trial + 1, b), 0) for b in present], dtype=float)
            pairs = [(i, j) for i in range(v) for j in range(v) if share[i] > share[j]]
            stated = []
            for k in rng.permutation(len(pairs)):
                a, b = pairs[k]
                degree = share[a] / (share[a] + share[b])
                stated.append((a, b, degree))
                if rng.random() < wrong:
                    stated.append((b, a, 1 - degree))
            with_degree, blind = np.zeros((v, v)), np.zeros((v, v))
            for a, b, degree in stated[:p]:
                with_degree[a, b] += degree
                blind[a, b] += 1.0
            truth = np.concatenate([keys[g] for g in np.argsort(-share, kind="stable")])
            for use, w in ((True, with_degree), (False, blind)):
                order = np.concatenate([keys[g] for g in ordering.greedy_turns(w, counts)])
                got[use] += float((order == truth).mean()) / trials
        rows.append((p, got[True], got[False]))
    return spark.createDataFrame(rows, "preferences int, degree_aware double, degree_blind double")
