"""The chain from mined preferences over edges, orders and clusters to ranked rows, each step with SQL of its own.

Orders and clusters are checked on the groups of two attributes, whose greedy order SQL can follow row by row.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.model import Condition, cat, num, where
from relaxrank.operators import baselines, clustering, metrics, ordering, preferences, ranking, relax, similarity, stats, weights
from relaxrank.plans import catalogue, engine
from relaxrank.plans.catalogue import BANDS, CATALOG, EMPTY, MOTIVATING, OTHERS, T, VSIM_BRAND, _bags, _OFFERS, _SIMILARITY, _vsim, _WITHIN
from relaxrank.registry import register
from relaxrank.sources import relations as rel
from relaxrank.sources.staging import save_model

SMALL = ["kind", "size_band"]
KIND_OTHERS = ["brand", "trait", "noun", "size_band", "price_band"]
#: A query whose values the contexts over two attributes speak of.
ASKED = where(cat("kind", "PROMO"), num("size", "between", (10, 20)))
CENTRES = 4


def _prefs_sql(attrs: list[str]) -> str:
    items = ", ".join(f"{{'a': '{a}', 'v': {a}}}" for a in attrs)
    return CATALOG + f""", line AS (SELECT row_number() OVER () AS r, c.* FROM lineitem JOIN catalog c ON l_partkey = p_partkey),
  item AS (SELECT r, i.a AS attr, i.v AS value FROM (SELECT r, unnest([{items}]) AS i FROM line)),
  ctx AS (SELECT attr, value, count(*) AS n FROM item GROUP BY ALL),
  found AS (SELECT x.attr || '=' || x.value AS context_id, y.attr AS attr, y.value AS value, count(*) AS support, count(*) / max(n) AS conf
            FROM item x JOIN item y ON x.r = y.r AND x.attr <> y.attr JOIN ctx ON ctx.attr = x.attr AND ctx.value = x.value GROUP BY ALL),
  pref AS (SELECT w.context_id, w.attr, w.value AS winner, l.value AS loser, w.conf / (w.conf + l.conf) AS degree
           FROM found w JOIN found l ON w.context_id = l.context_id AND w.attr = l.attr AND w.support > l.support WHERE w.conf >= 0.1),
  sigs AS (SELECT {', '.join(attrs)}, concat_ws('|', {', '.join(attrs)}) AS sig, count(*) AS cnt FROM catalog GROUP BY ALL),
  held AS (SELECT sig, i.a AS attr, i.v AS value FROM (SELECT sig, unnest([{items}]) AS i FROM sigs)),
  inside AS (SELECT attr || '=' || value AS context_id, sig FROM held)"""


def _edge_sql(attrs: list[str], degree: str = "degree", w: str = "f") -> str:
    return _prefs_sql(attrs) + f""",
  fwd AS (SELECT p.context_id, s.sig AS src, t.sig AS dst, sum({degree}) AS f, avg({degree}) AS mean
          FROM pref p JOIN held s ON s.attr = p.attr AND s.value = p.winner JOIN held t ON t.attr = p.attr AND t.value = p.loser
          JOIN inside a ON a.context_id = p.context_id AND a.sig = s.sig JOIN inside b ON b.context_id = p.context_id AND b.sig = t.sig GROUP BY ALL),
  edge AS MATERIALIZED (SELECT x.context_id, x.src, x.dst, {w} AS w FROM (
           SELECT f1.context_id, f1.src, f1.dst, f1.f, f1.mean, coalesce(f2.f, 0) AS b
           FROM fwd f1 LEFT JOIN fwd f2 ON f1.context_id = f2.context_id AND f1.src = f2.dst AND f1.dst = f2.src) x WHERE {w} > 0)"""


_SUMMARY = " SELECT context_id, count(*) AS n_edges, round(sum(w), 4) AS weight FROM edge GROUP BY 1"


def _mined(spark, d, attrs, min_conf: float = 0.1) -> DataFrame:
    tx = preferences.transactions(rel.sales(spark, d), attrs)
    return preferences.from_rules(preferences.rules(tx, min_conf=min_conf))


def _edges(spark, d, attrs, **options):
    sigs = preferences.signatures(rel.catalog(spark, d), attrs)
    return preferences.edges(_mined(spark, d, attrs), sigs, attrs, **options), sigs


def _edge_query(**options):
    def query(spark, d) -> DataFrame:
        edge, _ = _edges(spark, d, engine.MENTIONED, **options)
        return edge.groupBy("context_id").agg(F.count("*").alias("n_edges"), F.round(F.sum("w"), 4).alias("weight"))

    return query


for _name, _options, _sql in (
    ("effective_edges_sum", {}, _edge_sql(engine.MENTIONED)),
    ("effective_edges_share", {"combine": "share"}, _edge_sql(engine.MENTIONED, w="f / (f + b)")),
    ("effective_edges_net", {"combine": "net"}, _edge_sql(engine.MENTIONED, w="greatest(f - b, 0)")),
    ("effective_edges_mean", {"combine": "mean"}, _edge_sql(engine.MENTIONED, w="mean")),
    ("edges_degree_blind", {"use_degree": False}, _edge_sql(engine.MENTIONED, degree="1.0")),
):
    register(_name, _sql + _SUMMARY)(_edge_query(**_options))


# --- preferences ---


@register("transactions_offers", _OFFERS + " SELECT items, count(*) AS cnt FROM (SELECT string_agg(attr || '=' || value, '&' ORDER BY attr || '=' || value) AS items FROM item GROUP BY r) GROUP BY 1")
def transactions_offers(spark, d) -> DataFrame:
    tx = preferences.transactions(rel.offers(spark, d), rel.OFFER_ITEMS)
    return preferences.grouped(tx).select(F.array_join("items", "&").alias("items"), F.col("n").alias("cnt"))


_TWO = _OFFERS.split("rules AS")[0] + """ it AS (SELECT r, attr, attr || '=' || value AS i FROM item),
  two AS (SELECT a.i AS i1, b.i AS i2, count(*) AS n FROM it a JOIN it b ON a.r = b.r AND a.i < b.i GROUP BY ALL),
  one AS (SELECT i, count(*) AS n FROM it GROUP BY 1),
  three AS (SELECT a.i AS i1, b.i AS i2, c.i AS i3, count(*) AS n FROM it a JOIN it b ON a.r = b.r AND a.i < b.i JOIN it c ON a.r = c.r AND b.i < c.i GROUP BY ALL HAVING count(*) >= 10),
  r2 AS (SELECT i1 || '&' || i2 AS context_id, i3 AS head, n FROM three UNION ALL SELECT i1 || '&' || i3, i2, n FROM three UNION ALL SELECT i2 || '&' || i3, i1, n FROM three),
  r1 AS (SELECT i1 AS context_id, i2 AS head, n FROM two WHERE n >= 10 UNION ALL SELECT i2, i1, n FROM two WHERE n >= 10),
  al AS (SELECT r2.*, r2.n / two.n AS conf FROM r2 JOIN two ON r2.context_id = two.i1 || '&' || two.i2 UNION ALL SELECT r1.*, r1.n / one.n FROM r1 JOIN one ON r1.context_id = one.i)
  SELECT context_id, split_part(head, '=', 1) AS attr, split_part(head, '=', 2) AS value, n AS support, round(conf, 6) AS conf FROM al WHERE conf >= 0.2"""


@register("rules_two_conjunct", _TWO)
def rules_two_conjunct(spark, d) -> DataFrame:
    """Rules with contexts of one and two items over all nine attributes."""
    tx = preferences.transactions(rel.offers(spark, d), rel.OFFER_ITEMS)
    found = preferences.rules(tx, min_support=10, max_ctx=2).where("strong")
    return found.select("context_id", "attr", "value", "support", F.round("conf", 6).alias("conf"))


@register(
    "rules_fpgrowth_equal",
    _prefs_sql(engine.MENTIONED) + " SELECT context_id, attr, value, support, round(conf, 6) AS conf, conf >= 0.2 AS strong FROM found",
)
def rules_fpgrowth_equal(spark, d) -> DataFrame:
    """The rules that growing frequent sets gives."""
    tx = preferences.transactions(rel.sales(spark, d), engine.MENTIONED)
    return preferences.rules(tx, engine="fpgrowth").withColumn("conf", F.round("conf", 6))


@register(
    "rules_of_sessions",
    """WITH e AS (SELECT user_id, event_id, event_type, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events),
  s AS (SELECT *, sum(CASE WHEN p IS NULL OR ts > p + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM e),
  i AS (SELECT DISTINCT user_id, n, 'event_type=' || event_type AS item FROM s WHERE event_type IS NOT NULL)
  SELECT item, count(*) AS sessions FROM i GROUP BY 1""",
)
def rules_of_sessions(spark, d) -> DataFrame:
    """In how many sessions each item occurs: the single sets of a log's transactions."""
    tx = preferences.session_transactions(rel.event_log(spark, d), "6 hours")
    return preferences.item_sets(preferences.grouped(tx), 1).select(F.col("i1").alias("item"), F.col("support").alias("sessions"))


@register(
    "preferences_include_absent",
    _prefs_sql(["brand", "price_band"]) + """, dom AS (SELECT DISTINCT attr, value FROM found),
  lose AS (SELECT c.context_id, d.attr, d.value, coalesce(f.support, 0) AS support, coalesce(f.conf, 0) AS conf
           FROM (SELECT DISTINCT context_id, attr FROM found) c JOIN dom d ON c.attr = d.attr LEFT JOIN found f ON f.context_id = c.context_id AND f.attr = d.attr AND f.value = d.value)
  SELECT w.context_id, w.attr, w.value AS winner, l.value AS loser, round(w.conf / (w.conf + l.conf), 6) AS degree, w.support
  FROM found w JOIN lose l ON w.context_id = l.context_id AND w.attr = l.attr AND w.support > l.support WHERE w.conf >= 0.05""",
)
def preferences_include_absent(spark, d) -> DataFrame:
    """Preferences where values that never occur in a context lose there too."""
    tx = preferences.transactions(rel.sales(spark, d), ["brand", "price_band"])
    found = preferences.from_rules(preferences.rules(tx, min_conf=0.05), include_absent=True)
    return found.withColumn("degree", F.round("degree", 6))


@register(
    "preference_volume",
    _OFFERS.replace("WHERE w.conf >= 0.2", "") + """ SELECT t.c::DOUBLE AS min_conf, count(DISTINCT w.context_id) AS classes, count(*) AS preferences
  FROM (VALUES (0.02), (0.1), (0.2), (0.4)) t(c) JOIN rules w ON w.conf >= t.c JOIN rules l ON w.context_id = l.context_id AND w.attr = l.attr AND w.support > l.support GROUP BY 1""",
)
def preference_volume(spark, d) -> DataFrame:
    """How the number of classes and preferences falls with the confidence asked for."""
    tx = preferences.transactions(rel.offers(spark, d), rel.OFFER_ITEMS)
    return preferences.volume(preferences.rules(tx), [0.02, 0.1, 0.2, 0.4])


@register(
    "preference_graph",
    "WITH RECURSIVE " + (_edge_sql(SMALL) + """, reach AS (SELECT context_id, src, dst FROM edge UNION SELECT r.context_id, r.src, e.dst FROM reach r JOIN edge e ON r.context_id = e.context_id AND r.dst = e.src)
  SELECT e.context_id, (SELECT count(DISTINCT n) FROM (SELECT src AS n, context_id FROM edge UNION SELECT dst, context_id FROM edge) q WHERE q.context_id = e.context_id) AS nodes,
         count(*) AS edges, NOT EXISTS (SELECT 1 FROM reach r WHERE r.context_id = e.context_id AND r.src = r.dst) AS acyclic FROM edge e GROUP BY 1""").removeprefix("WITH "),
)
def preference_graph(spark, d) -> DataFrame:
    """Size of each context's graph, and whether its preferences contradict one another round a cycle."""
    return ordering.graph(_edges(spark, d, SMALL)[0])


# --- orders ---

_ORDER = "WITH RECURSIVE " + (_edge_sql(SMALL) + """,
  pot AS (SELECT c.context_id, s.sig, s.cnt, coalesce((SELECT sum(e.w * t.cnt) FROM edge e JOIN sigs t ON t.sig = e.dst WHERE e.context_id = c.context_id AND e.src = s.sig), 0) AS p
          FROM (SELECT DISTINCT context_id FROM edge) c, sigs s),
  walk AS (SELECT context_id, sig, cnt, p, 1 AS turn FROM pot UNION ALL
           SELECT x.context_id, x.sig, x.cnt, x.p - coalesce(e.w * x.pick_cnt, 0), x.turn + 1
           FROM (SELECT *, first_value(sig) OVER o AS pick, first_value(cnt) OVER o AS pick_cnt FROM walk WINDOW o AS (PARTITION BY context_id ORDER BY round(p, 9) DESC, sig)) x
           LEFT JOIN edge e ON e.context_id = x.context_id AND e.src = x.sig AND e.dst = x.pick WHERE x.sig <> x.pick),
  taken AS (SELECT context_id, turn, sig, cnt FROM walk QUALIFY row_number() OVER (PARTITION BY context_id, turn ORDER BY round(p, 9) DESC, sig) = 1),
  ord AS MATERIALIZED (SELECT *, 1 + coalesce(sum(cnt) OVER (PARTITION BY context_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS first_pos,
          sum(cnt) OVER (PARTITION BY context_id) AS total FROM taken)""").removeprefix("WITH ")

_DIST = _ORDER + """, dist AS MATERIALIZED (SELECT x.context_id AS a, y.context_id AS b, round(sqrt(sum(x.cnt * pow(x.first_pos - y.first_pos, 2))), 6) AS d
          FROM ord x JOIN ord y ON x.sig = y.sig GROUP BY ALL)"""


def _order(spark, d) -> tuple[DataFrame, DataFrame]:
    edge, sigs = _edges(spark, d, SMALL)
    edge = save_model(edge)
    return save_model(ordering.greedy(edge, sigs)), edge


@register("order_scores", _ORDER + " SELECT context_id, sig, turn, first_pos::BIGINT AS first_pos, (total - first_pos + 1)::BIGINT AS score FROM ord")
def order_scores(spark, d) -> DataFrame:
    """The greedy order of every context: turn, first position and score of each group."""
    return _order(spark, d)[0].select("context_id", "sig", "turn", "first_pos", "score")


@register(
    "order_positions",
    _ORDER + """, row AS (SELECT p_partkey, kind || '|' || size_band AS sig, row_number() OVER (PARTITION BY kind, size_band ORDER BY p_partkey) - 1 AS off FROM catalog)
  SELECT context_id, p_partkey AS key, (first_pos + off)::BIGINT AS pos, (total - first_pos - off + 1)::BIGINT AS score FROM ord JOIN row USING (sig)""",
)
def order_positions(spark, d) -> DataFrame:
    """A position of its own for every row in every order."""
    return ordering.positions(_order(spark, d)[0], rel.catalog(spark, d), SMALL, "p_partkey")


@register(
    "order_positions_bucket",
    _ORDER + """, row AS (SELECT p_partkey, kind || '|' || size_band AS sig FROM catalog)
  SELECT context_id, p_partkey AS key, first_pos + (cnt - 1) / 2 AS pos, total - (first_pos + (cnt - 1) / 2) + 1 AS score FROM ord JOIN row USING (sig)""",
)
def order_positions_bucket(spark, d) -> DataFrame:
    """Rows that no preference tells apart share the mean of their positions."""
    return ordering.positions(_order(spark, d)[0], rel.catalog(spark, d), SMALL, "p_partkey", "bucket")


_AGREED = """, agreed AS (SELECT e.context_id, sum(CASE WHEN a.turn < b.turn THEN w * a.cnt * b.cnt ELSE 0 END) AS agree, sum(w * a.cnt * b.cnt) AS total
  FROM edge e JOIN ord a ON a.context_id = e.context_id AND a.sig = src JOIN ord b ON b.context_id = e.context_id AND b.sig = dst GROUP BY 1)"""


@register("agreement_of_order", _ORDER + _AGREED + " SELECT context_id, round(agree, 3) AS agree, round(total, 3) AS total FROM agreed")
def agreement_of_order(spark, d) -> DataFrame:
    order, edge = _order(spark, d)
    return ordering.agreement(order, edge).select("context_id", F.round("agree", 3).alias("agree"), F.round("total", 3).alias("total"))


@register("greedy_vs_exact", "SELECT count(*) AS contexts, 0::BIGINT AS greedy_ahead FROM (SELECT DISTINCT p_type FROM part)")
def greedy_vs_exact(spark, d) -> DataFrame:
    """Contexts of kinds, whose five groups have an order of greatest agreement: the greedy one is never above it."""
    edge, sigs = _edges(spark, d, SMALL)
    edge = save_model(edge.where(F.col("context_id").startswith("kind=")))
    used = edge.select(F.explode(F.array("src", "dst")).alias("sig")).distinct()
    best = ordering.agreement(ordering.greedy(edge, sigs, exact=True), edge).select("context_id", F.col("agree").alias("best"))
    both = ordering.agreement(ordering.greedy(edge, sigs.join(used, "sig", "left_semi")), edge).join(best, "context_id")
    return both.agg(F.count("*").alias("contexts"), F.count_if(F.col("agree") > F.col("best") + 1e-6).alias("greedy_ahead"))


# --- clusters ---


def _vectors(spark, d) -> DataFrame:
    return save_model(clustering.vectors(_order(spark, d)[0]))


@register("order_distances", _DIST + " SELECT a, b, d FROM dist WHERE a < b")
def order_distances(spark, d) -> DataFrame:
    return clustering.distance_blocks(_vectors(spark, d), values=200).withColumn("d", F.round("d", 6))


_LISTS = _DIST + """, lists AS (SELECT a, b, d, row_number() OVER o AS rank, sum(d) OVER (o ROWS UNBOUNDED PRECEDING) AS cost FROM dist WHERE a <> b WINDOW o AS (PARTITION BY a ORDER BY d, b))"""


@register("neighbour_lists", _LISTS + " SELECT a, b, d, rank::INT AS rank FROM lists")
def neighbour_lists(spark, d) -> DataFrame:
    return clustering.neighbours(clustering.distance_blocks(_vectors(spark, d))).select("a", "b", "d", "rank")


@register("star_ratios", _LISTS + " SELECT a, rank::INT + 1 AS size, round(cost, 4) AS star_cost, round(cost / (rank + 1), 4) AS star_ratio FROM lists")
def star_ratios(spark, d) -> DataFrame:
    """Cost and ratio of the star of every order and every size."""
    found = clustering.neighbours(clustering.distance_blocks(_vectors(spark, d)))
    return found.select("a", (F.col("rank") + 1).alias("size"), F.round("star_cost", 4).alias("star_cost"), F.round("star_ratio", 4).alias("star_ratio"))


_FAR = _DIST + f""", far AS (SELECT b AS o, d AS m, 1 AS step, a AS centre FROM dist WHERE a = (SELECT min(a) FROM dist) UNION ALL
           SELECT f.o, least(f.m, dist.d), f.step + 1, f.pick FROM (SELECT *, first_value(o) OVER (ORDER BY m DESC, o) AS pick FROM far WHERE step < {CENTRES}) f JOIN dist ON dist.a = f.pick AND dist.b = f.o),
  centre AS (SELECT DISTINCT centre FROM far),
  near AS (SELECT b AS context_id, a AS rep_id, d AS distance FROM dist WHERE a IN (SELECT centre FROM centre) QUALIFY row_number() OVER (PARTITION BY b ORDER BY d, a) = 1)"""


def _assigned(spark, d, orders: DataFrame) -> tuple[list, np.ndarray, list[int]]:
    ids, m = clustering.matrix(clustering.vectors(orders))
    m = np.round(m, 6)
    return ids, m, sorted(clustering.farthest_first(m, CENTRES))


@register("farthest_first", _FAR + " SELECT centre AS rep_id FROM centre")
def farthest_first(spark, d) -> DataFrame:
    """Centres each farthest from those before, from the first order on."""
    ids, _, centres = _assigned(spark, d, _order(spark, d)[0])
    return spark.createDataFrame([(ids[c],) for c in centres], "rep_id string")


def _groups(spark, d, orders: DataFrame) -> DataFrame:
    ids, m, centres = _assigned(spark, d, orders)
    of = clustering.assign(m, centres)
    return spark.createDataFrame([(ids[i], ids[c], float(m[i, c])) for i, c in enumerate(of)], "context_id string, rep_id string, distance double")


@register("cluster_assignment", _FAR + " SELECT * FROM near")
def cluster_assignment(spark, d) -> DataFrame:
    return _groups(spark, d, _order(spark, d)[0])


@register("cluster_cost", _FAR + " SELECT round(sum(distance), 4) AS cost, count(DISTINCT rep_id) AS centres FROM near")
def cluster_cost(spark, d) -> DataFrame:
    return _groups(spark, d, _order(spark, d)[0]).agg(F.round(F.sum("distance"), 4).alias("cost"), F.count_distinct("rep_id").alias("centres"))


# --- ranking ---

_ASKED = (_vsim(5) + """, hs AS (SELECT count(size) AS n, 1.06 * stddev_pop(size) * pow(count(size), -0.2) AS h FROM catalog),
  idf AS (SELECT ln((SELECT count(*) FROM catalog) / greatest((SELECT count(*) FROM catalog WHERE kind = 'PROMO'), 1)) AS k,
          (SELECT max(i) FROM (SELECT ln(max(n) / sum(exp(-0.5 * pow((c.size - q.size) / h, 2)))) AS i FROM (SELECT DISTINCT size FROM catalog WHERE size BETWEEN 10 AND 20) q, catalog c, hs GROUP BY q.size)) AS s),
  ws AS (SELECT k / (k + s) AS wk, s / (k + s) AS wz FROM idf),
  yy AS (SELECT *, 0.7 * wk / (wk * wk + wz * wz) AS y1, 0.7 * wz / (wk * wk + wz * wz) AS y2 FROM ws),
  ps AS (SELECT wk, wz, h, CASE WHEN y1 > 1 THEN 1 WHEN y2 > 1 THEN (0.7 - wz) / wk ELSE y1 END AS yk, CASE WHEN y2 > 1 THEN 1 WHEN y1 > 1 THEN (0.7 - wk) / wz ELSE y2 END AS yz FROM yy, hs),
  scored AS (SELECT c.*, wk, wz, yk, CASE WHEN kind = 'PROMO' THEN 1 ELSE coalesce(vsim, 0) END AS sk,
             1 / (1 + pow(greatest(0, 10 - size, size - 20) / h, 2)) AS ss, 10 - h * sqrt((1 - yz) / yz) AS lo, 20 + h * sqrt((1 - yz) / yz) AS hi
             FROM catalog c LEFT JOIN vsim ON value1 = 'PROMO' AND value2 = kind, ps),
  vec AS (SELECT 'kind' AS attr, kind AS value, max(wk * sk) AS weight FROM scored WHERE kind = 'PROMO' OR sk > yk GROUP BY 2
          UNION ALL SELECT 'size_band', size_band, max(wz * ss) FROM scored WHERE size BETWEEN lo AND hi GROUP BY 2)""").removeprefix(", ")
_VEC = CATALOG + _bags("kind", KIND_OTHERS) + ", " + _ASKED
_SIMS = """, sims AS (SELECT c.context_id, coalesce(v.weight, 0) / (SELECT sqrt(sum(weight * weight)) FROM vec) AS sim
  FROM (SELECT DISTINCT context_id FROM pref) c LEFT JOIN vec v ON v.attr || '=' || v.value = c.context_id)"""
_RANK = _FAR + _bags("kind", KIND_OTHERS) + ", " + _ASKED + _SIMS + """, reps AS (SELECT rep_id, sum(sim) AS sim FROM near JOIN sims USING (context_id) GROUP BY 1),
  points AS (SELECT sig, sum(sim * (total - first_pos + 1)) AS score FROM ord JOIN reps ON context_id = rep_id GROUP BY 1)"""


def _asked(spark, d):
    df = rel.catalog(spark, d)
    r = relax.rewrite(df, ASKED, T, engine.DESCRIBING)
    return df, r, ranking.query_vector(df, r, engine.BINNED)


@register("query_vector", _VEC + " SELECT attr, value, round(weight, 6) AS weight FROM vec")
def query_vector(spark, d) -> DataFrame:
    return _asked(spark, d)[2].withColumn("weight", F.round("weight", 6))


@register("context_similarity", _prefs_sql(SMALL) + _bags("kind", KIND_OTHERS) + ", " + _ASKED + _SIMS + " SELECT context_id, round(sim, 6) AS sim FROM sims")
def context_similarity(spark, d) -> DataFrame:
    return ranking.context_similarity(_asked(spark, d)[2], _mined(spark, d, SMALL)).withColumn("sim", F.round("sim", 6))


def _ranked(spark, d):
    df, r, vector = _asked(spark, d)
    orders, _ = _order(spark, d)
    sims = ranking.context_similarity(vector, orders)
    reps = ranking.group_similarity(sims, _groups(spark, d, orders).select("context_id", "rep_id"))
    return df, r, orders, sims, reps


@register("group_similarity", _RANK + " SELECT rep_id, round(sim, 6) AS sim FROM reps")
def group_similarity(spark, d) -> DataFrame:
    return _ranked(spark, d)[4].withColumn("sim", F.round("sim", 6))


@register("score_all", _RANK + " SELECT sig, round(score, 4) AS score FROM points")
def score_all(spark, d) -> DataFrame:
    """Score of the rows of every group, without stopping early."""
    _, _, orders, _, reps = _ranked(spark, d)
    return ranking.group_scores(orders, reps).withColumn("score", F.round("score", 4))


@register("score_all_orders", _RANK + ", every AS (SELECT sig, sum(sim * (total - first_pos + 1)) AS score FROM ord JOIN sims USING (context_id) GROUP BY 1) SELECT sig, round(score, 4) AS score FROM every")
def score_all_orders(spark, d) -> DataFrame:
    """Scores from all orders instead of the representatives: what the representatives come close to."""
    _, _, orders, sims, _ = _ranked(spark, d)
    return ranking.group_scores(orders, sims.withColumnRenamed("context_id", "rep_id")).withColumn("score", F.round("score", 4))


@register("order_objective", _RANK + _AGREED + " SELECT round(sum(sim * agree), 2) AS objective FROM agreed JOIN sims USING (context_id)")
def order_objective(spark, d) -> DataFrame:
    """Agreement of the orders with all classes, each as much as its context is like the query."""
    _, _, vector = _asked(spark, d)
    orders, edge = _order(spark, d)
    return ordering.objective(ordering.agreement(orders, edge), ranking.context_similarity(vector, orders)).withColumn("objective", F.round("objective", 2))


_TOP = _RANK + """, best AS (SELECT p_partkey, kind, size, round(score, 4) AS score, round(wk * sk + wz * ss, 6) AS similarity
  FROM scored JOIN points ON sig = kind || '|' || size_band WHERE (kind = 'PROMO' OR sk > yk) AND size BETWEEN lo AND hi)
  SELECT * FROM best ORDER BY score DESC, similarity DESC, p_partkey LIMIT 25"""


def _top(answers: DataFrame, scores: DataFrame) -> tuple[DataFrame, DataFrame]:
    return answers.withColumn("similarity", F.round("similarity", 6)), scores.withColumn("score", F.round("score", 4))


@register("topk_scan", _TOP)
def topk_scan(spark, d) -> DataFrame:
    df, r, orders, _, reps = _ranked(spark, d)
    answers, scores = _top(relax.answer(df, r), ranking.group_scores(orders, reps))
    return ranking.topk_scan(answers, scores, SMALL, "p_partkey", 25).select("p_partkey", "kind", "size", "score", "similarity")


@register("topk_threshold", _TOP)
def topk_threshold(spark, d) -> DataFrame:
    """The same rows by the threshold algorithm, which reads the lists no deeper than the answer needs."""
    df, r, orders, _, reps = _ranked(spark, d)
    answers = relax.answer(df, r).withColumn("similarity", F.round("similarity", 6))
    best, _ = ranking.topk_threshold_rows(answers, orders, reps, SMALL, "p_partkey", 25, digits=4)
    return best.select("p_partkey", "kind", "size", "score", "similarity")


@register("topk_access_cost")
def topk_access_cost(spark, d) -> DataFrame:
    """Reads of the threshold algorithm for growing k, against those of reading all lists."""
    df, r, orders, _, reps = _ranked(spark, d)
    answers, rows = relax.answer(df, r), []
    for k in (1, 5, 10, 25, 50):
        _, reads = ranking.topk_threshold_rows(answers, orders, reps, SMALL, "p_partkey", k)
        rows.append((k, reads["sorted"], reads["random"], reads["depth"], reads["list_rows"]))
    return spark.createDataFrame(rows, "k int, sorted_reads long, random_reads long, depth int, list_rows long")


# --- weights, similarity, relaxation ---


@register("idf_grouped", CATALOG + BANDS + " SELECT round(ln(max(n) / sum(exp(-0.5 * pow((price - 950.0) / h, 2)))), 6) AS idf FROM catalog, band")
def idf_grouped(spark, d) -> DataFrame:
    df = rel.catalog(spark, d)
    h = stats.bandwidths(df, ["price"])["price"][1]
    return weights.grouped_idf(df, "price", 950.0, h).withColumn("idf", F.round("idf", 6))


_BATCH = {i: where(cat("brand", f"Brand#{1 + i}"), num("price", "=", 900.0 + 5 * i), cat("kind", ("PROMO", "ECONOMY"), "in")) for i in range(15)}


@register(
    "attribute_weights_batch",
    CATALOG + BANDS + """, q AS (SELECT unnest(range(15)) AS i),
  m AS (SELECT i, 'brand' AS attr, greatest(0, ln((SELECT count(*) FROM catalog) / greatest(count(c.p_partkey), 1))) AS idf FROM q LEFT JOIN catalog c ON c.brand = 'Brand#' || (1 + i) GROUP BY i
        UNION ALL SELECT i, 'price', greatest(0, ln(max(n) / sum(exp(-0.5 * pow((price - (900 + 5 * i)) / h, 2))))) FROM q, catalog, band GROUP BY i
        UNION ALL SELECT i, 'kind', (SELECT max(ln((SELECT count(*) FROM catalog) / c)) FROM (SELECT count(*) AS c FROM catalog WHERE kind IN ('PROMO', 'ECONOMY') GROUP BY kind)) FROM q)
  SELECT i::INT AS query_id, attr, round(idf, 6) AS idf, round(idf / sum(idf) OVER (PARTITION BY i), 6) AS weight FROM m""",
)
def attribute_weights_batch(spark, d) -> DataFrame:
    """Weights of fifteen queries from one scan."""
    out = weights.batch_weights(rel.catalog(spark, d), _BATCH)
    return out.select("query_id", "attr", F.round("idf", 6).alias("idf"), F.round("weight", 6).alias("weight"))


@register("idf_not_equal", CATALOG + BANDS + """ SELECT round(max(idf), 6) AS idf FROM (SELECT q.price, ln(max(n) / sum(exp(-0.5 * pow((c.price - q.price) / h, 2)))) AS idf
  FROM (SELECT DISTINCT price FROM catalog WHERE price <> 950) q, catalog c, band GROUP BY q.price)""")
def idf_not_equal(spark, d) -> DataFrame:
    """A condition that excludes a value weighs as its complement does."""
    idf, _ = weights.condition_idf(rel.catalog(spark, d), where(num("price", "!=", 950.0)))
    return spark.createDataFrame([(round(idf[0], 6),)], "idf double")


@register("bins_by_width", "WITH r AS (SELECT min(p_retailprice) AS lo, max(p_retailprice) AS hi FROM part) SELECT " + " + ".join(f"(p_retailprice >= lo + (hi - lo) * {i} / 5.0)::INT" for i in range(1, 5)) + " AS bin, count(*) AS cnt FROM part, r GROUP BY 1")
def bins_by_width(spark, d) -> DataFrame:
    df = rel.catalog(spark, d)
    return df.groupBy(stats.binned("price", stats.equi_width_cuts(df, "price", 5)).alias("bin")).agg(F.count("*").alias("cnt"))


@register("bins_by_bounds", "SELECT (p_size >= 11)::INT + (p_size >= 41)::INT AS bin, count(*) AS cnt FROM part GROUP BY 1")
def bins_by_bounds(spark, d) -> DataFrame:
    """Bins with given, uneven bounds."""
    return rel.catalog(spark, d).groupBy(stats.binned("size", [11, 41]).alias("bin")).agg(F.count("*").alias("cnt"))


@register("bins_by_depth", "SELECT count(*) AS n, 1 AS even FROM part")
def bins_by_depth(spark, d) -> DataFrame:
    """Bins of about equal counts: none is off by more than a tenth of all rows."""
    df = rel.catalog(spark, d)
    counts = df.groupBy(stats.binned("price", stats.equi_depth_cuts(df, "price", 5)).alias("bin")).agg(F.count("*").alias("c"))
    total = counts.agg(F.sum("c").alias("n"), F.max("c").alias("most"), F.min("c").alias("least"))
    return total.select("n", (F.col("most") - F.col("least") <= 0.1 * F.col("n")).cast("int").alias("even"))


@register("av_select", "SELECT p_partkey FROM part WHERE p_brand = 'Brand#11'")
def av_select(spark, d) -> DataFrame:
    return stats.av_select(rel.catalog(spark, d), "brand", "Brand#11").select("p_partkey")


@register("supertuple_counts_all", CATALOG + _bags("brand", OTHERS) + " SELECT value, a AS other_attr, k AS keyword, c AS cnt FROM bags")
def supertuple_counts_all(spark, d) -> DataFrame:
    return similarity.supertuples(rel.catalog(spark, d), "brand", OTHERS)


_DOCS = """WITH catalog AS (SELECT lang, source, coalesce(quality::VARCHAR, 'na') AS quality, coalesce(toxic::VARCHAR, 'na') AS toxic,
  ((n_chars >= 743)::INT + (n_chars >= 1210)::INT + (n_chars >= 1866)::INT + (n_chars >= 3273)::INT)::VARCHAR AS length_bin FROM documents LEFT JOIN labels USING (doc_id))"""
_DOC_OTHERS = ["source", "quality", "toxic", "length_bin"]


@register("vsim_bag_lang", _DOCS + _bags("lang", _DOC_OTHERS) + _vsim(4) + " SELECT value1, value2, round(vsim, 6) AS vsim FROM vsim WHERE value1 IS NOT NULL AND value2 IS NOT NULL")
def vsim_bag_lang(spark, d) -> DataFrame:
    """Similarity of languages, whose values are skewed and whose labels are often missing."""
    docs = rel.doc_catalog(spark, d).withColumns({c: F.coalesce(F.col(c).cast("string"), F.lit("na")) for c in ("quality", "toxic")})
    docs = docs.withColumn("length_bin", stats.binned("n_chars", [743, 1210, 1866, 3273]))
    return similarity.vsim_matrix(docs, "lang", _DOC_OTHERS).withColumn("vsim", F.round("vsim", 6))


@register(
    "vsim_minhash",
    CATALOG + _bags("brand", OTHERS) + """, k AS (SELECT DISTINCT value, a || ':' || k AS w FROM bags), n AS (SELECT value, count(*) AS n FROM k GROUP BY 1),
  p AS (SELECT x.value AS value1, y.value AS value2, count(*) AS i FROM k x JOIN k y ON x.w = y.w AND x.value < y.value GROUP BY ALL)
  SELECT value1, value2, round(i / (a.n + b.n - i), 6) AS sim FROM p JOIN n a ON a.value = value1 JOIN n b ON b.value = value2 WHERE i / (a.n + b.n - i) >= 0.6""",
)
def vsim_minhash(spark, d) -> DataFrame:
    """Pairs of alike values that meet under equal minima."""
    bags = similarity.supertuples(rel.catalog(spark, d), "brand", OTHERS)
    return similarity.vsim_minhash(bags, least=0.6 - 1e-9).withColumn("sim", F.round("sim", 6))


@register("numeric_interval", CATALOG + BANDS + catalogue.POINT + " SELECT round(950 - h * sqrt((1 - yp) / yp), 6) AS lo, round(950 + h * sqrt((1 - yp) / yp), 6) AS hi FROM psi, band")
def numeric_interval(spark, d) -> DataFrame:
    r = relax.rewrite(rel.catalog(spark, d), EMPTY, T, OTHERS)
    lo, hi = next(c.value for c in r.relaxed.conditions if c.attr == "price")
    return spark.createDataFrame([(round(lo, 6), round(hi, 6))], "lo double, hi double")


@register("expand_categorical", VSIM_BRAND + ", psi AS (SELECT 0.73 AS y) SELECT value2 AS value FROM vsim, psi WHERE value1 = 'Brand#11' AND (vsim > y OR value2 = 'Brand#11')")
def expand_categorical(spark, d) -> DataFrame:
    """The values that a condition on a brand takes in at a sub-threshold of 0.73."""
    r = relax.rewrite(rel.catalog(spark, d), where(cat("brand", "Brand#11")), T, OTHERS, psi=[0.73])
    return spark.createDataFrame([(v,) for v in r.relaxed.conditions[0].value], "value string")


@register("relaxed_answer_range_ops", CATALOG + BANDS + " SELECT p_partkey FROM catalog, band, (SELECT 1.06 * stddev_pop(size) * pow(count(size), -0.2) AS hs FROM catalog) WHERE price <= 905 + h * sqrt(0.4 / 0.6) AND size >= 40 - hs * sqrt(0.4 / 0.6) AND price >= 902 - h * sqrt(0.4 / 0.6)")
def relaxed_answer_range_ops(spark, d) -> DataFrame:
    """Ranges widen at the ends they have."""
    q = where(num("price", "between", (902.0, 905.0)), num("size", ">", 40))
    r = relax.rewrite(rel.catalog(spark, d), q, T, OTHERS, weights=[0.5, 0.5], psi=[0.6, 0.6])
    return relax.answer(rel.catalog(spark, d), r).select("p_partkey")


@register("relaxed_answer_in_ne", VSIM_BRAND + BANDS + """ SELECT p_partkey FROM catalog LEFT JOIN (SELECT value2, max(vsim) AS s FROM vsim WHERE value1 IN ('Brand#1', 'Brand#11') GROUP BY 1) ON value2 = brand, band
  WHERE (brand IN ('Brand#1', 'Brand#11') OR s > 0.74) AND kind <> 'PROMO' AND (price BETWEEN 910 - h * sqrt(0.2 / 0.8) AND 910 + h * sqrt(0.2 / 0.8) OR price BETWEEN 950 - h * sqrt(0.2 / 0.8) AND 950 + h * sqrt(0.2 / 0.8))""")
def relaxed_answer_in_ne(spark, d) -> DataFrame:
    """Sets widen round each member, and a condition that excludes a value stays."""
    q = where(cat("brand", ("Brand#1", "Brand#11"), "in"), Condition("kind", "!=", "PROMO"), num("price", "in", (910.0, 950.0)))
    df = rel.catalog(spark, d)
    return relax.answer(df, relax.rewrite(df, q, T, OTHERS, weights=[0.4, 0.2, 0.4], psi=[0.74, 1.0, 0.8])).select("p_partkey")


@register("rewrite_contained_in_exact", VSIM_BRAND + _SIMILARITY + f" SELECT count(*) FILTER ({_WITHIN}) AS relaxed, 0::BIGINT AS outside FROM sims")
def rewrite_contained_in_exact(spark, d) -> DataFrame:
    """Rows of the rewritten query that are less similar than the threshold asks: none."""
    df = rel.catalog(spark, d)
    out = relax.answer(df, relax.rewrite(df, EMPTY, T, OTHERS))
    return out.agg(F.count("*").alias("relaxed"), F.count_if(F.col("similarity") < T - 1e-9).alias("outside"))


# --- baselines and measures ---

_REL = """, rels AS (SELECT p_partkey, 0.5 * CASE WHEN brand = 'Brand#11' THEN 1 ELSE coalesce(vsim, 0) END
   + 0.5 * CASE WHEN price = 950 THEN 1 ELSE greatest(0, 1 - abs(950 - price) / 950) END AS similarity, brand, price FROM catalog LEFT JOIN vsim ON value1 = 'Brand#11' AND value2 = brand)"""
_EVEN = {"brand": 0.5, "price": 0.5}


def _dependent(spark, d) -> DataFrame:
    df = rel.catalog(spark, d)
    return baselines.dependency_relax(df, relax.rewrite(df, EMPTY, T, OTHERS), _EVEN, 0.85).withColumn("similarity", F.round("similarity", 6))


@register("dependency_relax", VSIM_BRAND + _REL + " SELECT p_partkey, round(similarity, 6) AS similarity FROM rels WHERE similarity > 0.85 OR (brand = 'Brand#11' AND price = 950)")
def dependency_relax(spark, d) -> DataFrame:
    """All rows that the dependency baseline's relaxations bring in, whatever number of conditions they miss."""
    return _dependent(spark, d).select("p_partkey", "similarity")


@register("dependency_rank", VSIM_BRAND + _REL + " SELECT p_partkey, brand, price, round(similarity, 6) AS similarity FROM rels WHERE similarity > 0.85 ORDER BY round(similarity, 6) DESC, p_partkey LIMIT 10")
def dependency_rank(spark, d) -> DataFrame:
    out = _dependent(spark, d)
    return out.orderBy(F.desc("similarity"), "p_partkey").limit(10).select("p_partkey", "brand", "price", "similarity")


_DEP = ["brand", "kind", "trait", "noun", "size_band", "price"]
_ERRORS = " UNION ALL ".join(
    f"SELECT '{x}' AS lhs, '{y}' AS rhs, 1 - sum(m) / (SELECT count(*) FROM catalog) AS error FROM (SELECT {x}, max(c) AS m FROM (SELECT {x}, {y}, count(*) AS c FROM catalog GROUP BY ALL) GROUP BY {x})"
    for x in _DEP for y in _DEP if x != y
)
_KEYS = " UNION ALL ".join(
    f"SELECT '{','.join(s)}' AS attrs, 1 - count(DISTINCT ({', '.join(s)})) / count(*) AS error FROM catalog"
    for s in [(x,) for x in _DEP] + [(x, y) for i, x in enumerate(_DEP) for y in _DEP[i + 1 :]]
)


@register(
    "dependency_weights",
    CATALOG + f""", fd AS ({_ERRORS}), key AS ({_KEYS}), best AS (SELECT attrs FROM key ORDER BY round(error, 9), attrs LIMIT 1),
  pow AS (SELECT lhs AS attr, sum(CASE WHEN error <= 0.99 THEN 1 - error ELSE 0 END) AS p FROM fd GROUP BY 1),
  turn AS (SELECT attr, p, row_number() OVER (ORDER BY list_contains(string_split((SELECT attrs FROM best), ','), attr), round(p, 9), attr) AS i FROM pow),
  raw AS (SELECT attr, i, i / 6.0 * CASE WHEN p = 0 THEN 1 ELSE p END AS x FROM turn)
  SELECT attr, round(x / sum(x) OVER (), 6) AS weight FROM raw""",
)
def dependency_weights(spark, d) -> DataFrame:
    rows = baselines.dependency_weights(rel.catalog(spark, d), engine.DESCRIBING[:5] + ["price"])
    return spark.createDataFrame(rows, "attr string, weight double").withColumn("weight", F.round("weight", 6))


_POOL = VSIM_BRAND + _SIMILARITY + f""", lists AS (
  (SELECT p_partkey, 1 AS o, row_number() OVER (ORDER BY round(similarity, 6) DESC, p_partkey) AS i FROM sims QUALIFY i <= 10)
  UNION ALL (SELECT p_partkey, 2, row_number() OVER (ORDER BY abs(price - 950), p_partkey) AS i FROM sims QUALIFY i <= 10)
  UNION ALL (SELECT p_partkey, 3, row_number() OVER (ORDER BY md5('1' || p_partkey::VARCHAR), p_partkey) AS i FROM sims QUALIFY i <= 10)
  UNION ALL SELECT p_partkey, 4, row_number() OVER (ORDER BY md5('fill' || p_partkey::VARCHAR), p_partkey) FROM sims),
  pool AS (SELECT p_partkey, min(1000000 * o + i) AS first_at FROM lists GROUP BY 1 QUALIFY row_number() OVER (ORDER BY first_at) <= 30)"""


def _pool(spark, d) -> tuple[DataFrame, DataFrame, relax.Relaxation]:
    from relaxrank.plans import study

    df = rel.catalog(spark, d)
    r = relax.rewrite(df, EMPTY, T, OTHERS)
    scored = df.withColumn("similarity", F.round(r.similarity(), 6))
    near = scored.orderBy(F.abs(F.col("price") - 950), "p_partkey").limit(10)
    lists = [scored.orderBy(F.desc("similarity"), "p_partkey").limit(10), near, baselines.shuffle_rank(scored, "p_partkey", 10)]
    return study.pool([x.select("p_partkey") for x in lists], scored.select("p_partkey"), "p_partkey"), scored, r


@register("pool_of_thirty", _POOL + " SELECT p_partkey FROM pool")
def pool_of_thirty(spark, d) -> DataFrame:
    """Three lists of ten without ties, filled at random to thirty rows."""
    return _pool(spark, d)[0].select("p_partkey")


@register(
    "recall",
    _POOL + f""", j AS (SELECT s.*, similarity > 0.6 AS rel, {_WITHIN} AS got FROM pool JOIN sims s USING (p_partkey))
  SELECT round(count(*) FILTER (rel AND got) / nullif(count(*) FILTER (rel), 0), 6) AS recall, round(count(*) FILTER (rel AND got) / nullif(count(*) FILTER (got), 0), 6) AS precision FROM j""",
)
def recall(spark, d) -> DataFrame:
    """Of the pool's rows that are alike to more than 0.6, the share that the rewritten query finds."""
    pool, scored, r = _pool(spark, d)
    judged = scored.join(pool, "p_partkey", "left_semi")
    marks = judged.select(F.lit(1).alias("query_id"), "p_partkey", (F.col("similarity") > 0.6).cast("int").alias("relevant"))
    found = metrics.recall(relax.answer(judged.drop("similarity"), r), marks, ["p_partkey"])
    return found.select(F.round("recall", 6).alias("recall"), F.round("precision", 6).alias("precision"))


@register(
    "half_life_normalised",
    """WITH t AS (SELECT o_orderpriority AS query_id, (o_orderstatus = 'F')::INT AS rel, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders QUALIFY r <= 30),
  b AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY rel DESC, r) AS best FROM t)
  SELECT query_id, round(sum(rel / pow(2, (r - 1) / 9.0)), 6) AS raw, round(sum(rel / pow(2, (r - 1) / 9.0)) / sum(rel / pow(2, (best - 1) / 9.0)), 6) AS normalised FROM b GROUP BY 1""",
)
def half_life_normalised(spark, d) -> DataFrame:
    by = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    ranked = rel.table(spark, d, "orders").withColumn("rank", F.row_number().over(by)).where("rank <= 30")
    marks = ranked.select(F.col("o_orderpriority").alias("query_id"), "rank", (F.col("o_orderstatus") == "F").cast("int").alias("relevant"))
    return metrics.half_life(marks).select("query_id", F.round("raw", 6).alias("raw"), F.round("normalised", 6).alias("normalised"))


@register(
    "top_overlap",
    """WITH t AS (SELECT p_type AS query_id, p_partkey, row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey) AS r, row_number() OVER (PARTITION BY p_type ORDER BY p_size DESC, p_partkey) AS s FROM part)
  SELECT 'price' AS method, query_id, round(count(*) FILTER (r <= 10 AND s <= 10) / count(*) FILTER (s <= 10), 6) AS overlap FROM t GROUP BY 2""",
)
def top_overlap(spark, d) -> DataFrame:
    """Of the ten rows that a subject prefers, here the largest, the share among the first ten by price."""
    df = rel.catalog(spark, d).withColumnRenamed("kind", "query_id")
    by = lambda *o: F.row_number().over(Window.partitionBy("query_id").orderBy(*o))
    ranked = df.select(F.lit("price").alias("method"), "query_id", "p_partkey", by("price", "p_partkey").alias("rank"))
    marks = df.select("query_id", "p_partkey", (by(F.desc("size"), "p_partkey") <= 10).cast("int").alias("preferred"))
    return metrics.top_overlap(ranked, marks, "p_partkey").withColumn("overlap", F.round("overlap", 6))


@register("weight_example", "WITH n AS (SELECT count(*) AS n FROM documents), i AS (SELECT lang AS attr, ln(max(n) / count(*)) AS idf FROM documents, n WHERE lang IN ('en', 'es') GROUP BY 1) SELECT attr, round(idf, 6) AS idf, round(idf / sum(idf) OVER (), 6) AS weight FROM i")
def weight_example(spark, d) -> DataFrame:
    """A common value weighs little beside a rare one: conditions on a frequent and on a rare language."""
    q = where(cat("lang", "en"), cat("lang", "es"))
    idfs, _ = weights.condition_idf(rel.doc_catalog(spark, d), q)
    rows = [(c.value, round(i, 6), round(w, 6)) for c, i, w in zip(q.conditions, idfs, weights.normalise(idfs))]
    return spark.createDataFrame(rows, "attr string, idf double, weight double")


@register("context_flip", "SELECT * FROM (VALUES ('band=2', 'Brand#1'), ('band=7', 'Brand#2')) t(context_id, first)")
def context_flip(spark, d) -> DataFrame:
    """One brand before the other at low prices and behind it at high ones."""
    written = ["brand=Brand#1 > brand=Brand#2, 0.6 | band=2", "brand=Brand#2 > brand=Brand#1, 0.8 | band=7"]
    pairs = rel.catalog(spark, d).where("brand IN ('Brand#1', 'Brand#2')").select("brand", F.explode(F.array(F.lit("2"), F.lit("7"))).alias("band"))
    sigs = preferences.signatures(pairs, ["brand", "band"])
    order = ordering.greedy(preferences.edges(preferences.parse(spark, written), sigs, ["brand", "band"]), sigs)
    return order.where("turn = 1").select("context_id", F.substring_index("sig", "|", 1).alias("first"))
