"""The queries over the given tables, each with the SQL that must give the same rows where SQL can."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.functions.kernels import cosine, half_life_gain, nsim
from relaxrank.model import cat, num, where
from relaxrank.operators import baselines, clustering, metrics, ordering, preferences, ranking, relax, similarity, stats, weights
from relaxrank.plans import engine, study
from relaxrank.registry import register
from relaxrank.sources import relations as rel
from relaxrank.streaming import counters

EMPTY = where(cat("brand", "Brand#11"), num("price", "=", 950.0))
MOTIVATING = where(cat("brand", "Brand#11"), num("price", "<", 905.0))
T = 0.7

CATALOG = """WITH catalog AS (
  SELECT p_partkey, p_brand AS brand, p_type AS kind, split_part(p_name, ' ', 1) AS trait,
         split_part(p_name, ' ', 2) AS noun, CAST(1 + (p_size - 1) // 10 AS VARCHAR) AS size_band, p_size AS size,
         p_retailprice AS price, CAST(CAST(floor((p_retailprice - 900) / 10) AS BIGINT) AS VARCHAR) AS price_band
  FROM part)"""

BANDS = """, band AS (
  SELECT count(price) AS n, 1.06 * stddev_pop(price) * pow(count(price), -0.2) AS h FROM catalog)"""

POINT = """, idf AS (
  SELECT ln((SELECT count(*) FROM catalog) / greatest((SELECT count(*) FROM catalog WHERE brand = 'Brand#11'), 1)) AS b,
         (SELECT ln(max(n) / sum(exp(-0.5 * pow((price - 950.0) / h, 2)))) FROM catalog, band) AS p),
  w AS (SELECT b / (b + p) AS wb, p / (b + p) AS wp FROM idf),
  psi AS (SELECT wb, wp, least(1, 0.7 * wb / (wb * wb + wp * wp)) AS yb, least(1, 0.7 * wp / (wb * wb + wp * wp)) AS yp FROM w)"""


def _bags(attr: str, others: list[str]) -> str:
    items = ", ".join(f"{{'a': '{o}', 'k': CAST({o} AS VARCHAR)}}" for o in others)
    return f""", bags AS (
  SELECT value, o.a AS a, o.k AS k, count(*) AS c
  FROM (SELECT CAST({attr} AS VARCHAR) AS value, unnest([{items}]) AS o FROM catalog) WHERE o.k IS NOT NULL GROUP BY ALL)"""


def _vsim(n: int, coefficient: str = "bag", divisor: int | None = None) -> str:
    c = "c" if coefficient == "bag" else "1"
    return f""", tot AS (SELECT value, a, sum({c}) AS t FROM bags GROUP BY ALL),
  common AS (SELECT x.value AS value1, y.value AS value2, x.a, sum(least({c.replace('c', 'x.c')}, {c.replace('c', 'y.c')})) AS i
             FROM bags x JOIN bags y ON x.a = y.a AND x.k = y.k GROUP BY ALL),
  vsim AS (SELECT value1, value2, sum(i / (t1.t + t2.t - i)) / {divisor or n} AS vsim
           FROM common JOIN tot t1 ON t1.value = value1 AND t1.a = common.a JOIN tot t2 ON t2.value = value2 AND t2.a = common.a
           GROUP BY ALL)"""


OTHERS = ["kind", "trait", "noun", "size_band", "price_band"]
VSIM_BRAND = CATALOG + _bags("brand", OTHERS) + _vsim(5)


def _rows(spark, rows, schema) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# --- weights ---


@register(
    "av_frequencies",
    CATALOG
    + """ SELECT attr, value, count(*) AS cnt FROM (
  SELECT unnest(['brand', 'kind', 'trait', 'noun', 'size_band']) AS attr,
         unnest([brand, kind, trait, noun, size_band]) AS value FROM catalog) GROUP BY ALL""",
)
def av_frequencies(spark, d):
    return stats.value_frequencies(rel.catalog(spark, d), rel.CATALOG_CATEGORICAL)


@register("idf_categorical", "SELECT p_brand AS value, count(*) AS cnt, round(ln((SELECT count(*) FROM part) / count(*)), 6) AS idf FROM part GROUP BY 1")
def idf_categorical(spark, d):
    return stats.idf_table(rel.catalog(spark, d), "brand").withColumn("idf", F.round("idf", 6))


@register("idf_lang_skew", "SELECT lang AS value, count(*) AS cnt, round(ln((SELECT count(*) FROM documents) / count(*)), 6) AS idf FROM documents WHERE lang IS NOT NULL GROUP BY 1")
def idf_lang_skew(spark, d):
    return stats.idf_table(rel.doc_catalog(spark, d), "lang").withColumn("idf", F.round("idf", 6))


@register("bandwidth", "SELECT count(p_retailprice) AS n, round(stddev_pop(p_retailprice), 6) AS sigma, round(1.06 * stddev_pop(p_retailprice) * pow(count(p_retailprice), -0.2), 6) AS h FROM part")
def bandwidth(spark, d):
    return stats.bandwidth_frame(rel.catalog(spark, d), "price").select("n", F.round("sigma", 6).alias("sigma"), F.round("h", 6).alias("h"))


@register("idf_numeric_point", CATALOG + BANDS + " SELECT round(ln(max(n) / sum(exp(-0.5 * pow((price - 950.0) / h, 2)))), 6) AS idf FROM catalog, band")
def idf_numeric_point(spark, d):
    idf, _ = weights.condition_idf(rel.catalog(spark, d), where(num("price", "=", 950.0)))
    return _rows(spark, [(round(idf[0], 6),)], "idf double")


@register("idf_in_set", CATALOG + " SELECT round(max(ln((SELECT count(*) FROM catalog) / c)), 6) AS idf FROM (SELECT count(*) AS c FROM catalog WHERE brand IN ('Brand#1', 'Brand#11', 'Brand#5') GROUP BY brand)")
def idf_in_set(spark, d):
    idf, _ = weights.condition_idf(rel.catalog(spark, d), where(cat("brand", ("Brand#1", "Brand#11", "Brand#5"), "in")))
    return _rows(spark, [(round(idf[0], 6),)], "idf double")


@register(
    "idf_numeric_range",
    CATALOG + BANDS + """ SELECT round(max(idf), 6) AS idf FROM (
  SELECT q.price, ln(max(n) / sum(exp(-0.5 * pow((c.price - q.price) / h, 2)))) AS idf
  FROM (SELECT DISTINCT price FROM catalog WHERE price < 905) q, catalog c, band GROUP BY q.price)""",
)
def idf_numeric_range(spark, d):
    idf, _ = weights.condition_idf(rel.catalog(spark, d), where(num("price", "<", 905.0)))
    return _rows(spark, [(round(idf[0], 6),)], "idf double")


@register(
    "idf_histogram_vs_exact",
    CATALOG + BANDS + """, v AS (SELECT 'exact' AS method, price AS v, count(*) AS w, bool_or(price BETWEEN 910 AND 960) AS inside FROM catalog GROUP BY price
  UNION ALL SELECT 'histogram', round(price / (h / 8)) * (h / 8), count(*), bool_or(price BETWEEN 910 AND 960) FROM catalog, band GROUP BY 2),
  m AS (SELECT q.method, q.v, max(n) AS n, sum(c.w * exp(-0.5 * pow((c.v - q.v) / h, 2))) AS mass FROM v q JOIN v c ON c.method = q.method, band WHERE q.inside GROUP BY 1, 2)
  SELECT method, round(max(ln(n / mass)), 6) AS idf FROM m GROUP BY 1""",
)
def idf_histogram_vs_exact(spark, d):
    """Cells of an eighth of the bandwidth move the weight in the third decimal place."""
    q, df = where(num("price", "between", (910.0, 960.0))), rel.catalog(spark, d)
    rows = [(m, round(weights.condition_idf(df, q, method=m)[0][0], 6)) for m in ("exact", "histogram")]
    return _rows(spark, rows, "method string, idf double")


@register("attribute_weights_point", CATALOG + BANDS + POINT + " SELECT 'brand' AS attr, round(wb, 6) AS weight FROM w UNION ALL SELECT 'price', round(wp, 6) FROM w")
def attribute_weights_point(spark, d):
    return weights.attribute_weights(rel.catalog(spark, d), EMPTY).select("attr", F.round("weight", 6).alias("weight"))


@register("weights_selectivity_variant", CATALOG + " SELECT 'price' AS attr, round(ln(count(*) / greatest(count(*) FILTER (price < 905), 1)), 6) AS idf FROM catalog")
def weights_selectivity_variant(spark, d):
    out = weights.attribute_weights(rel.catalog(spark, d), where(num("price", "<", 905.0)), range_weight="selectivity")
    return out.select("attr", F.round("idf", 6).alias("idf"))


@register("weights_zero_frequency", "SELECT round(ln(count(*)), 6) AS idf FROM part")
def weights_zero_frequency(spark, d):
    idf, _ = weights.condition_idf(rel.catalog(spark, d), where(cat("brand", "no such brand")))
    return _rows(spark, [(round(idf[0], 6),)], "idf double")


# --- similarity ---


@register("supertuple_brand", CATALOG + _bags("brand", OTHERS) + " SELECT a AS other_attr, k AS keyword, c AS cnt FROM bags WHERE value = 'Brand#11'")
def supertuple_brand(spark, d):
    return similarity.supertuples(rel.catalog(spark, d), "brand", OTHERS).where("value = 'Brand#11'").drop("value")


@register("supertuple_view", CATALOG + _bags("brand", OTHERS) + " SELECT a AS other_attr, string_agg(k || ': ' || c, ', ' ORDER BY c DESC, k) AS keywords FROM bags WHERE value = 'Brand#11' GROUP BY 1")
def supertuple_view(spark, d):
    return similarity.render_supertuple(similarity.supertuples(rel.catalog(spark, d), "brand", OTHERS), "Brand#11")


_MATRIX = " SELECT value1, value2, round(vsim, 6) AS vsim FROM vsim"


def _matrix(spark, d, attr, others, **options):
    return similarity.vsim_matrix(rel.catalog(spark, d), attr, others, **options).withColumn("vsim", F.round("vsim", 6))


@register("vsim_bag_brand", VSIM_BRAND + _MATRIX)
def vsim_bag_brand(spark, d):
    return _matrix(spark, d, "brand", OTHERS)


@register("vsim_set_brand", CATALOG + _bags("brand", OTHERS) + _vsim(5, "set") + _MATRIX)
def vsim_set_brand(spark, d):
    return _matrix(spark, d, "brand", OTHERS, coefficient="set")


@register("vsim_sum_literal", CATALOG + _bags("brand", OTHERS) + _vsim(5, "set", 1) + _MATRIX)
def vsim_sum_literal(spark, d):
    return _matrix(spark, d, "brand", OTHERS, coefficient="set", normalize="sum")


@register("vsim_matrix_kind", CATALOG + _bags("kind", ["brand", "trait", "noun", "size_band"]) + _vsim(4) + _MATRIX)
def vsim_matrix_kind(spark, d):
    return _matrix(spark, d, "kind", ["brand", "trait", "noun", "size_band"])


@register("nsim_price", CATALOG + BANDS + " SELECT p_partkey, round(1 / (1 + pow((price - 950) / h, 2)), 6) AS nsim FROM catalog, band")
def nsim_price(spark, d):
    df = rel.catalog(spark, d)
    h = stats.bandwidths(df, ["price"])["price"][1]
    return df.select("p_partkey", F.round(nsim(F.col("price"), 950.0, h), 6).alias("nsim"))


_SIMILARITY = BANDS + POINT + """, sims AS (
  SELECT p_partkey, wb * CASE WHEN brand = 'Brand#11' THEN 1 ELSE coalesce(vsim, 0) END
                  + wp / (1 + pow((price - 950) / h, 2)) AS similarity, brand, price, yb, yp, h, coalesce(vsim, 0) AS vsim
  FROM catalog LEFT JOIN vsim ON value1 = 'Brand#11' AND value2 = brand, band, psi)"""


@register("tuple_similarity_top", VSIM_BRAND + _SIMILARITY + " SELECT p_partkey, round(similarity, 6) AS similarity FROM sims ORDER BY round(similarity, 6) DESC, p_partkey LIMIT 50")
def tuple_similarity_top(spark, d):
    df = rel.catalog(spark, d)
    r = relax.rewrite(df, EMPTY, T, OTHERS)
    return df.select("p_partkey", F.round(r.similarity(), 6).alias("similarity")).orderBy(F.desc("similarity"), "p_partkey").limit(50)


# --- relaxation ---


@register("sub_thresholds", CATALOG + BANDS + POINT + " SELECT 'brand' AS attr, round(yb, 6) AS psi FROM psi UNION ALL SELECT 'price', round(yp, 6) FROM psi")
def sub_thresholds(spark, d):
    r = relax.rewrite(rel.catalog(spark, d), EMPTY, T, OTHERS)
    return _rows(spark, [(c.attr, round(p, 6)) for c, p in zip(EMPTY.conditions, r.psi)], "attr string, psi double")


#: One rare value and four frequent ones: the first sub-threshold in proportion to the weights exceeds one.
OVERFLOW = where(cat("brand", "Brand#11"), cat("kind", "PROMO"), cat("flag", "N"), cat("linestatus", "O"), cat("status", "F"))


@register(
    "sub_thresholds_overflow",
    """WITH o AS (
    SELECT count(*) AS n, [count(*) FILTER (p_brand = 'Brand#11'), count(*) FILTER (p_type = 'PROMO'), count(*) FILTER (l_returnflag = 'N'),
           count(*) FILTER (l_linestatus = 'O'), count(*) FILTER (o_orderstatus = 'F')] AS cs
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey),
  i AS (SELECT i::INT AS i, ln(n / greatest(cs[i + 1], 1)) AS idf FROM o, range(5) r(i)),
  w AS (SELECT i, idf / sum(idf) OVER () AS w FROM i), q AS (SELECT i, w, sum(w * w) OVER () AS sq FROM w), f AS (SELECT w AS wf FROM w WHERE i = 0)
  SELECT 'clamp' AS rule, i, round(least(1, 0.7 * w / sq), 6) AS psi FROM q
  UNION ALL SELECT 'waterfill', i, round(CASE WHEN 0.7 * wf / sq <= 1 THEN 0.7 * w / sq WHEN i = 0 THEN 1 ELSE (0.7 - wf) * w / (sq - wf * wf) END, 6) FROM q, f""",
)
def sub_thresholds_overflow(spark, d):
    w = weights.normalise(weights.condition_idf(rel.offers(spark, d), OVERFLOW)[0])
    rows = [(r, i, round(p, 6)) for r in ("waterfill", "clamp") for i, p in enumerate(relax.sub_thresholds(w, T, r))]
    return _rows(spark, rows, "rule string, i int, psi double")


_WITHIN = "(brand = 'Brand#11' OR vsim > yb) AND price BETWEEN 950 - h * sqrt((1 - yp) / yp) AND 950 + h * sqrt((1 - yp) / yp)"


@register("relaxed_answer_empty", VSIM_BRAND + _SIMILARITY + f" SELECT p_partkey, brand, price, round(similarity, 6) AS similarity FROM sims WHERE {_WITHIN}")
def relaxed_answer_empty(spark, d):
    df = rel.catalog(spark, d)
    out = relax.answer(df, relax.rewrite(df, EMPTY, T, OTHERS))
    return out.select("p_partkey", "brand", "price", F.round("similarity", 6).alias("similarity"))


@register("exact_threshold_answer", VSIM_BRAND + _SIMILARITY + " SELECT p_partkey, round(similarity, 6) AS similarity FROM sims WHERE similarity > 0.7")
def exact_threshold_answer(spark, d):
    df = rel.catalog(spark, d)
    out = relax.exact_threshold(df, relax.rewrite(df, EMPTY, T, OTHERS), T)
    return out.select("p_partkey", F.round("similarity", 6).alias("similarity"))


_MOTIVATING = VSIM_BRAND + BANDS + """, idf AS (SELECT ln((SELECT count(*) FROM catalog) / greatest((SELECT count(*) FROM catalog WHERE brand = 'Brand#11'), 1)) AS b,
    (SELECT max(i) FROM (SELECT ln(max(n) / sum(exp(-0.5 * pow((c.price - q.price) / h, 2)))) AS i FROM (SELECT DISTINCT price FROM catalog WHERE price < 905) q, catalog c, band GROUP BY q.price)) AS p),
  w AS (SELECT b / (b + p) AS wb, p / (b + p) AS wp FROM idf), raw AS (SELECT *, 0.7 * wb / (wb * wb + wp * wp) AS y1, 0.7 * wp / (wb * wb + wp * wp) AS y2 FROM w),
  psi AS (SELECT wb, wp, CASE WHEN y1 > 1 THEN 1 WHEN y2 > 1 THEN (0.7 - wp) / wb ELSE y1 END AS yb, CASE WHEN y2 > 1 THEN 1 WHEN y1 > 1 THEN (0.7 - wb) / wp ELSE y2 END AS yp FROM raw),
  sims AS (SELECT p_partkey, brand, price, wb, wp, yb, yp, brand = 'Brand#11' AS hb, price < 905 AS hp, brand = 'Brand#11' OR vsim > yb AS rb, price < 905 OR price <= 905 + h * sqrt((1 - yp) / yp) AS rp,
           wb * CASE WHEN brand = 'Brand#11' THEN 1 ELSE coalesce(vsim, 0) END + wp * CASE WHEN price < 905 THEN 1 ELSE 1 / (1 + pow((price - 905) / h, 2)) END AS similarity
           FROM catalog LEFT JOIN vsim ON value1 = 'Brand#11' AND value2 = brand, band, psi)"""


@register("relaxed_answer_motivating", _MOTIVATING + " SELECT p_partkey, brand, price, round(similarity, 6) AS similarity FROM sims WHERE rb AND rp")
def relaxed_answer_motivating(spark, d):
    df = rel.catalog(spark, d)
    return relax.answer(df, relax.rewrite(df, MOTIVATING, T, OTHERS)).select("p_partkey", "brand", "price", F.round("similarity", 6).alias("similarity"))


@register("relaxed_sql_text")
def relaxed_sql_text(spark, d):
    df = rel.catalog(spark, d)
    return _rows(spark, [(relax.rewrite(df, MOTIVATING, T, OTHERS).relaxed.to_sql(),)], "predicate string")


@register(
    "relax_plan",
    _MOTIVATING + """ SELECT attr, round(weight, 6) AS weight, round(psi, 6) AS psi, row_number() OVER (ORDER BY weight, attr)::INT AS turn
  FROM (SELECT 'brand' AS attr, wb AS weight, yb AS psi FROM psi UNION ALL SELECT 'price', wp, yp FROM psi)""",
)
def relax_plan(spark, d):
    r = relax.rewrite(rel.catalog(spark, d), MOTIVATING, T, OTHERS)
    rows = [(a, round(w, 6), round(p, 6), t) for a, w, p, t in relax.plan(r)]
    return _rows(spark, rows, "attr string, weight double, psi double, turn int")


@register(
    "progressive_relaxation",
    _MOTIVATING + """ SELECT 0 AS step, count(*) FILTER (hb AND hp) AS answers FROM sims UNION ALL
  SELECT 1, count(*) FILTER (CASE WHEN wb <= wp THEN rb AND hp ELSE hb AND rp END) FROM sims UNION ALL SELECT 2, count(*) FILTER (rb AND rp) FROM sims""",
)
def progressive_relaxation(spark, d):
    df = rel.catalog(spark, d)
    return _rows(spark, relax.progressive(df, relax.rewrite(df, MOTIVATING, T, OTHERS)), "step int, answers long")


@register(
    "progressive_until_enough",
    _MOTIVATING + """, steps AS (SELECT 0 AS step, count(*) FILTER (hb AND hp) AS answers FROM sims UNION ALL
  SELECT 1, count(*) FILTER (CASE WHEN wb <= wp THEN rb AND hp ELSE hb AND rp END) FROM sims UNION ALL SELECT 2, count(*) FILTER (rb AND rp) FROM sims)
  SELECT * FROM steps WHERE step <= coalesce((SELECT min(step) FROM steps WHERE answers >= 4), 2)""",
)
def progressive_until_enough(spark, d):
    """Relaxing stops at the first step that has four answers."""
    df = rel.catalog(spark, d)
    return _rows(spark, relax.progressive(df, relax.rewrite(df, MOTIVATING, T, OTHERS), 4), "step int, answers long")


@register("diagnose_answers", "SELECT CASE WHEN n = 0 THEN 'empty' WHEN n < 5 THEN 'few' WHEN n > 100 THEN 'many' ELSE 'fine' END AS verdict FROM (SELECT count(*) AS n FROM part WHERE p_brand = 'Brand#11' AND p_retailprice < 905)")
def diagnose_answers(spark, d):
    return _rows(spark, [(relax.diagnose(rel.catalog(spark, d), MOTIVATING, 5, 100),)], "verdict string")


@register("uniform_relax", VSIM_BRAND + BANDS + """ SELECT p_partkey FROM catalog LEFT JOIN vsim ON value1 = 'Brand#11' AND value2 = brand, band
  WHERE (brand = 'Brand#11' OR vsim > 0.7) AND price BETWEEN 950 - h * sqrt(0.3 / 0.7) AND 950 + h * sqrt(0.3 / 0.7)""")
def uniform_relax(spark, d):
    df = rel.catalog(spark, d)
    return relax.answer(df, baselines.uniform_relax(df, EMPTY, T, OTHERS)).select("p_partkey")


@register("boolean_query", "SELECT p_partkey FROM part WHERE p_brand = 'Brand#11' AND p_retailprice < 905")
def boolean_query(spark, d):
    return rel.catalog(spark, d).where(MOTIVATING.column()).select("p_partkey")


@register("relaxation_growth", VSIM_BRAND + _SIMILARITY + f" SELECT count(*) FILTER (brand = 'Brand#11' AND price = 950) AS n_before, count(*) FILTER ({_WITHIN}) AS n_after, 0::BIGINT AS n_lost FROM sims")
def relaxation_growth(spark, d):
    df = rel.catalog(spark, d)
    return metrics.growth(df, EMPTY.column(), relax.rewrite(df, EMPTY, T, OTHERS).relaxed.column())


# --- preferences ---

_OFFERS = """WITH offers AS (
  SELECT p_brand AS brand, p_type AS kind, l_returnflag AS flag, l_linestatus AS linestatus, o_orderstatus AS status,
         o_orderpriority AS urgency, c_mktsegment AS segment, CAST(year(l_shipdate) AS VARCHAR) AS ship_year,
         CAST(CAST(floor((l_quantity - 1) / 10) AS BIGINT) AS VARCHAR) AS quantity_band
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey),
  rid AS (SELECT row_number() OVER () AS r, * FROM offers),
  item AS (SELECT r, unnest(['brand', 'kind', 'flag', 'linestatus', 'status', 'urgency', 'segment', 'ship_year', 'quantity_band']) AS attr,
           unnest([brand, kind, flag, linestatus, status, urgency, segment, ship_year, quantity_band]) AS value FROM rid),
  ctx AS (SELECT attr, value, count(*) AS n FROM item GROUP BY ALL),
  rules AS (SELECT x.attr || '=' || x.value AS context_id, y.attr AS attr, y.value AS value, count(*) AS support, count(*) / max(n) AS conf
            FROM item x JOIN item y ON x.r = y.r AND x.attr <> y.attr JOIN ctx ON ctx.attr = x.attr AND ctx.value = x.value GROUP BY ALL),
  prefs AS (SELECT w.context_id, w.attr, w.value AS winner, l.value AS loser, w.conf / (w.conf + l.conf) AS degree, w.support AS support
            FROM rules w JOIN rules l ON w.context_id = l.context_id AND w.attr = l.attr AND w.support > l.support WHERE w.conf >= 0.2)"""


def _offer_rules(spark, d):
    return preferences.rules(preferences.transactions(rel.offers(spark, d), rel.OFFER_ITEMS))


@register("rules_single_context", _OFFERS + " SELECT context_id, attr, value, support, round(conf, 6) AS conf FROM rules WHERE conf >= 0.2")
def rules_single_context(spark, d):
    return _offer_rules(spark, d).where("strong").select("context_id", "attr", "value", "support", F.round("conf", 6).alias("conf"))


@register("preferences_mined", _OFFERS + " SELECT context_id, attr, winner, loser, round(degree, 6) AS degree, support FROM prefs")
def preferences_mined(spark, d):
    return preferences.from_rules(_offer_rules(spark, d)).withColumn("degree", F.round("degree", 6))


@register("preference_classes", _OFFERS + " SELECT context_id, count(*) AS n_prefs, round(sum(degree), 6) AS degree_sum FROM prefs GROUP BY 1")
def preference_classes(spark, d):
    return preferences.classes(preferences.from_rules(_offer_rules(spark, d))).withColumn("degree_sum", F.round("degree_sum", 6))


# --- orders and clusters of the catalog ---


def _edges(spark, d, **options):
    found = preferences.rules(preferences.transactions(rel.sales(spark, d), engine.MENTIONED), min_conf=0.1)
    sigs = preferences.signatures(rel.catalog(spark, d), engine.MENTIONED)
    return preferences.edges(preferences.from_rules(found), sigs, engine.MENTIONED, **options), sigs


@register("signature_groups", CATALOG + " SELECT brand, kind, size_band, count(*) AS cnt, brand || '|' || kind || '|' || size_band AS sig FROM catalog GROUP BY ALL")
def signature_groups(spark, d):
    return preferences.signatures(rel.catalog(spark, d), engine.MENTIONED)




@register("greedy_order_signatures")
def greedy_order_signatures(spark, d):
    return ordering.greedy(*_edges(spark, d))


def _order_matrix(spark, d):
    return clustering.matrix(clustering.vectors(ordering.greedy(*_edges(spark, d))))


CENTRES = {
    "star_greedy_ratio": lambda m, l: clustering.star_greedy(m, l, "ratio"),
    "star_greedy_balanced": lambda m, l: clustering.star_greedy(m, l, "balanced"),
    "star_greedy_gap": lambda m, l: clustering.star_greedy(m, l, "gap"),
    "forward_greedy": clustering.forward_greedy,
    "farthest_first_groups": clustering.farthest_first,
}


def _centre_query(pick):
    def query(spark, d):
        ids, m = _order_matrix(spark, d)
        of = clustering.assign(m, pick(m, 8))
        rows = [(ids[i], ids[c], float(m[i, c])) for i, c in enumerate(of)]
        return _rows(spark, rows, "context_id string, rep_id string, distance double")

    return query


for _name, _pick in CENTRES.items():
    register(_name)(_centre_query(_pick))


@register("cluster_cost_ratio")
def cluster_cost_ratio(spark, d):
    """Cost of each algorithm against that of the planted centres; 600 orders of 300 items as published."""
    return study.cluster_noise(spark, CENTRES)


@register("cluster_cost_ratio_uneven")
def cluster_cost_ratio_uneven(spark, d):
    """The same with clusters of unequal size, at three noise levels and another seed."""
    return study.cluster_noise(spark, CENTRES, noises=(2, 16, 128), seeds=(5,), uneven=True)


@register("order_accuracy")
def order_accuracy(spark, d):
    """Orders of parts of some brands, whose hidden order is by what was sold of them."""
    return study.order_accuracy(spark, d)


# --- ranking ---


def _vector(spark, d):
    df = rel.catalog(spark, d)
    r = relax.rewrite(df, MOTIVATING, T, engine.DESCRIBING)
    return df, r, ranking.query_vector(df, r, engine.BINNED)


@register("ask")
def ask(spark, d):
    return engine.ask(rel.catalog(spark, d), rel.sales(spark, d), MOTIVATING, T, "p_partkey", 10)


# --- baselines and study ---


@register("shuffle_rank", "SELECT p_partkey FROM part ORDER BY md5('1' || CAST(p_partkey AS VARCHAR)), p_partkey LIMIT 10")
def shuffle_rank(spark, d):
    return baselines.shuffle_rank(rel.catalog(spark, d), "p_partkey", 10).select("p_partkey")


_FD = ["brand", "kind", "trait", "noun", "size_band", "size", "price"]


@register(
    "approx_fds",
    CATALOG
    + " UNION ALL ".join(
        f" SELECT '{x}' AS lhs, '{y}' AS rhs, round(1 - sum(m) / (SELECT count(*) FROM catalog), 6) AS error FROM (SELECT {x}, max(c) AS m FROM (SELECT {x}, {y}, count(*) AS c FROM catalog GROUP BY ALL) GROUP BY {x})"
        for x in _FD
        for y in _FD
        if x != y
    ),
)
def approx_fds(spark, d):
    return baselines.approx_fds(rel.catalog(spark, d), _FD).withColumn("error", F.round("error", 6))


@register(
    "approx_keys",
    CATALOG
    + " UNION ALL ".join(
        f" SELECT '{','.join(s)}' AS attrs, round(1 - count(DISTINCT ({', '.join(s)})) / count(*), 6) AS error FROM catalog"
        for s in [(x,) for x in _FD] + [(x, y) for i, x in enumerate(_FD) for y in _FD[i + 1 :]]
    ),
)
def approx_keys(spark, d):
    return baselines.approx_keys(rel.catalog(spark, d), _FD).withColumn("error", F.round("error", 6))


@register("study")
def study_query(spark, d):
    """Recall, ranking precision and overlap of every method for 15 queries of simulated buyers."""
    return study.run(spark, d)


@register("online_time")
def online_time(spark, d):
    """Seconds of the phases, and of a query over growing numbers of representatives."""
    return study.online_time(spark, d)


@register("ablations")
def ablations(spark, d):
    return study.ablations(spark, d)


@register(
    "half_life_raw",
    "SELECT o_orderpriority AS query_id, round(sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END / pow(2, (r - 1) / 9.0)), 6) AS raw FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 30 GROUP BY 1",
)
def half_life_raw(spark, d):
    by = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    ranked = rel.table(spark, d, "orders").withColumn("rank", F.row_number().over(by)).where("rank <= 30")
    gain = half_life_gain((F.col("o_orderstatus") == "F").cast("int"), F.col("rank"))
    return ranked.groupBy(F.col("o_orderpriority").alias("query_id")).agg(F.round(F.sum(gain), 6).alias("raw"))


@register(
    "embeddings_cosine",
    "SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS cos FROM embeddings a JOIN (SELECT embedding FROM embeddings WHERE vec_id = 0) b ON TRUE",
)
def embeddings_cosine(spark, d):
    vectors = rel.table(spark, d, "embeddings")
    first = vectors.where("vec_id = 0").first()["embedding"]
    q = F.array(*map(F.lit, first))
    return vectors.select("vec_id", F.round(cosine(F.col("embedding"), q), 6).alias("cos"))


# --- streams ---


@register("stream_tumbling", "SELECT event_type, CAST(time_bucket(INTERVAL 1 HOUR, ts) AS VARCHAR) AS start, count(*) AS cnt FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    return counters.tumbling(spark, d)


@register("stream_av_counts", "SELECT event_type AS value, count(*) AS cnt, round(sum(value), 4) AS s1 FROM events GROUP BY 1")
def stream_av_counts(spark, d):
    return counters.av_counts(spark, d)
