"""The offline and online phases put together."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from relaxrank.model import Query
from relaxrank.operators import clustering, ordering, preferences, ranking, relax
from relaxrank.sources.staging import save_model

#: Attributes that preferences of the catalog are about, and those that describe its values.
MENTIONED = ["brand", "kind", "size_band"]
DESCRIBING = ["brand", "kind", "trait", "noun", "size_band", "price_band"]
#: Condition attributes whose preference contexts speak of bins.
BINNED = {"price": "price_band", "size": "size_band"}


@dataclass
class Model:
    """What the offline phase leaves: orders of all contexts, and the representative of each."""

    prefs: DataFrame
    orders: DataFrame
    groups: DataFrame
    representatives: list[str]


def learn(
    workload: DataFrame,
    relation: DataFrame,
    representatives: int | None = 8,
    attrs: list[str] = MENTIONED,
    min_conf: float = 0.1,
    use_degree: bool = True,
    combine: str = "sum",
    size_rule: str = "balanced",
) -> Model:
    """Mine preferences, order the relation's groups per context and pick representative orders.

    ``representatives`` None keeps all orders.
    """
    found = preferences.rules(preferences.transactions(workload, attrs), min_conf=min_conf)
    prefs = save_model(preferences.from_rules(found))
    sigs = preferences.signatures(relation, attrs)
    orders = save_model(ordering.greedy(preferences.edges(prefs, sigs, attrs, combine, use_degree), sigs))
    ids, d = clustering.matrix(clustering.vectors(orders))
    if not ids:
        raise ValueError("no preference reaches the confidence asked for")
    everyone = range(len(ids))
    centres = list(everyone) if representatives is None else clustering.star_greedy(d, representatives, size_rule)
    of = clustering.assign(d, centres)
    spark = relation.sparkSession
    groups = spark.createDataFrame([(ids[i], ids[of[i]]) for i in everyone], "context_id string, rep_id string")
    return Model(prefs, orders, groups, [ids[c] for c in centres])


def rank(relation: DataFrame, r: relax.Relaxation, model: Model, key: str, k: int, attrs: list[str] = MENTIONED, bins: dict[str, str] = BINNED, values: DataFrame | None = None) -> DataFrame:
    """The ``k`` best answers of a rewritten query. ``values`` holds all values of each attribute, where that is known."""
    vector = save_model(ranking.query_vector(relation if values is None else values, r, bins))
    sims = ranking.group_similarity(ranking.context_similarity(vector, model.prefs), model.groups)
    scores = ranking.group_scores(model.orders, sims)
    return ranking.topk_scan(relax.answer(relation, r), scores, attrs, key, k)


def ask(relation: DataFrame, workload: DataFrame, query: Query, threshold: float, key: str, k: int) -> DataFrame:
    r = relax.rewrite(relation, query, threshold, DESCRIBING)
    return rank(relation, r, learn(workload, relation), key, k)
