"""Toxicity by compression distance: windows of a text under a dictionary of toxic and one of ordinary text.

Both zstandard dictionaries hold the same base of ordinary text; the toxic one adds the words that toxic training
texts use in many different contexts and ordinary ones hardly ever, the ordinary one adds as many of the most common
ordinary words. A window is one word (long ones are cut) set into a fixed carrier sentence, so that what the two
compressed lengths differ by is due to the word alone and equal words need compressing once per worker.
A window counts as toxic where the toxic dictionary saves at least ``threshold`` bytes and needs at most ``residue``
bytes for the word, so that sharing a part with a toxic word isn't enough. Both bounds are calibrated on the training
words, and a text's score is the calibrated share of toxic training texts among those with its number and density of
toxic windows.

Defined results: null and empty texts have no window and get the score of texts without toxic windows; without
training labels every score is 0; repeated rows and further columns change nothing.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relaxrank.llm.common import staged

_LETTERS = bytes(i if i >= 0x80 or 0x61 <= i <= 0x7A else 32 for i in range(256))
#: A word longer than this is cut into windows of this many bytes.
LONGEST = 48


def windows(text: str | None) -> list[bytes]:
    """The letter runs of a text, lower-cased."""
    if not text:
        return []
    return text.lower().encode("utf-8", "surrogatepass").translate(_LETTERS).split()


@dataclass
class Model:
    base: bytes = b""
    toxic: bytes = b""
    ordinary: bytes = b""
    threshold: int = 3
    residue: int = 4
    weights: tuple[float, ...] = ()
    prior: float = 0.0
    level: int = 19
    lexicon: list[str] = field(default_factory=list)


class Gauge:
    """Bytes that the toxic dictionary saves on a word's window, remembered for the words met so far."""

    def __init__(self, model: Model, remember: int = 300_000):
        self.model, self.remember = model, remember
        params = zstandard.ZstdCompressionParameters.from_level(model.level, source_size=256, dict_size=len(model.base) + 8192, write_content_size=False, write_checksum=False, write_dict_id=False)
        self.sizes = []
        for extra in (model.ordinary, model.toxic):
            # the last bytes of a dictionary aren't indexed, so the words don't stand there
            d = zstandard.ZstdCompressionDict(model.base + extra + model.base[:32], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(compression_params=params)
            self.sizes.append(zstandard.ZstdCompressor(dict_data=d, compression_params=params).compress)
        tail = model.base[-96:]
        self.before, self.after = tail[:48], tail[48:]
        self.empty = len(self.sizes[1](self.before + b" " + self.after))
        self.known: dict[bytes, int] = {}

    def measure(self, word: bytes) -> tuple[int, int]:
        """(bytes saved, bytes that the toxic dictionary needs) of the word, or of its most telling part."""
        best = (-99, 99)
        for i in range(0, len(word), LONGEST):
            own = self.before + b" " + word[i : i + LONGEST] + b" " + self.after
            ordinary, toxic = (len(c(own)) for c in self.sizes)
            best = max(best, (ordinary - toxic, toxic - self.empty))
        return best

    def toxic(self, word: bytes) -> bool:
        if len(word) <= LONGEST:  # most words need too many bytes under the toxic dictionary, whatever the other says
            own = self.before + b" " + word + b" " + self.after
            most = len(self.sizes[1](own))
            return most - self.empty <= self.model.residue and len(self.sizes[0](own)) - most >= self.model.threshold
        saved, needed = self.measure(word)
        return saved >= self.model.threshold and needed <= self.model.residue

    def hits(self, words: list[bytes]) -> int:
        if len(self.known) > self.remember:
            self.known.clear()
        known, total = self.known, 0
        try:
            return sum(map(known.__getitem__, words))
        except KeyError:
            pass
        for w in words:
            v = known.get(w)
            if v is None:
                v = known[w] = int(self.toxic(w))
            total += v
        return total

    def features(self, text: str | None) -> tuple[int, int]:
        own = windows(text)
        return self.hits(own), len(own)


def _vector(hits: int, n: int) -> tuple[float, ...]:
    return (1.0, float(hits > 0), math.log1p(hits), math.log1p(1000.0 * hits / max(n, 20)))


def score(model: Model, hits: int, n: int) -> float:
    if not model.weights:
        return model.prior
    z = sum(w * x for w, x in zip(model.weights, _vector(hits, n), strict=True))
    return 1.0 / (1.0 + math.exp(-max(-30.0, min(30.0, z))))


def _fit(features: list[tuple[int, int]], labels: list[int], ridge: float = 1.0) -> tuple[float, ...]:
    """Logistic calibration by Newton steps; counts of toxic windows never lower a score."""
    x, y = np.array([_vector(*f) for f in features]), np.array(labels, dtype=float)
    active = [0, 1, 2, 3]
    while True:
        w = np.zeros(4)
        for _ in range(30):
            p = 1 / (1 + np.exp(-np.clip(x[:, active] @ w[active], -30, 30)))
            pull = ridge * w[active] * (np.array(active) > 0)
            hess = (x[:, active] * (p * (1 - p))[:, None]).T @ x[:, active] + np.diag(ridge * (np.array(active) > 0) + 1e-9)
            w[active] -= np.linalg.solve(hess, x[:, active].T @ (p - y) + pull)
        low = [i for i in active if i and w[i] < 0]
        if not low:
            return tuple(float(v) for v in w)
        active.remove(min(low, key=lambda i: w[i]))


def learn(train: DataFrame, *, text: str = "text", label: str = "label", base_bytes: int = 32 << 10, lexicon_bytes: int = 8192, min_contexts: int = 5, min_ratio: float = 8.0, max_fit_rows: int = 6000) -> Model:
    """Learn from labelled rows (text, label 0 or 1; nulls are left out). ``train`` is read once and written; give it bounded.

    A word's weight is the number of texts of a class that use it in a context (previous word, word, next word) which no
    other text has, so copies and near copies of one text don't add up, and one long text counts once.
    """
    rows = staged(train.where(F.col(text).isNotNull() & F.col(label).isin(0, 1)).select(F.col(text).alias("text"), F.col(label).cast("int").alias("label")))
    size = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if len(size) < 2:
        return Model(prior=float(size and max(size) or 0))
    clean = F.trim(F.regexp_replace(F.lower("text"), r"[\x00-\x60\x7B-\x7F]+", " "))
    words = rows.select("label", F.xxhash64("text").alias("of"), F.split(clean, " ").alias("w"))
    n = F.size("w")
    spans = F.transform(F.sequence(F.lit(1), n), lambda i: F.struct(F.element_at("w", i).alias("word"), F.xxhash64(F.when(i > 1, F.element_at("w", i - 1)), F.element_at("w", i), F.when(i < n, F.element_at("w", i + 1))).alias("at")))
    met = words.select("label", "of", F.explode(spans).alias("s")).select("label", "of", "s.*").where(F.col("word") != "")
    own = met.groupBy("word", "at").agg(F.min("of").alias("of"), F.max("of").alias("other"), F.max("label").alias("label")).where("of = other")
    counts = staged(own.groupBy("word", "of").agg(F.max("label").alias("label")).groupBy("word").agg(F.count_if(F.col("label") == 1).alias("toxic"), F.count_if(F.col("label") == 0).alias("ordinary")))
    odds = float(size[1]) / float(size[0])
    ratio = (F.col("toxic") + 0.0) / ((F.col("ordinary") + 0.5) * odds)
    found = counts.where((F.col("toxic") >= min_contexts) & (ratio >= min_ratio)).orderBy(F.desc("toxic"), "word").limit(lexicon_bytes // 4).collect()
    common = counts.where("toxic = 0 or ordinary > toxic").orderBy(F.desc("ordinary"), "word").limit(lexicon_bytes // 4).collect()
    # a word must be nearly as frequent as the strongest ones: rare words that one class happens to hold alone are many
    floor = max(min_contexts, 0.01 * (found[0]["toxic"] if found else 0))
    lexicon = [r["word"] for r in found if r["toxic"] >= floor]
    mark = F.xxhash64("text")
    share = min(1.0, base_bytes / 100 / max(1, size[0]))
    base = rows.where(F.col("label") == 0).where(F.pmod(mark, F.lit(1 << 20)) < share * (1 << 20)).select(mark.alias("m"), F.substring("text", 1, 1000).alias("t")).distinct().orderBy("m").limit(base_bytes // 100).collect()
    bad = {w.encode() for w in lexicon}
    text_of = b" ".join(w for r in base for w in windows(r["t"]) if w not in bad)[:base_bytes]
    # the words stand between spaces, the strongest last: the nearest offsets are the cheapest
    toxic = b" " + b"  ".join(w.encode() for w in reversed(lexicon)) + b" " if lexicon else b""
    ordinary = b" " + b"  ".join(r["word"].encode() for r in reversed(common))[: max(0, len(toxic) - 2)] + b" " if lexicon else b""
    model = Model(base=text_of, toxic=toxic[-lexicon_bytes:], ordinary=ordinary, lexicon=lexicon)
    model.threshold, model.residue = _bounds(model, [r["word"] for r in common] + [w.decode("utf-8", "replace") for w in set(text_of.split())])
    picked = rows.withColumn("m", F.xxhash64("text", "label")).where(F.pmod("m", F.lit(1 << 20)) < _share(rows.count(), max_fit_rows) * (1 << 20))
    fitted = picked.select("label", _features(model)(F.col("text")).alias("f")).select("label", "f.hits", "f.n").collect()
    model.weights = _fit([(r["hits"], r["n"]) for r in fitted], [r["label"] for r in fitted]) if len({r["label"] for r in fitted}) == 2 else ()
    model.prior = float(np.mean([r["label"] for r in fitted])) if fitted else 0.0
    return model


def _share(n: int, most: int) -> float:
    return min(1.0, most / max(1, n))


def _bounds(model: Model, ordinary: list[str]) -> tuple[int, int]:
    """The pair of bounds that keeps most toxic training words and, among those pairs, the fewest ordinary ones."""
    gauge = Gauge(model)
    plain = np.array([gauge.measure(w.encode()) for w in dict.fromkeys(ordinary) if w] or [(0, 99)])
    toxic = np.array([gauge.measure(w.encode()) for w in model.lexicon] or [(99, 0)])
    kept = lambda x, t, r: float(np.mean((x[:, 0] >= t) & (x[:, 1] <= r)))
    return max(((t, r) for t in range(1, 9) for r in range(2, 9)), key=lambda b: (kept(toxic, *b) - 20 * kept(plain, *b), b[0], -b[1]))


def _features(model: Model):
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        gauge = Gauge(model)
        for texts in parts:
            yield pd.DataFrame([gauge.features(t if isinstance(t, str) else None) for t in texts], columns=["hits", "n"])

    run.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.DataFrame]}
    return F.pandas_udf(run, "hits int, n int")


def scorer(model: Model):
    """Pandas UDF: score of a text."""

    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        gauge = Gauge(model)
        for texts in parts:
            yield pd.Series([score(model, *gauge.features(t if isinstance(t, str) else None)) for t in texts], dtype=float)

    run.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.Series]}
    return F.pandas_udf(run, "double")


def labelled(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", max_rows: int = 6000) -> DataFrame:
    """At most about ``max_rows`` labelled texts, drawn by a hash of the id: the one bounded sample that is learnt from."""
    known = labels.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("__id"), F.col(label).alias("label"))
    share = _share(known.count(), max_rows)
    drawn = known.where(F.pmod(F.xxhash64(F.col("__id").cast("string")), F.lit(1 << 20)) < share * (1 << 20))
    return docs.select(F.col(doc_id).alias("__doc"), F.col(text).alias("text")).join(F.broadcast(drawn), F.col("__doc") == F.col("__id")).select("text", "label")
