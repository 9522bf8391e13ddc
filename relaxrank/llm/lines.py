"""Line deduplication by overlapping windows of three consecutive lines.

A window that has occurred before, in the order of documents (by id, then by a hash of the text) and lines, is a later
occurrence, and all the lines that later occurrences cover go. First occurrences are found by one aggregation with a
partial minimum per window, so a window that a third of all documents hold is no burden to one task; the join back to
the occurrences is one that Spark can split where a window is very frequent.

Defined results: null text has no lines; texts of fewer than three lines have no window and stay whole; lines are
compared exactly, blank ones too; rows that agree in id and text are one document and get one decision; further
columns stay as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relaxrank.llm.common import fresh, staged

WINDOW = 3


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def later_occurrences(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """doc_id, mark (hash of the text) and pos (first line, from 0) of every window that has occurred before."""
    own = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(text).alias("mark"), _lines(F.col(text)).alias("lines")).where(F.size("lines") >= window)
    at = lambda i: [F.get("lines", i + k) for k in range(window)]
    spans = F.transform(F.sequence(F.lit(0), F.size("lines") - window), lambda i: F.struct(i.alias("pos"), F.xxhash64(F.lit(1), *at(i)).alias("a"), F.xxhash64(F.lit(2), *at(i)).alias("b")))
    met = staged(own.select("doc_id", "mark", F.inline(spans)).distinct())
    first = met.groupBy("a", "b").agg(F.count("*").alias("times"), F.min(F.struct("doc_id", "mark", "pos")).alias("first")).where("times > 1").select("a", "b", "first")
    return met.join(first, ["a", "b"]).where(~F.struct("doc_id", "mark", "pos").eqNullSafe(F.col("first"))).select("doc_id", "mark", "pos")


def _kept(window: int):
    def run(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.DataFrame]:
        for texts, starts in parts:
            out = []
            for t, s in zip(texts, starts, strict=True):
                if t is None:
                    out.append((0, 0, None))
                    continue
                lines = t.split("\n")
                gone = {i + k for i in (s if s is not None else ()) for k in range(window)}
                out.append((len(lines), len(gone), "\n".join(x for i, x in enumerate(lines) if i not in gone) if gone else t))
            yield pd.DataFrame(out, columns=["n_lines", "n_removed", "kept"])

    run.__annotations__ = {"parts": Iterator[tuple[pd.Series, pd.Series]], "return": Iterator[pd.DataFrame]}
    return F.pandas_udf(run, "n_lines long, n_removed long, kept string")


def dedup_lines(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """``docs`` with ``text`` cut to the kept lines, and n_lines and n_removed (named afresh on a clash)."""
    later = later_occurrences(docs, doc_id=doc_id, text=text, window=window)
    names = {n: fresh(docs, n) for n in ("mark_", "id_", "starts_", "kept_", "n_lines", "n_removed")}
    marks = later.groupBy("doc_id", "mark").agg(F.collect_set("pos").alias(names["starts_"])).withColumnsRenamed({"doc_id": names["id_"], "mark": names["mark_"]})
    joined = docs.join(marks, F.xxhash64(docs[text]).eqNullSafe(F.col(names["mark_"])) & docs[doc_id].eqNullSafe(F.col(names["id_"])), "left")
    out = joined.withColumn(names["kept_"], _kept(window)(F.col(text), F.col(names["starts_"])))
    columns = [F.col(f"{names['kept_']}.kept").alias(c) if c == text else F.col(f"`{c}`") for c in docs.columns]
    return out.select(*columns, F.col(f"{names['kept_']}.n_lines").alias(names["n_lines"]), F.col(f"{names['kept_']}.n_removed").alias(names["n_removed"]))
