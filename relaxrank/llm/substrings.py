"""Removal of repeated long strings, judged with suffix arrays.

A byte goes if a ``length``-byte string that covers it also starts anywhere else, in the same document or another.
Equal strings lie in runs of one key (see ``anchors``). Keys that occur once are done with, unless the
run's own least gram occurs in it twice. Where all runs of a key hold the same bytes, all their strings are repeated. The other runs' bytes are gathered by key, one of each content,
and sorted there by a two-stage suffix sort; neighbours with a common prefix of ``length`` bytes are repeated strings.
A key with more than ``most`` different contents isn't gathered: one run of each content is cut into parts by where the
least gram lies in its strings (see ``WIDTHS``), and the parts are grouped, told apart and sorted in the same way. Parts
inside a passage that many documents share become equal, parts with something of their own become single, so after the
finest cut nothing is left to gather. No task holds an unbounded group and no string is left out.

Texts meet their marks by the first half of their SHA-256; documents with one text share its marks.

Defined results: null text counts as empty; texts shorter than ``length`` keep all bytes; repeated rows count as
separate documents, so their strings are repeated; null ids and further columns change nothing.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relaxrank.llm.anchors import GRAM, least_grams, runs
from relaxrank.llm.common import staged
from relaxrank.llm.suffixes import repeated_starts

RUN = "doc_id {id}, tk binary, key long, c1 long, c2 long, first long, starts int, ties boolean, anchor long"


def text_key(text: Column) -> Column:
    return F.substring(F.unhex(F.sha2(F.coalesce(text, F.lit("")), 256)), 1, 16)


def _halves(digests: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """128-bit hashes as two columns of longs, which Spark compares and groups without objects."""
    both = np.frombuffer(b"".join(digests), ">i8").astype(np.int64).reshape(-1, 2)
    return both[:, 0].copy(), both[:, 1].copy()


def find_runs(docs: DataFrame, doc_id: str, text: str, length: int, gram: int = GRAM) -> DataFrame:
    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).where(F.octet_length("text") >= length)
    kind = own.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, tk, digests, cols = [], [], [], ([], [], [], [])
            for i, t in enumerate(batch.column(1).to_pylist()):
                data = t.encode("utf-8", "surrogatepass")
                first, count, key, ties = runs(np.frombuffer(data, np.uint8), length, gram)
                row += [i] * len(first)
                tk += [hashlib.sha256(data).digest()[:16]] * len(first)
                digests += [xxhash.xxh3_128_digest(data[a : a + n + length - 1]) for a, n in zip(first.tolist(), count.tolist(), strict=True)]
                for c, v in zip(cols, (key.view(np.int64), first, count.astype(np.int32), ties), strict=True):
                    c.append(v)
            key, first, count, ties = [pa.array(np.concatenate(c)) for c in cols]
            made = [key, *map(pa.array, _halves(digests)), first, count, ties, key]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row, pa.int64())), pa.array(tk, pa.binary()), *made], names=["doc_id", "tk", "key", "c1", "c2", "first", "starts", "ties", "anchor"])

    return own.mapInArrow(run, RUN.format(id=kind))


def _segments(length: int):
    """Bytes of the chosen runs of a text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [], [])
            for t, chosen in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                data = t.encode("utf-8", "surrogatepass")
                for c in chosen:
                    part = data[c["first"] : c["first"] + c["starts"] + length - 1]
                    for o, v in zip(out, (c["key"], c["c1"], c["c2"], c["starts"], c["n"], part), strict=True):
                        o.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["key", "c1", "c2", "starts", "n", "part"])

    return run


def _spans_of(mark: np.ndarray) -> list[dict[str, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], mark.view(np.int8), [0]])))
    return [{"a": a, "b": b} for a, b in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True)]


_SPANS = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))


def _judge(length: int, batch_bytes: int = 1 << 21):
    """Suffix arrays over whole keys (rows sorted by key): the starts of each content that begin a repeated string."""

    def judged(rows: list[tuple]) -> pa.RecordBatch:
        marks = repeated_starts([r[5] for r in rows], [r[3] for r in rows], length)
        found = []
        for r, m in zip(rows, marks, strict=True):
            m = np.ones(r[3], dtype=bool) if r[4] > 1 else m  # the content itself occurs again
            if m.any():
                found.append((*r[:3], _spans_of(m)))
        return pa.RecordBatch.from_arrays([*[pa.array([f[i] for f in found], pa.int64()) for i in range(3)], pa.array([f[3] for f in found], _SPANS)], names=["key", "c1", "c2", "spans"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole: list[tuple] = []  # rows of complete keys, not yet judged
        group: dict[tuple, tuple] = {}  # rows of the key at hand, one of each content
        size = 0
        for batch in batches:
            for r in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if group and r[0] != next(iter(group.values()))[0]:
                    whole += group.values()
                    size += sum(len(x[5]) for x in group.values())
                    group = {}
                    if size > batch_bytes:
                        yield judged(whole)
                        whole, size = [], 0
                group.setdefault(r[1:3], r)
        whole += group.values()
        if whole:
            yield judged(whole)

    return run


def _parts(length: int, gram: int, width: int):
    """The chosen runs cut into parts whose strings lie alike round their first least gram, to within ``width`` starts.

    A string with its least gram ``a`` bytes in has a // width for its part, and shares with all strings of that part the
    bytes that each of them must hold round the gram. These bytes are the part's key, so equal strings meet again.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reach = length - gram
        for batch in batches:
            for row, t, tk, chosen in zip(range(batch.num_rows), *[c.to_pylist() for c in batch.columns[1:]], strict=True):
                data = t.encode("utf-8", "surrogatepass")
                keys, contents, firsts, counts = [], [], [], []
                for c in chosen:
                    own = data[c["first"] : c["first"] + c["starts"] + length - 1]
                    anchors = least_grams(np.frombuffer(own, np.uint8), gram, c["anchor"])
                    starts = np.arange(c["starts"])
                    at = anchors[np.searchsorted(anchors, starts)]
                    part = (at - starts) // width
                    edge = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (part[1:] != part[:-1])]))
                    ends = np.concatenate([edge[1:], [len(starts)]])
                    for s, e, g, p in zip(edge.tolist(), ends.tolist(), at[edge].tolist(), part[edge].tolist(), strict=True):
                        core = own[g - p * width : g + length - min(reach, p * width + width - 1)]
                        keys.append(xxhash.xxh3_64_intdigest(core, seed=p))
                        contents.append(xxhash.xxh3_128_digest(own[s : e + length - 1]))
                        firsts.append(c["first"] + s)
                        counts.append(e - s)
                n = len(keys)
                made = [np.array(keys, np.uint64).view(np.int64), *_halves(contents), np.array(firsts, np.int64), np.array(counts, np.int32)]
                anchor = [c["anchor"] for c in chosen]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([row] * n, pa.int64())), pa.array([tk] * n, pa.binary()), *map(pa.array, made), pa.array(np.zeros(n, bool)), pa.array([anchor[0] if anchor else 0] * n, pa.int64())], names=["doc_id", "tk", "key", "c1", "c2", "first", "starts", "ties", "anchor"])

    return run


#: Starts in the parts that a key with too many contents is cut into, finer each time; parts of one start end it.
WIDTHS = (32, 4, 1)


def repeated_spans(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", length: int = 400, gram: int = GRAM, most: int = 1024, widths: tuple[int, ...] = WIDTHS) -> DataFrame:
    """(tk, a, b): bytes [a, b) of the text with key tk that repeated strings cover. Spans may overlap."""
    level = staged(find_runs(docs, doc_id, text, length, gram))
    kind = level.schema["doc_id"].dataType.simpleString()
    texts = docs.select(F.col(doc_id).alias("doc"), F.col(text).alias("text"), text_key(F.col(text)).alias("k")).where(F.octet_length("text") >= length)
    here = (F.col("k") == F.col("tk")) & F.col("doc").eqNullSafe(F.col("doc_id"))
    end = F.col("first") + F.col("starts") + (length - 1)
    out = None
    for width in (*widths, None):
        one = (F.min("c1") == F.max("c1")) & (F.min("c2") == F.max("c2"))
        groups = level.groupBy("key").agg(F.count("*").alias("times"), one.alias("one"), F.bool_or("ties").alias("ties")).where("times > 1 or ties")
        again = staged(level.drop("ties").join(groups.select("key", (F.col("ties") | ~F.col("one")).alias("mixed")), "key"), level)
        mixed = again.where("mixed")
        contents = staged(mixed.groupBy("key", "c1", "c2").agg(F.count("*").alias("n"), F.min(F.struct("tk", "doc_id", "first", "starts", "anchor")).alias("at")).select("key", "c1", "c2", "n", "at.*"))
        hot = contents.groupBy("key").count().where(F.col("count") > most).select("key")
        if width is None or not hot.limit(1).count():
            usual, hot = contents, None
        else:
            hot = staged(hot)
            usual = contents.join(hot, "key", "left_anti")
        chosen = usual.groupBy("tk", "doc_id").agg(F.collect_list(F.struct("key", "c1", "c2", "first", "starts", "n")).alias("chosen"))
        parts = texts.join(chosen, here).select("text", "chosen").mapInArrow(_segments(length), "key long, c1 long, c2 long, starts int, n long, part binary")
        spans = staged(parts.repartition("key").sortWithinPartitions("key").mapInArrow(_judge(length), "key long, c1 long, c2 long, spans array<struct<a:int,b:int>>"))
        met = mixed.select("tk", "key", "c1", "c2", "first").join(spans, ["key", "c1", "c2"]).select("tk", "first", F.explode("spans").alias("s"))
        found = again.where("not mixed").select("tk", F.col("first").alias("a"), end.alias("b"))
        found = found.unionByName(met.select("tk", (F.col("first") + F.col("s.a")).alias("a"), (F.col("first") + F.col("s.b") + (length - 1)).alias("b")))
        if hot is not None:
            # contents that occur again are repeated as they stand; one of each is cut up and compared with all others
            twice = contents.join(hot, "key", "left_semi").where("n > 1").select("key", "c1", "c2")
            found = found.unionByName(mixed.join(twice, ["key", "c1", "c2"], "left_semi").select("tk", F.col("first").alias("a"), end.alias("b")))
        out = found if out is None else out.unionByName(found)
        if hot is None:
            return out
        runs_of = contents.join(hot, "key", "left_semi").groupBy("tk", "doc_id", "anchor").agg(F.collect_list(F.struct("first", "starts", "anchor")).alias("chosen"))
        level = texts.join(runs_of, here).select("doc_id", "text", "tk", "chosen").mapInArrow(_parts(length, gram, width), RUN.format(id=kind))
        level = staged(level.dropDuplicates(["tk", "key", "first"]))
    return out


def _merged(spans: list[dict[str, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted((s["a"], s["b"]) for s in spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _keep(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    edges = [0, *[x for s in spans for x in s], len(data)]
    return b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True))


def removal_report(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", length: int = 400, gram: int = GRAM) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every document."""
    spans = repeated_spans(docs, doc_id=doc_id, text=text, length=length, gram=gram)
    marks = staged(spans.groupBy("tk").agg(F.collect_set(F.struct("a", "b")).alias("spans")))
    every = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text")).withColumn("k", text_key(F.col("text")))
    every = every.select("doc_id", "text", "k", F.octet_length("text").cast("long").alias("n_bytes"))

    def report(texts: pd.Series, spans: pd.Series) -> pd.DataFrame:
        out = []
        for t, s in zip(texts, spans, strict=True):
            own = _merged([x if isinstance(x, dict) else x.asDict() for x in s])
            out.append((sum(b - a for a, b in own), len(own), hashlib.sha256(_keep(t.encode("utf-8", "surrogatepass"), own)).hexdigest()))
        return pd.DataFrame(out, columns=["n_removed", "n_spans", "kept_sha256"])

    judged = F.pandas_udf(report, "n_removed long, n_spans long, kept_sha256 string")
    marked = every.join(marks, F.col("k") == F.col("tk")).select("doc_id", "n_bytes", judged("text", "spans").alias("r")).select("doc_id", "n_bytes", "r.*")
    clean = every.join(marks.select("tk"), F.col("k") == F.col("tk"), "left_anti").select("doc_id", "n_bytes", F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.sha2("text", 256).alias("kept_sha256"))
    return marked.unionByName(clean)


def remove_repeats(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", length: int = 400, gram: int = GRAM) -> DataFrame:
    """``docs`` with repeated strings cut out of ``text`` (bytes that no longer make a character become U+FFFD)."""
    from relaxrank.llm.common import fresh

    spans = repeated_spans(docs, doc_id=doc_id, text=text, length=length, gram=gram)
    key, marks = fresh(docs, "text_key"), fresh(docs, "marks")
    by_text = staged(spans.groupBy("tk").agg(F.collect_set(F.struct("a", "b")).alias("spans"))).select(F.col("tk").alias(key), F.col("spans").alias(marks))

    def cut(texts: pd.Series, spans: pd.Series) -> pd.Series:
        out = []
        for t, s in zip(texts, spans, strict=True):
            own = _merged([x if isinstance(x, dict) else x.asDict() for x in s]) if s is not None else []
            out.append(_keep(t.encode("utf-8", "surrogatepass"), own).decode("utf-8", "replace") if own else t)
        return pd.Series(out, dtype=object)

    joined = docs.withColumn(key, text_key(F.col(text))).join(by_text, key, "left")
    return joined.withColumn(text, F.when(F.col(marks).isNotNull(), F.pandas_udf(cut, "string")(F.col(text), F.col(marks))).otherwise(F.col(text))).select(*[F.col(f"`{c}`") for c in docs.columns])
