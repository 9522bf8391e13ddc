"""Benchmark decontamination: a broadcast hash set of the benchmark's word windows, scanned against all texts.

Words are runs of ASCII letters, digits and all non-ASCII bytes, A-Z lower-cased. A window is ``width``
consecutive words of an item; an item of fewer words is one window of its own length; one without words has none.

The benchmark's words get numbers. A text's words are looked up in that vocabulary (0: not in it), so a window can
only lie in a run of known words. Candidate windows are found by a rolling hash over the numbers, then verified
word by word. The windows are broadcast in blocks of about ``block_bytes`` of benchmark text, at most ``MAX_BLOCKS`` in
one pass over the documents; a larger benchmark takes further passes, whose marks are joined by text. So the size that a
driver or task holds is bounded whatever the benchmark's size, and no window is left out.

Defined results: null or empty text has no words and no hit; repeated rows are each judged alike; an empty benchmark
hits nothing; an item without text or words is never reported; windows of an item whose id is null count as hits and
contaminate, but give no item; further columns of either table are ignored or kept
as the caller's function says.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.llm.common import fresh, staged

WIDTH = 10
_SEPARATORS = bytes(32 if i < 0x80 and not (0x30 <= i <= 0x39 or 0x61 <= i <= 0x7A) else i for i in range(256))
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)


def words(text: str | None) -> list[bytes]:
    return [] if text is None else text.encode("utf-8", "surrogatepass").lower().translate(_SEPARATORS).split()


@dataclass
class Windows:
    """Windows of one block of items, by length: sorted hashes, and per hash the word numbers and the items."""

    vocabulary: dict[bytes, int]
    by_length: dict[int, tuple[np.ndarray, list[dict[tuple[int, ...], tuple[str, ...]]]]]


def _rolling(ids: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros(max(0, len(ids) - width + 1), dtype=np.uint64)
    for j in range(width):
        out *= _BASE
        out += ids[j : j + len(out)]
    return out ^ (out >> np.uint64(31))


def build_windows(items: list[tuple[object, str | None]], width: int = WIDTH) -> Windows:
    vocabulary: dict[bytes, int] = {}
    found: dict[int, dict[tuple[int, ...], set[str]]] = defaultdict(lambda: defaultdict(set))
    for item, text in items:
        own = [vocabulary.setdefault(w, len(vocabulary) + 1) for w in words(text)]
        if not own:
            continue
        n = min(width, len(own))
        for i in range(len(own) - n + 1):
            found[n][tuple(own[i : i + n])].update(() if item is None else (str(item),))
    by_length = {}
    for n, windows in found.items():
        hashed: dict[int, dict[tuple[int, ...], tuple[str, ...]]] = defaultdict(dict)
        for w, items_of in windows.items():
            hashed[int(_rolling(np.array(w, dtype=np.uint64), n)[0])][w] = tuple(sorted(items_of))
        keys = sorted(hashed)
        by_length[n] = (np.array(keys, dtype=np.uint64), [hashed[k] for k in keys])
    return Windows(vocabulary, by_length)


def scan(texts: list[str | None], blocks: list[Windows]) -> list[tuple[int, np.ndarray, set[str]]]:
    """For each text: number of words, which words are hit, and the items whose windows occur."""
    out = []
    for text in texts:
        own = words(text)
        hit, items = np.zeros(len(own) + 1, dtype=np.int32), set()
        for block in blocks:
            get = block.vocabulary.get
            ids = np.fromiter((get(w, 0) for w in own), dtype=np.uint64, count=len(own))
            known = ids != 0
            if not known.any():
                continue
            run = np.concatenate([[0], np.cumsum(known)])
            for n, (keys, windows) in block.by_length.items():
                if len(own) < n:
                    continue
                at = np.flatnonzero(run[n:] - run[:-n] == n)
                if not len(at):
                    continue
                hashes = np.zeros(len(at), dtype=np.uint64)
                for j in range(n):
                    hashes *= _BASE
                    hashes += ids[at + j]
                hashes ^= hashes >> np.uint64(31)
                place = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
                for i, k in zip(at[same := keys[place] == hashes].tolist(), place[same].tolist(), strict=True):
                    if (of := windows[k].get(tuple(ids[i : i + n].tolist()))) is not None:
                        items.update(of)
                        hit[i] += 1
                        hit[i + n] -= 1
        out.append((len(own), np.cumsum(hit[:-1]) > 0, items))
    return out


def benchmark_blocks(benchmark: DataFrame, item_id: str, text: str, width: int = WIDTH, block_bytes: int = 16 << 20) -> Iterator[list[tuple[object, str | None]]]:
    """The items in blocks of bounded size, streamed partition by partition: the driver holds one block at a time."""
    block, size = [], 0
    for item, t in benchmark.select(F.col(item_id).cast("string"), text).toLocalIterator():
        block.append((item, t))
        size += len(t or "")
        if size > block_bytes:
            yield block
            block, size = [], 0
    if block:
        yield block


#: Blocks that one pass over the documents takes.
MAX_BLOCKS = 4


def _passes(benchmark: DataFrame, item_id: str, text: str, width: int, block_bytes: int, max_blocks: int) -> Iterator[list[Windows]]:
    """Windows for one pass after another; the driver holds those of one pass."""
    own: list[Windows] = []
    for items in benchmark_blocks(benchmark, item_id, text, width, block_bytes):
        if len(own) == max_blocks:
            yield own
            own = []
        own.append(build_windows(items, width))
    yield own


def _text_key(text: Column) -> Column:
    return F.substring(F.unhex(F.sha2(F.coalesce(text, F.lit("")), 256)), 1, 16)


def marks(docs: DataFrame, benchmark: DataFrame, *, text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WIDTH, block_bytes: int = 16 << 20, max_blocks: int = MAX_BLOCKS) -> DataFrame | list[Windows]:
    """The windows, where one pass holds them all; else ``tk, at, items`` of all texts that hold any: the numbers of the
    hit words and the items, of texts by the first half of their SHA-256."""
    session, found = docs.sparkSession, None
    first = None
    for blocks in _passes(benchmark, item_id, item_text, width, block_bytes, max_blocks):
        if first is None:
            first = blocks
            continue
        if found is None:
            found = _marked(session, docs, text, first)
        found = found.unionByName(_marked(session, docs, text, blocks))
    if found is None:
        return first or []
    flat = lambda c: F.array_distinct(F.flatten(F.collect_list(c)))
    return staged(found.groupBy("tk").agg(flat("at").alias("at"), flat("items").alias("items")))


def _marked(session: SparkSession, docs: DataFrame, text: str, blocks: list[Windows]) -> DataFrame:
    shared = session.sparkContext.broadcast(blocks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(k, h, i) for k, (_, h, i) in zip(batch.column(0).to_pylist(), scan(batch.column(1).to_pylist(), shared.value), strict=True) if h.any()]
            yield pa.RecordBatch.from_arrays(
                [pa.array([f[0] for f in found], pa.binary()), pa.array([np.flatnonzero(f[1]).tolist() for f in found], pa.list_(pa.int32())), pa.array([sorted(f[2]) for f in found], pa.list_(pa.string()))],
                names=["tk", "at", "items"],
            )

    own = docs.select(_text_key(F.col(text)).alias("tk"), F.col(text).alias("text")).where(F.col("text").isNotNull())
    out = staged(own.mapInArrow(run, "tk binary, at array<int>, items array<string>"))
    shared.unpersist()
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WIDTH, block_bytes: int = 16 << 20, max_blocks: int = MAX_BLOCKS) -> DataFrame:
    """Per document: n_words, n_hit, n_items, items_sha256, contaminated."""
    known = marks(docs, benchmark, text=text, item_id=item_id, item_text=item_text, width=width, block_bytes=block_bytes, max_blocks=max_blocks)
    one_pass = isinstance(known, list)
    shared = docs.sparkSession.sparkContext.broadcast(known if one_pass else [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = scan(batch.column(1).to_pylist(), shared.value)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([n for n, _, _ in found], pa.int64()),
                    pa.array([int(h.sum()) for _, h, _ in found], pa.int64()),
                    pa.array([len(i) for _, _, i in found], pa.int64()),
                    pa.array([hashlib.sha256(",".join(sorted(i)).encode()).hexdigest() for _, _, i in found], pa.string()),
                    pa.array([bool(h.any()) for _, h, _ in found], pa.bool_()),
                ],
                names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
            )

    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    kind = own.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
    if one_pass:
        return own.mapInArrow(run, schema)
    words_of = F.size(F.regexp_extract_all(F.col("text"), F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"), F.lit(0)))
    joined = own.withColumn("k", _text_key(F.col("text"))).join(known, F.col("k") == F.col("tk"), "left")
    names = F.array_join(F.array_sort(F.coalesce("items", F.array())), ",")
    return joined.select(
        "doc_id", F.coalesce(words_of, F.lit(0)).cast("long").alias("n_words"), F.coalesce(F.size("at"), F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"), F.sha2(names, 256).alias("items_sha256"), F.col("at").isNotNull().alias("contaminated"),
    )


def _cut(text: str, gone: list[int]) -> str:
    """The text without the words of these numbers; the gap between two kept words keeps the separator before the later."""
    raw = text.encode("utf-8", "surrogatepass")
    out, at, less = [], 0, set(gone)
    for k, m in enumerate(re.finditer(rb"[0-9A-Za-z\x80-\xff]+", raw)):
        if k not in less:
            out.append(raw[at : m.end()])
        at = m.end()
    out.append(raw[at:])
    return b"".join(out).decode("utf-8", "replace").strip()


def decontaminate(docs: DataFrame, benchmark: DataFrame, *, text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WIDTH, mode: str = "documents", max_hit_share: float = 0.0, block_bytes: int = 16 << 20, max_blocks: int = MAX_BLOCKS) -> DataFrame:
    """``mode="documents"``: drop documents of which more than ``max_hit_share`` of the words are hit;
    ``mode="spans"``: keep every document and cut the hit words out of ``text``. All columns of ``docs`` stay."""
    known = marks(docs, benchmark, text=text, item_id=item_id, item_text=item_text, width=width, block_bytes=block_bytes, max_blocks=max_blocks)
    at, key = fresh(docs, "hit_words"), fresh(docs, "text_key")
    if isinstance(known, list):
        shared = docs.sparkSession.sparkContext.broadcast(known)

        @F.pandas_udf("array<int>")
        def hits(texts: pd.Series) -> pd.Series:
            found = scan([t if isinstance(t, str) else None for t in texts], shared.value)
            return pd.Series([np.flatnonzero(h).tolist() for _, h, _ in found], dtype=object)

        marked = docs.withColumn(at, hits(F.col(f"`{text}`")))
    else:
        of = known.select(F.col("tk").alias(key), F.col("at").alias(at))
        marked = docs.withColumn(key, _text_key(F.col(f"`{text}`"))).join(of, key, "left").drop(key)
    if mode == "spans":

        @F.pandas_udf("string")
        def cut(texts: pd.Series, gone: pd.Series) -> pd.Series:
            return pd.Series([_cut(t, g) if isinstance(t, str) and g is not None and len(g) else t for t, g in zip(texts, gone, strict=True)], dtype=object)

        return marked.withColumn(text, cut(F.col(f"`{text}`"), F.col(at))).drop(at)
    total = F.size(F.regexp_extract_all(F.col(f"`{text}`"), F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"), F.lit(0)))
    over = F.size(at) > max_hit_share * total if max_hit_share > 0 else F.size(at) > 0
    return marked.where(~F.coalesce(over, F.lit(False))).drop(at)
