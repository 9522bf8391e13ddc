"""Approximate nearest neighbours by inner product: inverted lists of coarse centroids, residuals in product-quantised
codes, asymmetric distance tables, and exact reranking.

The coarse centroids and the code books are fitted on a sample of at most ``sample_rows`` vectors; every vector is
indexed. A list is dealt out in chunks of at most about ``chunk_rows`` vectors, so a list that holds a third of all
vectors is searched by many tasks. A query goes to the chunks of the lists whose centroids have the largest inner
product with it: as many as held ``aim`` of the nearest neighbours within the sample (see ``probes_for``), at least
``probes`` of them and as many as hold ``enough`` vectors. Each
chunk ranks its vectors by the query's table against the codes and reranks on the vectors themselves all that come
within ``slack`` times the codes' error of the k-th, however many these are (near copies have equal codes). It returns
its k best, and the k best of all chunks are the answer.

Defined results: vectors that are null, zero, of another length than most, or that hold null or non-finite components
take no part, nor do null ids; rows with the query's own id are its own; ties go to the smaller id, also among equal
codes; a query id that occurs twice is one query (its smallest vector); an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from relaxrank.llm.common import staged


@dataclass
class Index:
    centroids: np.ndarray  # (lists, dim)
    books: np.ndarray  # (parts, codes, dim / parts)
    error: float = 0.0  # root mean square error of a table's inner product with a vector of length 1

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lists = nearest(x, self.centroids)
        rest = x - self.centroids[lists]
        width = self.books.shape[2]
        codes = [nearest(rest[:, p * width : (p + 1) * width], self.books[p]) for p in range(len(self.books))]
        return lists, np.stack(codes, axis=1).astype(np.uint8)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(parts, codes): inner products of a query's parts with the code words."""
        return np.einsum("pcw,pw->pc", self.books, q.reshape(len(self.books), -1))


def nearest(x: np.ndarray, to: np.ndarray, block: int = 4096) -> np.ndarray:
    half = (to**2).sum(axis=1) / 2
    return np.concatenate([np.argmax(x[i : i + block] @ to.T - half, axis=1) for i in range(0, len(x), block)] or [np.empty(0, dtype=np.int64)])


def k_means(x: np.ndarray, k: int, seed: int, rounds: int = 12) -> np.ndarray:
    rng = np.random.default_rng(seed)
    own = np.unique(x, axis=0)
    k = min(k, len(own))
    centres = own[rng.choice(len(own), k, replace=False)].astype(np.float64)
    for _ in range(rounds):
        at = nearest(x, centres)
        count = np.bincount(at, minlength=k)
        total = np.zeros_like(centres)
        np.add.at(total, at, x)
        full = count > 0
        centres[full] = total[full] / count[full, None]
        if not full.all():  # an empty centre moves to a point of the largest cluster
            big = np.flatnonzero(at == count.argmax())
            centres[~full] = x[rng.choice(big, int((~full).sum()))] + rng.normal(0, 1e-6, (int((~full).sum()), x.shape[1]))
    return centres


def fit(sample: np.ndarray, lists: int, part_width: int = 4, codes: int = 256, seed: int = 7) -> Index:
    dim = sample.shape[1]
    width = next(w for w in range(min(part_width, dim), 0, -1) if dim % w == 0)
    centres = k_means(sample, lists, seed)
    rest = sample - centres[nearest(sample, centres)]
    books = [k_means(rest[:, i : i + width], codes, seed + 1 + i, 8) for i in range(0, dim, width)]
    most = max(len(b) for b in books)
    index = Index(centres, np.stack([np.concatenate([b, np.repeat(b[:1], most - len(b), axis=0)]) for b in books]))
    at, codes = index.encode(sample)
    back = centres[at] + np.concatenate([index.books[p][codes[:, p]] for p in range(codes.shape[1])], axis=1)
    index.error = float(np.sqrt(((sample - back) ** 2).mean()))
    return index


def probes_for(sample: np.ndarray, index: Index, k: int, aim: float, asks: int = 400, seed: int = 7) -> int:
    """The number of lists that a query must go to for a share ``aim`` of its ``k`` nearest, measured on the sample: exact
    neighbours of ``asks`` of its vectors among all of them, and the place of their lists in each query's order."""
    rng = np.random.default_rng(seed)
    at = nearest(sample, index.centroids)
    own = rng.choice(len(sample), min(asks, len(sample)), replace=False)
    places = []
    for lo in range(0, len(own), 64):
        q = sample[own[lo : lo + 64]]
        scores = q @ sample.T
        scores[np.arange(len(q)), own[lo : lo + 64]] = -np.inf
        depth = min(k, len(sample) - 1)
        if depth < 1:
            return len(index.centroids)
        best = np.argpartition(-scores, depth - 1, axis=1)[:, :depth]
        order = np.argsort(np.argsort(-(q @ index.centroids.T), axis=1, kind="stable"), axis=1)
        places.append(np.take_along_axis(order, at[best], axis=1).ravel())
    return int(np.quantile(np.concatenate(places), aim, method="higher")) + 1


def usable(vectors: DataFrame, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """vec_id and the vector's doubles as bytes, of the rows that take part."""
    v = F.col("v")
    own = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("v")).where(F.col("vec_id").isNotNull() & v.isNotNull() & (F.size("v") > 0))
    sizes = own.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).collect()
    dim = sizes[0]["n"] if sizes else 1
    sound = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0.0)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            flat = b.column(1).flatten().to_numpy(zero_copy_only=False).astype("<f8")
            raw = flat.tobytes()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([raw[i : i + 8 * dim] for i in range(0, len(raw), 8 * dim)], pa.binary())], names=["vec_id", "vec"])

    return own.where((F.size("v") == dim) & sound).mapInArrow(pack, "vec_id long, vec binary")


def _matrix(column) -> np.ndarray:
    raw = b"".join(column)
    return np.frombuffer(raw, "<f8").reshape(len(column), -1) if len(column) else np.empty((0, 1))


def search(vectors: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = 20, probes: int = 4, aim: float = 0.98, max_lists: int = 2048, slack: float = 2.0, enough: int = 1000, sample_rows: int = 20_000, chunk_rows: int = 8192, seed: int = 7) -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose id is divisible by ``every``, against all rows."""
    rows = staged(usable(vectors, vec_id, vector))
    n = rows.count()
    if not n:
        return rows.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    share = min(1.0, sample_rows / n)
    drawn = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(1 << 20)) < share * (1 << 20)).orderBy("vec_id", "vec").limit(2 * sample_rows).collect()
    sample = _matrix([r["vec"] for r in drawn] or [rows.first()["vec"]])
    lists = max(1, min(max_lists, round(6 * n**0.25), len(sample) // 8))
    index = fit(sample, lists, seed=seed)
    lists = len(index.centroids)
    wanted = max(probes, probes_for(sample, index, k, aim, seed=seed))
    shared = rows.sparkSession.sparkContext.broadcast(index)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at, codes = shared.value.encode(_matrix(b.column(1).to_pylist()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(at.astype(np.int32)), pa.array([c.tobytes() for c in codes], pa.binary())], names=["vec_id", "vec", "list", "code"])

    coded = staged(rows.mapInArrow(encode, "vec_id long, vec binary, list int, code binary"))
    sizes = np.zeros(lists, dtype=np.int64)
    for r in coded.groupBy("list").count().collect():  # one row per list, at most max_lists
        sizes[r["list"]] = r["count"]
    chunks = np.maximum(1, -(-sizes // chunk_rows))
    spread = F.element_at(F.array(*[F.lit(int(c)) for c in chunks]), F.col("list") + 1)
    dealt = coded.select("list", F.pmod(F.xxhash64("vec_id"), spread).cast("int").alias("chunk"), "vec_id", "vec", "code")

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centres = shared.value.centroids
        for b in batches:
            q = _matrix(b.column(1).to_pylist())
            ids, order = b.column(0).to_pylist(), np.argsort(-(q @ centres.T), axis=1, kind="stable")
            out: list[tuple] = []
            for i, ranked in enumerate(order):
                held = np.cumsum(sizes[ranked])
                take = max(wanted, int(np.searchsorted(held, enough)) + 1)
                for at in ranked[:take].tolist():
                    out += [(i, at, c) for c in range(chunks[at]) if sizes[at]]
            raw = b.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([pa.array([x[1] for x in out], pa.int32()), pa.array([x[2] for x in out], pa.int32()), pa.array([ids[x[0]] for x in out], pa.int64()), pa.array([raw[x[0]] for x in out], pa.binary())], names=["list", "chunk", "query_id", "q"])

    asked = rows.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("vec").alias("vec"))
    routed = asked.mapInArrow(route, "list int, chunk int, query_id long, q binary")

    def scan(key, queries: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
        if not len(queries) or not len(held):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64"})
        held = held.sort_values("vec_id", kind="stable")
        ids, x = held["vec_id"].to_numpy(), _matrix(held["vec"].tolist())
        codes = np.frombuffer(b"".join(held["code"]), np.uint8).reshape(len(held), -1).astype(np.intp)
        depth = min(len(held), k + 1)
        asks, qs = queries["query_id"].to_numpy(), _matrix(queries["q"].tolist())
        parts = []
        step = max(1, (1 << 22) // len(held))
        for lo in range(0, len(asks), step):
            tables = np.stack([shared.value.tables(q) for q in qs[lo : lo + step]]).astype(np.float32)
            near = np.zeros((len(tables), len(held)), dtype=np.float32)
            for p in range(codes.shape[1]):
                near += np.take(tables[:, p], codes[:, p], axis=1)
            for query, q, own in zip(asks[lo : lo + step], qs[lo : lo + step], near, strict=True):
                cut = np.partition(own, len(own) - depth)[len(own) - depth]
                best = np.flatnonzero(own >= cut - slack * shared.value.error * np.sqrt(q @ q) - 1e-6)
                best = best[ids[best] != query]
                score = (x[best] * q).sum(axis=1)
                top = np.lexsort((ids[best], -score))[:k]
                parts.append((np.full(len(top), query), ids[best][top], score[top]))
        return pd.DataFrame({"query_id": np.concatenate([p[0] for p in parts]), "vec_id": np.concatenate([p[1] for p in parts]), "score": np.concatenate([p[2] for p in parts])})

    found = routed.groupBy("list", "chunk").cogroup(dealt.groupBy("list", "chunk")).applyInPandas(scan, "query_id long, vec_id long, score double")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
