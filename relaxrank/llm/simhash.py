"""SimHash fingerprints, and links between them by multi-index hashing.

A fingerprint bit is 1 if it is set in more than half of the hashes of a text's word shingles. To find all pairs that
differ in at most ``radius`` bits the fingerprint is cut into segments whose allowed errors add up (with one more each)
to ``radius + 1``: any such pair agrees in some segment up to that segment's errors. Each fingerprint goes into every
segment's table and also looks up the small Hamming ball round its segment value; rows that meet under one table entry
are compared in full. Of two values in a ball only one looks the other up (the one with 0 in the highest bit that
differs), so each pair meets once.

Under one table entry a spanning forest of the links is emitted, never all pairs: a group of n near copies gives at
most n - 1 links per entry it shares, and components stay whole.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.llm.common import fresh, staged

#: Shingles are hashed in blocks of this many, so that a very long text needs bounded memory.
BLOCK = 1 << 18


def shingle_hashes(text: str | None, words: int, seed: int = 42) -> Iterator[bytes]:
    """Big-endian XXH64 values of the word shingles, repeats included, a block at a time.

    A-Z are lower-cased, words are split at ASCII white space and joined by one space; fewer words than ``words`` make
    one shingle, none make none.
    """
    own = b" ".join(text.encode("utf-8", "surrogatepass").lower().split()) if text else b""
    if not own:
        return
    gaps = np.flatnonzero(np.frombuffer(own, np.uint8) == 32)
    n = max(1, len(gaps) + 2 - words)
    digest = xxhash.xxh64_digest
    for lo in range(0, n, BLOCK):
        hi = min(n, lo + BLOCK)
        starts = [0, *(gaps[: hi - 1] + 1).tolist()] if lo == 0 else (gaps[lo - 1 : hi - 1] + 1).tolist()
        ends = gaps[lo + words - 1 : hi + words - 1].tolist()
        if len(ends) < hi - lo:
            ends.append(len(own))
        yield b"".join([digest(own[a:b], seed) for a, b in zip(starts, ends, strict=True)])


def bit_counts(hashes: bytes, bits: int = 64) -> np.ndarray:
    """How many of the concatenated hashes set each bit, highest first."""
    rows = np.unpackbits(np.frombuffer(hashes, np.uint8)).reshape(-1, bits)
    whole = len(rows) // 255 * 255
    total = rows[whole:].sum(axis=0, dtype=np.int64)
    if whole:
        total += rows[:whole].reshape(-1, 255, bits).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
    return total


def fingerprint(text: str | None, words: int = 4, seed: int = 42) -> int:
    """The 64-bit fingerprint, unsigned; 0 for a text without words."""
    total, n = np.zeros(64, dtype=np.int64), 0
    for block in shingle_hashes(text, words, seed):
        total += bit_counts(block)
        n += len(block) // 8
    return int.from_bytes(np.packbits(2 * total > n).tobytes(), "big") if n else 0


def fingerprint_column(words: int = 4, seed: int = 42):
    @F.pandas_udf("long")
    def of(texts):
        found = np.array([fingerprint(t if isinstance(t, str) else None, words, seed) for t in texts], dtype=np.uint64)
        return pd.Series(found.view(np.int64))

    return of


def segments(bits: int, radius: int, distinct: int) -> list[tuple[int, int, int]]:
    """(shift, width, errors) of each segment: as many as keep table entries near one fingerprint each."""
    width = max(21, min(32, max(1, distinct).bit_length()))
    m = max(1, min(radius + 1, bits // width))
    errors = [(radius + 1) // m - 1 + (i < (radius + 1) % m) for i in range(m)]
    widths = [bits // m + (i < bits % m) for i in range(m)]
    out, shift = [], 0
    for w, e in zip(widths, errors, strict=True):
        out.append((shift, w, e))
        shift += w
    return out


def ball(width: int, errors: int) -> list[tuple[int, int]]:
    """(mask, highest bit) of every flip of 1 to ``errors`` of ``width`` bits."""
    return [(sum(1 << b for b in c), 1 << max(c)) for e in range(1, errors + 1) for c in combinations(range(width), e)]


def entries(fps: np.ndarray, plan: list[tuple[int, int, int]]) -> tuple[np.ndarray, np.ndarray]:
    """Table entries (key, fingerprint) of uint64 fingerprints, own values and probes."""
    keys, owners = [], []
    for i, (shift, width, errors) in enumerate(plan):
        own = (fps >> np.uint64(shift)) & np.uint64((1 << width) - 1)
        tag = np.uint64(i << 33)
        keys.append(own | tag)
        owners.append(fps)
        for mask, top in ball(width, errors):
            asks = own & np.uint64(top) == 0
            keys.append((own[asks] ^ np.uint64(mask)) | tag)
            owners.append(fps[asks])
    return np.concatenate(keys), np.concatenate(owners)


def forest(fps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Index pairs that connect the links among distinct fingerprints (n, words) of uint64 as a spanning forest does.

    Many fingerprints are cut by the bits in which they differ at all: these bits go into radius + 1 parts, and a pair
    within the radius agrees in one. Each part that is shared drops out of the bits that still differ, so the cuts end, at
    the latest where no more than ``radius`` bits are left and all are within it.
    """
    n = len(fps)
    if n <= 1024:
        return _prim(fps, radius)
    bits = np.unpackbits(np.ascontiguousarray(fps.astype(">u8")).view(np.uint8).reshape(n, -1), axis=1)
    vary = np.flatnonzero(bits.min(axis=0) != bits.max(axis=0))
    if len(vary) <= radius:
        return [(0, i) for i in range(1, n)]
    out: list[tuple[int, int]] = []
    for part in np.array_split(vary, radius + 1):
        value = np.packbits(bits[:, part], axis=1)
        order = np.lexsort(value.T[::-1])
        cuts = np.flatnonzero((value[order][1:] != value[order][:-1]).any(axis=1)) + 1
        for group in np.split(order, cuts):
            if len(group) > 1:
                out += [(int(group[a]), int(group[b])) for a, b in forest(fps[group], radius)]
    return out


def _prim(fps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    n = len(fps)
    left = np.arange(1, n)
    near = np.zeros(n, dtype=np.int64)  # nearest reached node
    dist = np.bitwise_count(fps[1:] ^ fps[0]).sum(axis=1, dtype=np.int64)
    out = []
    while len(left):
        k = int(np.argmin(dist))
        v = int(left[k])
        if dist[k] <= radius:
            out.append((int(near[v]), v))
        left, dist = np.delete(left, k), np.delete(dist, k)
        if len(left):
            d = np.bitwise_count(fps[left] ^ fps[v]).sum(axis=1, dtype=np.int64)
            closer = d < dist
            near[left[closer]] = v
            dist = np.where(closer, d, dist)
    return out


def _runs_to_links(keys: np.ndarray, fps: np.ndarray, radius: int, ids: np.ndarray | None = None, small: int = 6) -> tuple[np.ndarray, np.ndarray]:
    """Links under equal keys (sorted). ``fps``: (n, words)."""
    a, b = [], []
    cuts = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1], [True]]))
    sizes = np.diff(cuts)
    size_of = np.repeat(sizes, sizes)
    for lag in range(1, small):
        at = np.flatnonzero((keys[lag:] == keys[:-lag]) & (size_of[lag:] <= small))
        if not len(at):
            continue
        d = np.bitwise_count(fps[at] ^ fps[at + lag]).sum(axis=1)
        at = at[(d <= radius) & ((d > 0) if ids is None else (ids[at] != ids[at + lag]))]
        a.append(at)
        b.append(at + lag)
    for s, k in zip(cuts[:-1][sizes > small].tolist(), sizes[sizes > small].tolist(), strict=True):
        if ids is None:
            own, first = np.unique(fps[s : s + k], axis=0, return_index=True)
        else:
            first = np.unique(ids[s : s + k], return_index=True)[1]
            own = fps[s : s + k][first]
        if len(own) < 2:
            continue
        pairs = np.array(_links_in_run(own, radius), dtype=np.int64).reshape(-1, 2)
        a.append(s + first[pairs[:, 0]])
        b.append(s + first[pairs[:, 1]])
    none = np.empty(0, dtype=np.int64)
    return (np.concatenate(a) if a else none), (np.concatenate(b) if b else none)


def _links_in_run(own: np.ndarray, radius: int) -> list[tuple[int, int]]:
    if len(own) <= 512:
        d = np.bitwise_count(own[:, None, :] ^ own[None, :, :]).sum(axis=2)
        i, j = np.nonzero(np.triu(d <= radius, 1))
        if len(i) <= len(own):
            return list(zip(i.tolist(), j.tolist(), strict=True))
    return forest(own, radius)


def link_runs(radius: int, words: int = 1, ids: bool = False, tail: int = 1 << 16):
    """mapInArrow function over rows (key, fingerprint words) or (key, id, fingerprint words) that are sorted by key
    within partitions; gives links (src, dst) of fingerprints or ids, src < dst."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, names, fps = np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64), np.empty((0, words), dtype=np.uint64)

        def links(k: np.ndarray, own: np.ndarray, f: np.ndarray) -> pa.RecordBatch:
            i, j = _runs_to_links(k, f, radius, own if ids else None)
            x, y = own[i], own[j]
            return pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["src", "dst"])

        for batch in batches:
            columns = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            keys = np.concatenate([keys, columns[0]])
            names = np.concatenate([names, columns[1]])
            fps = np.concatenate([fps, np.stack([c.view(np.uint64) for c in columns[1 + ids :]], axis=1)])
            if len(keys) < tail or keys[0] == keys[-1]:
                continue
            cut = int(np.searchsorted(keys, keys[-1]))
            yield links(keys[:cut], names[:cut], fps[:cut])
            keys, names, fps = keys[cut:], names[cut:], fps[cut:]
        if len(keys) > 1:
            yield links(keys, names, fps)

    return run


def links(fps: DataFrame, radius: int = 4, column: str = "fp") -> DataFrame:
    """Links (src, dst) between the distinct 64-bit fingerprints of ``fps`` that differ in 1 to ``radius`` bits: enough
    of them that every pair within the radius is connected, and no more than a forest under each table entry."""
    plan = segments(64, radius, fps.count())

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for lo in range(0, len(own), 4096):
                keys, owners = entries(own[lo : lo + 4096], plan)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(owners.view(np.int64))], names=["key", "fp"])

    table = fps.select(column).mapInArrow(emit, "key long, fp long")
    met = table.repartition("key").sortWithinPartitions("key")
    return met.mapInArrow(link_runs(radius), "src long, dst long").distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges`` (src, dst longs): root is the smallest node that it is connected to.

    Rounds of linking every node's larger neighbours, then its smaller ones, to the smallest; each round halves the
    longest path at least, and every table between rounds is written to the shared folder.
    """
    cur = staged(edges.select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("v")).where("u <> v").distinct())
    seen = None
    for _ in range(max_rounds):
        both = cur.unionByName(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u <> v").distinct()
        cur = staged(small, cur)
        state = cur.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("v", "u").bitwiseAND(0xFFFFFFFF))).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = cur.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return roots.unionByName(cur.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def near_components(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 4, radius: int = 4, seed: int = 42) -> DataFrame:
    """doc_id, fp (long) and component_id: the smallest id that a chain of links within ``radius`` bits reaches.

    Defined results: null, empty and blank texts have fingerprint 0 and link like any other; rows of one id or one text
    keep a row each; null ids are never a component's id unless it has no other.
    """
    marked = staged(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).select("doc_id", fingerprint_column(words, seed)("text").alias("fp")))
    least = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    least = staged(least)
    roots = components(links(least, radius))
    by_fp = least.join(roots, least.fp == roots.node, "left").select("fp", F.coalesce("root", "fp").alias("root"), "least")
    ids = by_fp.groupBy("root").agg(F.min("least").alias("component_id"))
    named = by_fp.join(ids, "root").select("fp", "component_id")
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


#: Greatest chance that two texts of just the wanted similarity share no key, and the most keys of a text.
MISS, MOST_KEYS = 1e-7, 48


def bands(similarity: float) -> tuple[int, int]:
    """(keys, minima in each) by which texts of ``similarity`` or more share a key but for a chance of ``MISS``: sets of
    that Jaccard similarity have one minimum in common with just this chance, whatever the edits are."""
    if similarity <= 0:
        raise ValueError("near copies need a similarity above 0")
    if similarity >= 1:
        return 1, 1
    keys = [math.ceil(math.log(MISS) / math.log1p(-(similarity**r))) for r in range(1, 9)]
    r = max([r for r, k in enumerate(keys, 1) if k <= MOST_KEYS], default=1)
    return keys[r - 1], r


def min_keys(hashes: np.ndarray, keys: int, rows: int) -> np.ndarray:
    """Keys of a set of uint64 hashes: each mixes ``rows`` minima, every one under a multiplier of its own."""
    rng = np.random.default_rng(42)
    turn, mix = (rng.integers(0, 1 << 63, keys * rows, dtype=np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2))
    least = np.full(keys * rows, np.iinfo(np.uint64).max, dtype=np.uint64)
    for lo in range(0, len(hashes), 512):
        np.minimum(least, (hashes[lo : lo + 512, None] * turn).min(axis=0), out=least)
    least ^= least >> np.uint64(32)
    return (least * mix).reshape(keys, rows).sum(axis=1, dtype=np.uint64)


#: Longs of a set's parity sketch.
PARITY = 16


def parity(hashes: np.ndarray, longs: int = PARITY) -> np.ndarray:
    """Which of 64 * ``longs`` cells hold an odd number of a set's hashes. Two sets differ in as many hashes as their
    sketches differ in bits, or more: each hash that only one of them has turns one bit."""
    bits = np.bincount((hashes >> np.uint64(20)).astype(np.int64) % (64 * longs), minlength=64 * longs) & 1
    return np.packbits(bits.astype(np.uint8)).view(">i8").astype(np.int64)


def _marks(words: int, keys: int, rows: int):
    """Half the SHA-256 of the normalised text, its fingerprint, how many distinct shingles it has, its keys (none without
    words) and the parity sketch of its shingles."""

    def run(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in parts:
            out = []
            for t in texts:
                t = t if isinstance(t, str) else ""
                own = b" ".join(t.encode("utf-8", "surrogatepass").lower().split())
                total, blocks = np.zeros(64, dtype=np.int64), []
                for block in shingle_hashes(t, words):
                    total += bit_counts(block)
                    blocks.append(block)
                every = np.frombuffer(b"".join(blocks), ">u8").astype(np.uint64)
                found = np.unique(every)
                fp = int.from_bytes(np.packbits(2 * total > len(every)).tobytes(), "big", signed=True)
                out.append((hashlib.sha256(own).digest()[:16], fp, len(found), min_keys(found, keys, rows).view(np.int64).tolist() if len(found) else [], parity(found).tolist()))
            yield pd.DataFrame(out, columns=["tk", "fp", "size", "keys", "odd"])

    run.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.DataFrame]}
    return F.pandas_udf(run, "tk binary, fp long, size long, keys array<long>, odd array<long>")


def _shingles(text: str | None, words: int) -> np.ndarray:
    """The distinct shingle hashes, sorted."""
    return np.unique(np.frombuffer(b"".join(shingle_hashes(text, words)), ">u8").astype(np.uint64))


def _shingle_set(words: int):
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in parts:
            yield pd.Series([_shingles(t, words).view(np.int64).tolist() for t in texts], dtype=object)

    run.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.Series]}
    return F.pandas_udf(run, "array<long>")


def confirmed_components(met: DataFrame, sets_of: Callable[[DataFrame], DataFrame], confirm: Callable[[DataFrame, DataFrame], DataFrame], similarity: float, linked: DataFrame, most: int = 4096) -> DataFrame:
    """(node, root) of the components of all links that ``confirm`` keeps of the pairs (src, dst) of ``linked``, and of those
    under one key of ``met`` (key, node, size, odd: the parity sketch).

    ``linked`` comes first, so that a key whose nodes it connects has nothing left to pair. Every pair under a key is given to ``confirm``, unless confirmed links connect it already, or the sizes or the sketches
    alone prove its similarity lower. The nodes of a key are numbered, those that share most keys with others first: near
    the middle of a group, alike to most of it. A round pairs the next block of them (1, 64, then ``most``) with all later
    ones, and a key ends when those that it has left are of one component. So a group of alike nodes takes about one
    pair a node and key, and only nodes that might be alike without being so take more. ``sets_of`` gives what ``confirm``
    compares, for (node) of all nodes that share a key.
    """
    of = Window.partitionBy("key")
    shared = met.withColumn("n", F.count("*").over(of)).where("n > 1")
    shared = staged(shared)
    known = shared.groupBy("node").agg(F.sum("n").alias("known"))
    left = shared.join(known, "node").withColumn("nth", F.row_number().over(of.orderBy(F.desc("known"), "node")))
    odds = [f"o{i}" for i in range(PARITY)]
    left = staged(left.select("key", "node", "size", "nth", F.col("node").alias("root"), *[F.col("odd")[i].alias(o) for i, o in enumerate(odds)]), shared)
    ends = linked.select(F.explode(F.array("src", "dst")).alias("node"))
    sets = staged(sets_of(left.select("node").unionByName(ends).distinct()))
    sure = staged(confirm(linked, sets))
    roots, tried = None, None
    if sure.limit(1).count():
        roots, tried = staged(components(sure)), linked
        near = left.drop("root").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
        near = near.withColumns({"low": F.min("root").over(of), "high": F.max("root").over(of)}).where("low <> high")
        left = staged(near.select(*left.columns), left)
    end, step = 1, 1
    while left.limit(1).count():
        end += step
        side = lambda x, rows: rows.select("key", *[F.col(c).alias(f"{x}_{c}") for c in ("node", "nth", "root", "size", *odds)])
        first, later = side("a", left.where(F.col("nth") < end)), side("b", left)
        total = F.col("a_size") + F.col("b_size")
        close = F.least("a_size", "b_size") / F.greatest("a_size", "b_size") >= similarity
        apart = sum((F.bit_count(F.col(f"a_{o}").bitwiseXOR(F.col(f"b_{o}"))) for o in odds), F.lit(0))
        # sets of Jaccard similarity s differ in total * (1 - s) / (1 + s) members
        might = apart <= total * ((1 - similarity) / (1 + similarity)) + 1e-6
        here = (F.col("a_nth") < F.col("b_nth")) & (F.col("a_root") != F.col("b_root")) & close & might
        pairs = first.join(later.withColumnRenamed("key", "b_key"), (F.col("key") == F.col("b_key")) & here)
        pairs = pairs.select(F.least("a_node", "b_node").alias("src"), F.greatest("a_node", "b_node").alias("dst")).distinct()
        pairs = staged(pairs if tried is None else pairs.join(tried, ["src", "dst"], "left_anti"))
        tried = pairs if tried is None else tried.unionByName(pairs)
        rest = left.where(F.col("nth") >= end)
        if pairs.limit(1).count():
            found = confirm(pairs, sets)
            if roots is not None:
                found = found.unionByName(roots.where("node <> root").select(F.col("node").alias("src"), F.col("root").alias("dst")))
            roots = staged(components(found))
            rest = rest.drop("root").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
        rest = rest.withColumns({"low": F.min("root").over(of), "high": F.max("root").over(of)}).where("low <> high")
        left = staged(rest.select(*left.columns), left)
        step = min(most, 64 * step)
    return roots if roots is not None else met.select("node", F.col("node").alias("root")).limit(0)


def fingerprint_links(nodes: DataFrame, radius: int) -> DataFrame:
    """Pairs (src, dst) of ``nodes`` (node, fp) that connect all nodes whose fingerprints are equal or differ in up to
    ``radius`` bits: a link between two fingerprints joins their smallest nodes, and other nodes join that of their own."""
    least = staged(nodes.groupBy("fp").agg(F.min("node").alias("least")))
    found = links(least, radius)
    one, other = least.select(F.col("fp").alias("src"), F.col("least").alias("a")), least.select(F.col("fp").alias("dst"), F.col("least").alias("b"))
    apart = found.join(one, "src").join(other, "dst").select("a", "b")
    same = nodes.join(least, "fp").where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b"))
    return apart.unionByName(same).select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def near_copies(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 5, similarity: float = 0.8, radius: int = 4) -> DataFrame:
    """(doc_id, mark) of every document that goes so that one of each group of near copies stays, the one with the
    smallest id. ``mark`` is xxhash64 of the text.

    Texts that are equal after normalising are one node. Links between their fingerprints of ``words``-word shingles
    within ``radius`` bits come first, by multi-index hashing; an exact check follows: the similarity of the two sets of
    distinct shingles must be at least ``similarity``. Similar texts may differ in more bits, and a link that fails the
    check may have been the only one between two groups, so pairs that share one of the keys of ``bands``, made of minima
    over those sets, are candidates too, unless verified links connect them already: of pairs with just that similarity a
    share of ``MISS`` is missed, of more similar ones less. Groups are the components of verified links.
    """
    own = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(text).alias("mark"), F.col(text).alias("text"))
    marked = staged(own.select("doc_id", "mark", _marks(words, *bands(similarity))("text").alias("f")).select("doc_id", "mark", "f.*").withColumn("node", F.xxhash64("tk")))
    nodes = marked.groupBy("node").agg(F.first("fp").alias("fp"), F.first("size").alias("size"), F.first("keys").alias("keys"), F.first("odd").alias("odd"), F.min(F.struct("doc_id", "mark")).alias("least"))
    nodes = staged(nodes)
    met = nodes.select("node", "size", "odd", F.posexplode("keys").alias("band", "key")).select(F.xxhash64("band", "key").alias("key"), "node", "size", "odd")

    def sets_of(ends: DataFrame) -> DataFrame:
        at = nodes.join(ends, "node").select("node", F.col("least.doc_id").alias("d"), F.col("least.mark").alias("m"))
        texts = own.join(at, (F.col("mark") == F.col("m")) & F.col("doc_id").eqNullSafe(F.col("d")))
        return texts.select("node", _shingle_set(words)(F.coalesce("text", F.lit(""))).alias("s")).dropDuplicates(["node"])

    def alike(pairs: DataFrame, sets: DataFrame) -> DataFrame:
        both = pairs.join(sets.select(F.col("node").alias("src"), F.col("s").alias("x")), "src").join(sets.select(F.col("node").alias("dst"), F.col("s").alias("y")), "dst")
        shared = F.size(F.array_intersect("x", "y"))
        return both.where(shared / (F.size("x") + F.size("y") - shared) >= similarity).select("src", "dst")

    linked = staged(fingerprint_links(nodes.where("size > 0").select("node", "fp"), radius))
    roots = confirmed_components(met, sets_of, alike, similarity, linked)
    of = nodes.join(roots.withColumnRenamed("node", "n"), F.col("node") == F.col("n"), "left").select("node", F.coalesce("root", "node").alias("root"), "least")
    stays = of.groupBy("root").agg(F.min("least").alias("stays"))
    named = of.join(stays, "root").select(F.col("node").alias("n"), "stays")
    gone = marked.select("doc_id", "mark", "node").join(named, F.col("node") == F.col("n"))
    return gone.where(~F.struct("doc_id", "mark").eqNullSafe(F.col("stays"))).select("doc_id", "mark").distinct()


def drop_near_copies(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", words: int = 5, similarity: float = 0.8) -> DataFrame:
    """``docs`` with one document of each group of near copies. All columns stay; fully repeated rows become one."""
    of, mark = fresh(docs, "near_copy"), fresh(docs, "near_mark")
    gone = staged(near_copies(docs, doc_id=doc_id, text=text, words=words, similarity=similarity)).withColumnsRenamed({"doc_id": of, "mark": mark})
    left = docs.join(gone, docs[doc_id].eqNullSafe(F.col(of)) & F.xxhash64(docs[text]).eqNullSafe(F.col(mark)), "left_anti")
    twice = docs.groupBy(F.col(f"`{doc_id}`").alias(of), F.xxhash64(F.col(f"`{text}`")).alias(mark)).count().where("count > 1")
    if not twice.limit(1).count():
        return left
    key = fresh(docs, "mark")
    return left.withColumn(key, F.xxhash64(text)).dropDuplicates([doc_id, key]).drop(key)
