"""Operators against brute force on a small table with nulls, empty texts, copies and near copies."""

import hashlib
import re
import zlib

import pandas as pd
import pytest
import xxhash

from relaxrank.llm import queries

BASE = " ".join(f"word{i * 7 % 53}" for i in range(120))
TEXTS = [BASE, BASE, BASE + " tail", BASE.replace("word7 ", "other "), "", None, "one", "Two words", "x" * 900, "é " * 300, BASE[::-1]]
SOURCES = ["a", "a", "b", None, "b", "a", "c", "a", "a", "", "b"]


@pytest.fixture(scope="module")
def tables(tmp_path_factory):
    d = tmp_path_factory.mktemp("tables")
    docs = pd.DataFrame({"doc_id": range(len(TEXTS)), "text": TEXTS, "lang": "en", "source": SOURCES, "n_chars": 1})
    docs.to_parquet(d / "documents.parquet")
    items = pd.DataFrame({"item_id": [1, 2, 3], "text": [" ".join(BASE.split()[20:32]), "two WORDS", None]})
    items.to_parquet(d / "benchmark.parquet")
    return str(d)


def test_op4_removes_repeated_strings(spark, tables):
    raw = [(t or "").encode() for t in TEXTS]
    starts = {}
    for k, b in enumerate(raw):
        for i in range(len(b) - 399):
            starts.setdefault(b[i : i + 400], []).append((k, i))
    hit = [set() for _ in raw]
    for where in starts.values():
        if len(where) > 1:
            for k, i in where:
                hit[k].update(range(i, i + 400))
    got = {r["doc_id"]: r for r in queries.op4_suffix_dedup(spark, tables).collect()}
    assert len(got) == len(raw)
    for k, b in enumerate(raw):
        kept = bytes(c for i, c in enumerate(b) if i not in hit[k])
        assert (got[k]["n_bytes"], got[k]["n_removed"]) == (len(b), len(hit[k]))
        assert got[k]["kept_sha256"] == hashlib.sha256(kept).hexdigest()
        assert got[k]["n_spans"] == sum(1 for i in hit[k] if i - 1 not in hit[k])


def test_op5_fills_shards_without_gaps(spark, tables):
    got = queries.op5_sharding(spark, tables).toPandas()
    assert sorted(got["doc_id"]) == list(range(len(TEXTS)))
    assert got["shard"].between(0, 7).all()
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    for r in got.itertuples():
        b = (TEXTS[r.doc_id] or "").encode()
        assert r.size == len(b) + 1
        assert TEXTS[r.doc_id] is None or r.text_crc32 == zlib.crc32(b)


def test_op6_links_and_components(spark, tables):
    def fingerprint(text):
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        words = re.findall(r"[^\x20\x09-\x0D]+", low)
        if not words:
            return 0
        grams = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
        hashes = [xxhash.xxh64(g.encode(), seed=42).intdigest() for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    prints = [fingerprint(t) for t in TEXTS]
    parent = list(range(len(prints)))
    for _ in prints:
        for a in range(len(prints)):
            for b in range(len(prints)):
                if (prints[a] ^ prints[b]).bit_count() <= 4:
                    parent[a] = parent[b] = min(parent[a], parent[b])
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in queries.op6_simhash(spark, tables).collect()}
    assert got == {k: (f"{p:016x}", parent[k]) for k, p in enumerate(prints)}


def test_op8_keeps_to_the_limits(spark, tables):
    got = queries.op8_mixing(spark, tables).toPandas()
    sizes = {k: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for k, t in enumerate(TEXTS)}
    assert dict(zip(got["doc_id"], got["size"])) == sizes
    assert (got["taken"] <= 3 * got["size"]).all() and (got["taken"] >= 0).all()


def test_op9_marks_benchmark_words(spark, tables):
    def split(text):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))

    items = {1: split(" ".join(BASE.split()[20:32])), 2: split("two WORDS")}
    got = {r["doc_id"]: r for r in queries.op9_decontaminate(spark, tables).collect()}
    for k, t in enumerate(TEXTS):
        words, hit, found = split(t), set(), set()
        for item, w in items.items():
            n = min(10, len(w))
            for window in {tuple(w[i : i + n]) for i in range(len(w) - n + 1)}:
                for i in range(len(words) - n + 1):
                    if tuple(words[i : i + n]) == window:
                        hit.update(range(i, i + n))
                        found.add(str(item))
        want = hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
        r = got[k]
        assert (r["n_words"], r["n_hit"], r["n_items"]) == (len(words), len(hit), len(found))
        assert r["items_sha256"] == want and r["contaminated"] == bool(hit)
