"""Held-out accuracy, recall against brute force, and empty tables and clashing names."""

import hashlib
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from relaxrank.llm import decontaminate, lines, queries, shard, simhash

DATA = "/root/testdata"


def test_op1_held_out_accuracy(spark):
    docs = pd.read_parquet(f"{DATA}/sf0.01/documents.parquet").set_index("doc_id")["lang"]
    got = queries.op1_language(spark, f"{DATA}/sf0.01").toPandas()
    assert len(got) == len(docs)
    assert all(got["held_out"] == [zlib.crc32(str(i).encode()) % 3 == 1 for i in got["doc_id"]])
    got["lang"] = got["doc_id"].map(docs)
    held = got[got["held_out"] & got["lang"].notna() & (got["lang_pred"] != "und")]
    assert (held["lang"] == held["lang_pred"]).mean() > 0.95
    assert got["score"].between(0, 1).all()


def test_op2_ranks_held_out_toxic_texts_first(spark):
    labels = pd.read_parquet(f"{DATA}/sf0.1/labels.parquet").dropna(subset=["toxic"]).set_index("doc_id")["toxic"]
    got = queries.op2_toxicity(spark, f"{DATA}/sf0.1").toPandas()
    assert ((got["score"] >= 0.5) == (got["predicted"] == 1)).all() and got["score"].between(0, 1).all()
    held = got[got["held_out"] & got["doc_id"].isin(labels.index)]
    y, rank = held["doc_id"].map(labels), held["score"].rank()
    pos, neg = (y == 1).sum(), (y == 0).sum()
    assert (rank[y == 1].sum() - pos * (pos + 1) / 2) / (pos * neg) > 0.9


def test_op3_removes_lines_of_later_windows(spark, tmp_path):
    texts = ["a\nb\nc\nd", "x\na\nb\nc", "a\nb\nc\nd\ne", None, "a\nb", "q\nq\nq\nq"]
    pd.DataFrame({"doc_id": range(len(texts)), "text": texts}).to_parquet(tmp_path / "documents.parquet")
    seen, kept = set(), []
    for t in texts:
        own, gone = (t or "").split("\n"), set()
        for i in range(len(own) - 2):
            w = tuple(own[i : i + 3])
            if w in seen:
                gone |= {i, i + 1, i + 2}
            seen.add(w)
        kept.append("\n".join(x for i, x in enumerate(own) if i not in gone))
    got = {r["doc_id"]: r["kept_sha256"] for r in queries.op3_line_dedup(spark, str(tmp_path)).collect()}
    assert got == {k: hashlib.sha256(t.encode()).hexdigest() for k, t in enumerate(kept)}


def test_op7_recall(spark):
    rows = pd.read_parquet(f"{DATA}/sf0.1/embeddings.parquet")
    x, ids = np.stack(rows["embedding"]).astype(float), rows["vec_id"].to_numpy()
    got = queries.op7_neighbours(spark, f"{DATA}/sf0.1").toPandas()
    hits = []
    for q in ids[ids % 20 == 0]:
        own = got[got["query_id"] == q].sort_values("rank")
        s = x @ x[ids == q][0]
        best = [i for i in ids[np.lexsort((ids, -s))] if i != q][:20]
        assert own["rank"].tolist() == list(range(1, 21))
        hits.append(len(set(best) & set(own["vec_id"])) / 20)
    assert np.mean(hits) >= 0.9


def test_near_copies_leave_no_similar_pair(spark):
    docs = pd.read_parquet(f"{DATA}/sf0.01/documents.parquet")
    sets = {}
    for i, t in zip(docs["doc_id"], docs["text"]):
        w = (t or "").lower().split()
        sets[i] = {" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    kept = {r["doc_id"] for r in simhash.drop_near_copies(spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")).select("doc_id").collect()}
    holders = {}
    for i in kept:
        for s in sets[i]:
            holders.setdefault(s, []).append(i)
    pairs = {(a, b) for own in holders.values() for a in own for b in own if a < b}
    left = [(a, b) for a, b in pairs if len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8]
    assert not left
    for i in set(sets) - kept:  # what goes has a like among all documents
        assert any(j != i and (sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])) for j in sets)

def _kept_by_brute_force(texts):
    """Smallest index of each component of five-word Jaccard similarity 0.8 or more."""
    sets = [{" ".join(t.split()[k : k + 5]) for k in range(max(1, len(t.split()) - 4))} for t in texts]
    root = list(range(len(texts)))
    for a in range(len(texts)):
        for b in range(a):
            if len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8:
                low, high = sorted((root[a], root[b]))
                root = [low if r == high else r for r in root]
    return set(root)


def _kept(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r["doc_id"] for r in simhash.drop_near_copies(docs).select("doc_id").collect()}


def test_near_copies_of_one_template_are_all_verified(spark):
    rng = np.random.default_rng(5)
    template, texts = [f"t{i}" for i in range(300)], []
    for i in range(80):
        own = list(template)
        for k in range(int(rng.integers(2, 8))):
            own[int(rng.integers(0, 300))] = f"x{i}y{k}"
        texts.append(" ".join(own))
    want = _kept_by_brute_force(texts)
    assert 1 < len(want) < len(texts)
    assert _kept(spark, texts) == want


def test_near_copies_cut_short_appended_and_repeating_are_found(spark):
    texts = []
    for i in range(60):
        own = [f"d{i}w{k}" for k in range(104)]
        more = [f"d{i}m{k}" for k in range(25)]
        texts += [" ".join(own), " ".join([*own, *more] if i % 3 == 0 else own[:84] if i % 3 == 1 else own + own[:5] * 60)]
    assert _kept(spark, texts) == _kept_by_brute_force(texts) == set(range(0, 120, 2))


def test_near_copy_keys_miss_no_more_than_stated():
    assert all((1 - s**r) ** k <= simhash.MISS for s in (0.3, 0.5, 0.8, 0.9, 0.99) for k, r in [simhash.bands(s)])
    rng = np.random.default_rng(8)
    missed, (k, r) = 0, simhash.bands(0.8)
    for _ in range(500):
        x = rng.integers(0, 1 << 64, 100, dtype=np.uint64)
        missed += not np.any(simhash.min_keys(x[:90], k, r) == simhash.min_keys(x[10:], k, r))
    assert missed == 0


@pytest.mark.parametrize("name", [n for n in queries.QUERIES])
def test_empty_tables_give_empty_results(spark, tmp_path, name):
    for table in ("documents", "labels", "benchmark", "embeddings", "pages"):
        schema = pq.read_schema(f"{DATA}/sf0.001/{table}.parquet")
        pq.write_table(pa.Table.from_pylist([], schema=schema), tmp_path / f"{table}.parquet")
    assert queries.QUERIES[name](spark, str(tmp_path)).count() == 0


def test_further_columns_with_clashing_names_stay(spark):
    text = " ".join(f"w{i}" for i in range(30))
    rows = [(1, text, 5, "s", "m", 7), (2, text, 6, None, "m", 8), (3, None, 7, "s", None, 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, size int, shard string, mark string, n_lines int")
    bench = spark.createDataFrame([(1, "nothing of this kind")], "item_id long, text string")
    for out in (simhash.drop_near_copies(docs), decontaminate.decontaminate(docs, bench), lines.dedup_lines(docs), shard.shard_documents(docs, 64)):
        assert out.columns[: len(docs.columns)] == docs.columns
        sizes = {r["doc_id"]: r["size"] for r in out.collect()}
        assert sizes and all(sizes[k] == k + 4 for k in sizes)
