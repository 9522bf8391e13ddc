"""Every query over one table of odd rows: nulls, empty, blank and very long texts, repeated rows, ties, clashing names."""

import hashlib
import re
import zlib

import pandas as pd
import pytest

import corpus_pipeline
from relaxrank.llm import queries

LONG = " ".join(f"long{i % 977}" for i in range(160_000))  # over 1 MB
PROSE = " ".join(f"prose{i * 31 % 211}" for i in range(150))
TEXTS = [None, "", " \t\n", "a", "12 34", LONG, LONG + " tail", PROSE, PROSE, PROSE + " more", "é" * 50_000, "x" * 1_200_000, "line\n" * 3000, "\x00 nul � \U0001f600"]
ROWS = [(i, t, ["en", "fr", None][i % 3], ["s0", None, "s1"][i % 3], i) for i, t in enumerate(TEXTS)] + [(7, PROSE, "fr", None, 7), (None, PROSE, "en", "s0", 1), (None, None, None, None, None)]


@pytest.fixture(scope="module")
def odd(tmp_path_factory):
    d = tmp_path_factory.mktemp("odd")
    docs = pd.DataFrame(ROWS, columns=["doc_id", "text", "lang", "source", "n_chars"]).astype({"doc_id": "Int64", "n_chars": "Int64"})
    for name in ("size", "shard", "score", "key", "fp", "base", "tie", "k", "rank"):
        docs[name] = "mine"
    docs.to_parquet(d / "documents.parquet")
    pd.DataFrame({"doc_id": [3, 5, 7, 9, None, 8], "quality": [1, None, 0, 1, 1, 1], "toxic": [1, 0, None, 0, 1, 0]}).astype("Int64").to_parquet(d / "labels.parquet")
    pd.DataFrame({"item_id": [1, None, 3], "text": [" ".join(PROSE.split()[5:20]), "nothing here", None]}).astype({"item_id": "Int64"}).to_parquet(d / "benchmark.parquet")
    vectors = [[1.0, 0.0], [1.0, 0.0], None, [0.0, 0.0], [float("nan"), 1.0], [2.0, 1.0], [1.0], [None, 1.0], [0.5, 0.5]]
    pd.DataFrame({"vec_id": [0, 20, 2, 3, 4, 40, 6, 7, None], "embedding": vectors, "label": 0, "score": "mine"}).astype({"vec_id": "Int64"}).to_parquet(d / "embeddings.parquet")
    pages = [None, "", "<p>", "<main><p>Some text here, with words. And more.</p></main>", "<div>" * 20_000, "no tags " * 100_000, "<a \"" * 5000]
    pd.DataFrame({"page_id": range(len(pages)), "url": None, "html": pages, "text": "mine"}).astype({"url": "string"}).to_parquet(d / "pages.parquet")
    return str(d)


@pytest.mark.parametrize("name", list(queries.QUERIES))
def test_odd_rows_have_defined_results(spark, odd, name):
    got = queries.QUERIES[name](spark, odd).toPandas()
    if name == "op7_neighbours":
        assert sorted(set(got["query_id"])) == [0, 20, 40]
        assert got[got["query_id"] == 0].sort_values("rank")["vec_id"].tolist() == [40, 20]
        return
    if name == "op10_html_text":
        assert got["text"].notna().all() and (got["n_chars"] == got["text"].map(len)).all()
        assert got.set_index("page_id")["text"][3] == "Some text here, with words. And more." and got.set_index("page_id")["text"][0] == ""
        return
    assert len(got) == len(ROWS)
    by_id = got.dropna(subset=["doc_id"]).drop_duplicates("doc_id").set_index("doc_id")
    raw = {i: (t or "").encode() for i, t, *_ in ROWS if i is not None}
    if name == "op1_language":
        assert set(by_id["lang_pred"][[0, 1, 2, 4]]) == {"und"} and got["score"].between(0, 1).all()
    elif name == "op2_toxicity":
        assert got["score"].between(0, 1).all() and ((got["score"] >= 0.5) == (got["predicted"] == 1)).all()
    elif name == "op4_suffix_dedup":
        assert all(by_id["n_bytes"][i] == len(b) for i, b in raw.items())
        assert by_id["n_removed"][7] == len(raw[7]) and by_id["n_removed"][0] == 0 and by_id["n_removed"][11] == len(raw[11])
        assert by_id["kept_sha256"][7] == hashlib.sha256(b"").hexdigest() and by_id["kept_sha256"][3] == hashlib.sha256(b"a").hexdigest()
    elif name == "op5_sharding":
        assert all(by_id["size"][i] == len(b) + 1 and by_id["text_crc32"][i] == zlib.crc32(b) for i, b in raw.items())
        for _, g in got.groupby("shard"):
            assert sorted(g["slot"]) == list(range(len(g)))
    elif name == "op6_simhash":
        assert set(by_id["fingerprint"][[0, 1, 2]]) == {"0" * 16} and by_id["component_id"][8] == 7 and by_id["component_id"][2] == 0
    elif name == "op8_mixing":
        sizes = {i: len(re.findall(rb"[^\x20\x09-\x0D]+", b)) for i, b in raw.items()}
        assert all(by_id["size"][i] == n for i, n in sizes.items()) and (got["taken"] <= 3 * got["size"]).all()
    elif name == "op9_decontaminate":
        assert by_id["contaminated"][7] and by_id["n_items"][7] == 1 and not by_id["contaminated"][5] and by_id["n_words"][0] == 0


def test_every_stage_takes_odd_rows_and_keeps_the_columns(spark, odd):
    docs = spark.read.parquet(f"{odd}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, odd)
        assert out.columns[: len(docs.columns)] == docs.columns, name
        assert out.count() > 0, name
        assert stage(spark, docs.limit(0), odd).count() == 0, name
