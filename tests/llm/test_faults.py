"""Cases that once went wrong, and laws that a query's rows must keep."""

import re
import time
import zlib

import numpy as np
import pandas as pd
import pytest

from relaxrank.llm import ann, decontaminate, html_text, language, mixing, queries, shard, simhash

DATA = "/root/testdata"


def test_language_learns_labels_beside_repeated_rows(spark):
    french = ["le chat est sur la table et le chien dort dans la maison " * 3 + f"numero{i}" for i in range(40)]
    rows = [("the cat is on the table and the dog sleeps in the house " * 5, "en")] * 3000 + [(t, "fr") for t in french] + [("ab", "xx"), ("12", "yy")]
    known = language.learn(spark.createDataFrame(rows, "text string, lang string"))
    assert sorted(known) == ["en", "fr", "xx"]
    coder = language.Coder(known)
    assert coder.judge("the dog is in the house")[0] == "en" and coder.judge("le chien est dans la maison")[0] == "fr"


@pytest.mark.parametrize("copies", [(3, 1), (2, 3)])
def test_take_mix_deals_out_just_the_planned_copies(spark, copies):
    rows = [(1, "a b c", "s"), (1, "a b c", "s"), (2, "d e", "s"), (3, "f", "t"), (3, "f", "t"), (3, "f", "t"), (4, None, "t"), (5, "g h i j k", None)]
    rows += [(10 + i, "w " * (i % 7 + 1), "u") for i in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    plan = mixing.mix(docs).groupBy("doc_id").sum("copies").collect()
    taken = {r["doc_id"]: r["count"] for r in mixing.take_mix(docs).groupBy("doc_id").count().collect()}
    assert taken == {r["doc_id"]: r["sum(copies)"] for r in plan if r["sum(copies)"]}


def test_op8_comes_near_its_targets(spark):
    got = queries.op8_mixing(spark, f"{DATA}/sf0.01").toPandas()
    docs = pd.read_parquet(f"{DATA}/sf0.01/documents.parquet")
    got["source"] = got["doc_id"].map(docs.set_index("doc_id")["source"])
    sizes = {i: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in zip(docs["doc_id"], docs["text"])}
    assert (got["size"] == got["doc_id"].map(sizes)).all() and (got["taken"] <= 3 * got["size"]).all()
    per = got.groupby("source").agg(size=("size", "sum"), taken=("taken", "sum"), target=("target", "first")).sort_index()
    weight = np.array([(5, 2, 1)[i % 3] for i in range(len(per))], float)
    # the law, by repeated sharing out of what the capped sources leave
    total, want, free = per["size"].sum(), np.zeros(len(per)), np.ones(len(per), bool)
    while True:
        want[free] = (total - want[~free].sum()) * weight[free] / weight[free].sum()
        over = free & (want > 3 * per["size"].to_numpy() + 1e-9)
        if not over.any():
            break
        want[over], free = 3 * per["size"].to_numpy()[over], free & ~over
    assert np.allclose(per["target"], want)
    assert (abs(per["taken"] - per["target"]) <= 0.02 * per["target"] + 1).all()


def test_op5_shards_have_equal_bytes_and_keep_equal_texts(spark):
    got = queries.op5_sharding(spark, f"{DATA}/sf0.01").toPandas()
    docs = pd.read_parquet(f"{DATA}/sf0.01/documents.parquet").set_index("doc_id")["text"]
    raw = docs.map(lambda t: (t or "").encode())
    assert (got["size"] == got["doc_id"].map(raw.map(len)) + 1).all()
    assert (got["text_crc32"] == got["doc_id"].map(raw.map(zlib.crc32))).all()
    per = got.groupby("shard")["size"].sum()
    assert sorted(per.index) == list(range(8)) and per.max() < 1.05 * per.mean() and per.min() > 0.95 * per.mean()
    got["text"] = got["doc_id"].map(raw)
    assert (got.groupby("text")["shard"].nunique() == 1).all()
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))


def test_a_text_in_most_rows_is_divided_and_targets_hold(spark):
    hot = "same " * 50
    rows = [(i, hot if i % 3 else f"text {i} " * (i % 40), "en", f"s{i % 5}") for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    per = shard.assign(docs, 8).toPandas().groupby("shard")["size"].sum()
    assert per.max() < 1.06 * per.mean() and per.min() > 0.94 * per.mean()
    out = shard.shard_documents(docs, 10_000).toPandas()
    assert sorted(out["doc_id"]) == list(range(3000))
    per = out.groupby("shard")["text"].agg(lambda t: sum(len(x) + 1 for x in t))
    assert per.max() <= 10_000 * 1.1 and len(per) > 64  # two rounds of the tree
    assert shard.shard_documents(docs.limit(0), 10_000).count() == 0


@pytest.mark.parametrize("mode", ["documents", "spans"])
def test_decontamination_in_several_passes_gives_the_same(spark, mode):
    rng = np.random.default_rng(3)
    vocabulary = [f"w{i}" for i in range(60)]
    items = [(str(i), " ".join(rng.choice(vocabulary, 14))) for i in range(12)] + [(None, "null item words that count as hits one two three four"), ("x", None)]
    texts = [" ".join(rng.choice(vocabulary, 40)) for _ in range(30)] + [None, ""]
    texts += [f"{texts[i]} {items[i][1]} end" for i in range(12)] + [items[12][1] + " tail"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id string, text string").coalesce(1)
    one = {r["doc_id"]: r["text"] for r in decontaminate.decontaminate(docs, bench, mode=mode).collect()}
    many = {r["doc_id"]: r["text"] for r in decontaminate.decontaminate(docs, bench, mode=mode, block_bytes=100, max_blocks=1).collect()}
    assert one == many and len(one) == (32 if mode == "documents" else len(texts))
    a = sorted(map(tuple, decontaminate.contamination(docs, bench).collect()))
    assert a == sorted(map(tuple, decontaminate.contamination(docs, bench, block_bytes=100, max_blocks=2).collect()))
    null_item = next(r for r in a if r[0] == len(texts) - 1)
    assert null_item[2] == 11 and null_item[3] == 0 and null_item[5]


def test_op7_recall_with_few_lists_probed(spark):
    rng = np.random.default_rng(1)
    centres = rng.normal(size=(300, 32))
    x = centres[rng.integers(0, 300, 20000)] + 0.35 * rng.normal(size=(20000, 32))
    x[7] = 0
    rows = [(i, v) for i, v in enumerate(x.tolist())] + [(20000, None), (20001, [float("nan")] * 32), (20002, [1.0]), (20003, [float("inf")] * 32), (40, x[40].tolist())]
    frame = spark.createDataFrame(pd.DataFrame(rows, columns=["vec_id", "embedding"]), "vec_id long, embedding array<double>")
    got = ann.search(frame, every=200).toPandas()
    index = ann.fit(x[:: 2], 64, seed=7)
    assert ann.probes_for(x[:: 2], index, 20, 0.98) < 0.5 * 64  # what is read is well below everything
    hits = []
    for q in range(0, 20000, 200):
        s = x @ x[q]
        s[[q, 7]] = -np.inf
        best = np.lexsort((np.arange(20000), -s))[:20]
        own = got[got["query_id"] == q].sort_values("rank")
        assert own["rank"].tolist() == list(range(1, 21)) and np.allclose(own["score"], s[own["vec_id"]])
        hits.append(len(set(best) & set(own["vec_id"])) / 20)
    assert np.mean(hits) >= 0.9
    assert not set(got["vec_id"]) & {7, 20000, 20001, 20002, 20003}


def test_forests_connect_what_links_connect():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    fps = base[rng.integers(0, 40, 6000)]
    for _ in range(3):
        fps = fps ^ np.where(rng.random(6000) < 0.8, np.uint64(1) << rng.integers(0, 64, 6000, dtype=np.uint64), np.uint64(0))
    fps = np.unique(fps)
    assert len(fps) > 3000

    def roots(pairs):
        at = list(range(len(fps)))

        def find(i):
            while at[i] != i:
                at[i] = at[at[i]]
                i = at[i]
            return i

        for a, b in pairs:
            at[max(find(a), find(b))] = min(find(a), find(b))
        return [find(i) for i in range(len(fps))]

    found = simhash.forest(fps[:, None], 4)
    assert all((int(fps[a]) ^ int(fps[b])).bit_count() <= 4 for a, b in found)
    near = [(i, int(j)) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps ^ fps[i]) <= 4) if j > i]
    assert roots(found) == roots(near)


PAGE = """<!DOCTYPE html><html><head><title>Not this</title><style>p{}</style></head><body>
<header class="site-header"><a href="/">Site name</a></header><nav><ul><li><a href=a>Home</a></li><li><a href=b>News</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies.</p></div>
<article><h1>A title &amp; more</h1><p>First   paragraph with <b>bold</b>words, and
a line.</p><p>Second paragraph, which is &eacute;qually long. It has two sentences.<br>After a break.</p>
<script>var x = "<p>no</p>";</script><ul><li>One point of the list</li><li>Another point</li></ul></article>
<section class="comments"><h3>Comments</h3><div class="comment"><p>Nice text, thanks a lot.</p></div></section>
<aside class="sidebar"><h3>Related</h3><ul><li><a href=c>Other article</a></li></ul></aside>
<form class="search"><label>Search</label><button>Go</button></form><footer>Copyright by us</footer></body></html>"""


def test_op10_takes_the_article_alone():
    got = html_text.extract(PAGE, html_text.default_model())
    assert got == "A title & more First paragraph with boldwords, and a line. Second paragraph, which is équally long. It has two sentences. After a break. One point of the list Another point"


def test_op10_labels_held_out_pages():
    model = html_text.default_model()
    right = total = 0
    for tree, labels in html_text.labelled_pages(150, seed=99):
        for i, p in enumerate(html_text.marginals(tree, model)):
            if tree.tag[i] not in html_text.HIDDEN:
                right += (p > 0.5) == bool(labels[i])
                total += 1
    assert right / total > 0.98


def test_sum_product_equals_enumeration():
    model = html_text.default_model()
    tree = html_text.parse("<div class=post><p>Some words, and more of them. Yes.</p><ul><li><a href=x>link</a></li></ul></div><footer>end</footer>")
    n, own = len(tree.tag), html_text.features(tree)
    unary = [sum(model.unary.get(f, 0.0) for f in fs) for fs in own]
    mass = np.zeros((n, 2))
    for state in range(1 << n):
        y = [state >> i & 1 for i in range(n)]
        e = sum(u for u, v in zip(unary, y) if v) + sum(model.pair[html_text.kind(tree.tag[i])][y[tree.parent[i]]][y[i]] for i in range(1, n))
        for i in range(n):
            mass[i, y[i]] += np.exp(e)
    assert np.allclose(html_text.marginals(tree, model), mass[:, 1] / mass.sum(axis=1), atol=1e-9)


@pytest.mark.parametrize("piece", ['<a "', "<a", "<b></x>", "<div>", "<b><hr>", "<div><li>", "<p>", "<td>", "<", "</p>", "<a '\""])
def test_odd_pages_take_time_in_proportion(piece):
    model = html_text.default_model()

    def seconds(n):
        start = time.perf_counter()
        html_text.extract(piece * (n // len(piece)), model)
        return time.perf_counter() - start

    seconds(1 << 12)
    assert seconds(1 << 18) < 12 * max(seconds(1 << 16), 0.05)
