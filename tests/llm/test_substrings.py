"""Repeated strings against brute force, with keys that are cut up because many documents share a passage."""

import numpy as np
import pytest

from relaxrank.llm import substrings


def _covered(raw: list[bytes], length: int) -> list[set[int]]:
    starts: dict[bytes, list[tuple[int, int]]] = {}
    for k, b in enumerate(raw):
        for i in range(len(b) - length + 1):
            starts.setdefault(b[i : i + length], []).append((k, i))
    hit: list[set[int]] = [set() for _ in raw]
    for where in starts.values():
        if len(where) > 1:
            for k, i in where:
                hit[k].update(range(i, i + length))
    return hit


@pytest.mark.parametrize("most,widths", [(1024, (32, 4, 1)), (2, (32, 4, 1)), (1, (5, 1)), (1, (1,))])
def test_hot_passages_equal_brute_force(spark, most, widths):
    rng = np.random.default_rng(5)
    letters = np.array(list("abcdefgh é"))
    word = lambda n: "".join(rng.choice(letters, n))
    hot = word(130)
    texts = [word(int(rng.integers(0, 60))) + hot[int(rng.integers(0, 9)) :] + word(int(rng.integers(0, 60))) for _ in range(40)]
    texts += [texts[0], texts[1] + hot, hot * 3, "ab" * 150, "z" * 400, "", None, word(90), word(50) + "ab" * 90]
    raw = [(t or "").encode() for t in texts]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    length, gram = 40, 12
    spans = substrings.repeated_spans(docs, length=length, gram=gram, most=most, widths=widths).collect()
    by_text: dict[bytes, set[int]] = {}
    for s in spans:
        by_text.setdefault(bytes(s["tk"]), set()).update(range(s["a"], s["b"]))
    keys = {r["doc_id"]: bytes(r["k"]) for r in docs.select("doc_id", substrings.text_key(docs.text).alias("k")).collect()}
    want = _covered(raw, length)
    for k in range(len(texts)):
        assert by_text.get(keys[k], set()) == want[k], (k, texts[k])
