"""Language identification by compression: the language whose zstandard dictionary encodes a text shortest.

Each language's dictionary is raw content: pieces of labelled texts, lower-cased, with everything that is not a letter
turned into a space. A text is normalised alike, cut into windows, and every window is compressed with each
dictionary; the language with the smallest sum wins. ``margin`` is the runner-up's excess per byte; a text whose margin
is narrower than ``min_margin`` is marked as rejected.

Defined results: null text and text without a letter is ``und`` with score 0; equal sums go to the smaller name; with
no labelled text everything is ``und``; repeated rows and further columns change nothing. Texts of fewer than ``SHORT``
bytes are repeated up to that size, as a compressor stores a few bytes as they are and tells no languages apart.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: ASCII but letters becomes a space; other scripts keep their bytes.
_LETTERS = bytes(i if i >= 0x80 or 0x61 <= i <= 0x7A else 32 for i in range(256))
UNDECIDED = "und"
#: Normalised bytes below which a text is repeated before it is compressed.
SHORT = 64


def normalise(text: str) -> bytes:
    return b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_LETTERS).split())


def learn(train: DataFrame, *, text: str = "text", label: str = "lang", dictionary_bytes: int = 32 << 10, piece_chars: int = 1024, max_labels: int = 1024) -> dict[str, bytes]:
    """Dictionary content per label, from a sample of at most about ``2 * dictionary_bytes`` of text per label.

    The sample is drawn by a hash of the text, and texts of a label are counted and drawn once however often they occur,
    so no label is lost to repeated rows; it doesn't depend on how the table is split. A label none of whose drawn pieces
    holds a letter can't be told by compression and isn't learnt.
    """
    rows = train.where(F.col(text).isNotNull() & F.col(label).isNotNull()).select(F.col(text).alias("text"), F.col(label).alias("label"))
    once = rows.groupBy("label", F.xxhash64("text").alias("mark")).agg(F.max(F.least(F.length("text"), F.lit(piece_chars))).alias("chars"))
    counts = once.groupBy("label").agg(F.sum("chars").alias("chars")).orderBy("label").limit(max_labels + 1).collect()
    if len(counts) > max_labels:
        raise ValueError(f"more than {max_labels} labels")
    if not counts:
        return {}
    share = F.create_map(*[F.lit(x) for r in counts for x in (r["label"], min(1.0, 2.0 * dictionary_bytes / max(1, r["chars"])))])
    mark = F.xxhash64("text")
    start = F.pmod(F.shiftright(mark, 20), F.greatest(F.length("text") - piece_chars + 1, F.lit(1))).cast("int") + 1
    drawn = rows.where(F.pmod(mark, F.lit(1 << 20)) < F.try_element_at(share, F.col("label")) * (1 << 20))
    pieces = drawn.select("label", mark.alias("mark"), F.col("text").substr(start, F.lit(piece_chars)).alias("piece")).distinct().collect()
    out: dict[str, bytearray] = {}
    for r in sorted(pieces, key=lambda r: (r["label"], r["mark"], r["piece"])):
        own = out.setdefault(r["label"], bytearray())
        if len(own) < dictionary_bytes:
            own += normalise(r["piece"]) + b" "
    out = {k: v for k, v in out.items() if v.strip()}
    least = min((len(v) for v in out.values()), default=0)
    # equal sizes, unless a label has very little text: no language gains by a larger dictionary
    kept = {k: bytes(v[-max(least, dictionary_bytes // 4) :]) for k, v in out.items()}
    return {k: v * (8 // len(v) + 1) if len(v) < 8 else v for k, v in kept.items()}  # zstandard takes 8 bytes or more


class Coder:
    """Compressed lengths of normalised text under each dictionary."""

    def __init__(self, dictionaries: dict[str, bytes], level: int = 12, window: int = 1024):
        self.names = sorted(dictionaries)
        self.window = window
        self.coders = []
        for n in self.names:
            d = zstandard.ZstdCompressionDict(dictionaries[n], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=level)
            self.coders.append(zstandard.ZstdCompressor(dict_data=d, level=level, write_content_size=False, write_checksum=False, write_dict_id=False).compress)

    def lengths(self, own: bytes) -> list[int]:
        n = self.window
        if len(own) < SHORT:  # so little is stored as it is: repeated, its first match in a dictionary shows
            own = (own + b" ") * (2 * SHORT // (len(own) + 1) + 1)
        if len(own) <= n:
            return [len(c(own)) for c in self.coders]
        parts = [own[i : i + n] for i in range(0, len(own) - n // 2, n)]
        parts[-1] = own[(len(parts) - 1) * n :]
        return [sum(map(len, map(c, parts))) for c in self.coders]

    def judge(self, text: str | None) -> tuple[str, float, float]:
        """(language, score from 0 to 1, margin in bytes saved per byte)."""
        if text is None or not self.names or not any(map(str.isalpha, text)):
            return UNDECIDED, 0.0, 0.0
        own = normalise(text)
        found = self.lengths(own)
        best = min(found)
        ranked = sorted(found)
        margin = (ranked[1] - best) / len(own) if len(ranked) > 1 and own else 0.0
        # bytes saved on the first 64 bytes' worth of text, as odds
        scale = min(1.0, 64 / max(1, len(own)))
        score = 1.0 / sum(2.0 ** max(-60.0, -(x - best) * scale * 8 / 4) for x in found)
        return self.names[found.index(best)], score, margin


def identify(docs: DataFrame, dictionaries: dict[str, bytes], *, text: str = "text", keep: list[Column] | None = None, level: int = 12, window: int = 1024, min_margin: float = 0.004) -> DataFrame:
    """The columns ``keep`` (all by default) and lang_pred, score, margin, accepted."""
    shared = docs.sparkSession.sparkContext.broadcast(dictionaries)
    own = docs.select(F.struct(*(keep if keep is not None else [F.col(f"`{c}`") for c in docs.columns])).alias("row"), F.col(text).alias("text"))

    def judge(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        coder = Coder(shared.value, level, window)
        for texts in parts:
            yield pd.DataFrame([coder.judge(t if isinstance(t, str) else None) for t in texts], columns=["lang_pred", "score", "margin"])

    judge.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.DataFrame]}
    found = F.pandas_udf(judge, "lang_pred string, score double, margin double")
    out = own.withColumn("found", found(F.col("text")))
    return out.select("row.*", "found.lang_pred", "found.score", "found.margin", (F.col("found.margin") >= min_margin).alias("accepted"))

