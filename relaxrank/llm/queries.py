"""The queries opN_<name> over the given tables, with production parameters, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxrank.llm import ann, decontaminate, html_text, language, lines, mixing, shard, simhash, substrings, toxicity
from relaxrank.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def _fold(n: int):
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(n))


def op1_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document, learnt from the two folds that aren't held out."""
    docs = table(spark, sf_dir, "documents")
    held = F.coalesce(_fold(3) == 1, F.lit(False))
    dictionaries = language.learn(docs.where(~held))
    return language.identify(docs, dictionaries, keep=[F.col("doc_id"), held.alias("held_out")])


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity score of every document, learnt from the labels of four folds."""
    docs = table(spark, sf_dir, "documents")
    held = F.coalesce(_fold(5) == 0, F.lit(False))
    model = toxicity.learn(toxicity.labelled(docs.where(~held), table(spark, sf_dir, "labels")))
    scored = docs.select("doc_id", held.alias("held_out"), toxicity.scorer(model)(F.col("text")).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines that later occurrences of three-line windows cover, in all documents."""
    out = lines.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of all documents that repeated 400-byte strings cover."""
    return substrings.removal_report(table(spark, sf_dir, "documents"), length=400)


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """K-d tree shards of near equal bytes over all documents."""
    out = shard.assign(table(spark, sf_dir, "documents"), 8)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of all documents and the components of their links."""
    out = simhash.near_components(table(spark, sf_dir, "documents"), words=4, radius=4)
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op7_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of every vector whose id is divisible by 20, by inner product."""
    return ann.search(table(spark, sf_dir, "embeddings"), every=20, k=20)


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that the mix takes of every document."""
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark windows in all documents."""
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    out = table(spark, sf_dir, "pages").select("page_id", "url", html_text.extractor(html_text.default_model())(F.col("html")).alias("text"))
    return out.withColumn("n_chars", F.length("text").cast("long"))


QUERIES: dict[str, Query] = {
    "op1_language": op1_language,
    "op2_toxicity": op2_toxicity,
    "op3_line_dedup": op3_line_dedup,
    "op4_suffix_dedup": op4_suffix_dedup,
    "op5_sharding": op5_sharding,
    "op6_simhash": op6_simhash,
    "op7_neighbours": op7_neighbours,
    "op8_mixing": op8_mixing,
    "op9_decontaminate": op9_decontaminate,
    "op10_html_text": op10_html_text,
}

ORACLES: dict[str, str] = {
    "op3_line_dedup": """
        WITH l AS (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents),
        w AS (SELECT doc_id, ls, unnest(range(1, len(ls) - 1)) AS i FROM l WHERE len(ls) >= 3),
        o AS (SELECT doc_id, i, row_number() OVER (PARTITION BY ls[i], ls[i + 1], ls[i + 2] ORDER BY doc_id, i) AS nth FROM w),
        c AS (SELECT DISTINCT doc_id, i + k AS i FROM o, range(3) AS r(k) WHERE nth > 1),
        e AS (SELECT doc_id, unnest(ls) AS line, unnest(range(1, len(ls) + 1)) AS i FROM l)
        SELECT e.doc_id, count(*) AS n_lines, count(c.i) AS n_removed,
               sha256(coalesce(string_agg(line, chr(10) ORDER BY e.i) FILTER (WHERE c.i IS NULL), '')) AS kept_sha256
        FROM e LEFT JOIN c USING (doc_id, i) GROUP BY e.doc_id""",
    "op8_mixing": r"""
        WITH RECURSIVE d AS (
            SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
                   md5('mix|' || doc_id::VARCHAR) AS tie FROM documents),
        s AS (
            SELECT source, sum(size)::BIGINT AS source_size,
                   [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight FROM d GROUP BY source),
        t AS (SELECT *, 3.0 * source_size AS lim, 3.0 * source_size / weight AS reach, sum(source_size) OVER () AS total, sum(weight) OVER () AS every FROM s),
        v AS (
            SELECT *, (total - coalesce(sum(lim) OVER o, 0)) / nullif(every - coalesce(sum(weight) OVER o, 0), 0) AS level FROM t
            WINDOW o AS (ORDER BY reach, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
        g AS (SELECT source, source_size, least(lim, weight * (SELECT min_by(level, reach) FROM v WHERE level <= reach)) AS target FROM v),
        r AS (SELECT *, least(3.0, round(target / source_size, 9)) AS rate FROM g),
        p AS (
            SELECT d.*, source_size, target, rate, floor(rate) AS low,
                   row_number() OVER (PARTITION BY d.source ORDER BY least(47, floor(log2(size + 1.0) * 2.0)) DESC, substr(tie, 1, 1), size DESC, tie, doc_id) AS nth
            FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source),
        walk AS (
            SELECT source, 0::BIGINT AS nth, 0.0::DOUBLE AS error, 0::DOUBLE AS copies FROM r
            UNION ALL
            SELECT p.source, p.nth,
                   CASE WHEN abs(walk.error + (low - rate) * size + size) < abs(walk.error + (low - rate) * size) AND low < 3
                        THEN walk.error + (low - rate) * size + size ELSE walk.error + (low - rate) * size END,
                   CASE WHEN abs(walk.error + (low - rate) * size + size) < abs(walk.error + (low - rate) * size) AND low < 3 THEN low + 1 ELSE low END
            FROM walk JOIN p ON p.source IS NOT DISTINCT FROM walk.source AND p.nth = walk.nth + 1 WHERE p.nth <= 256)
        SELECT p.doc_id, p.size::BIGINT AS size, p.source_size, p.target::DOUBLE AS target,
               (p.size * coalesce(walk.copies, least(3, low + (floor(p.nth * (rate - low) + 0.5) > floor((p.nth - 1) * (rate - low) + 0.5))::INT)))::BIGINT AS taken
        FROM p LEFT JOIN walk ON walk.source IS NOT DISTINCT FROM p.source AND walk.nth = p.nth""",
    "op9_decontaminate": r"""
        WITH d AS (
            SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
        b AS (
            SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
        n AS (SELECT item_id, w, least(10, len(w)) AS k FROM b WHERE len(w) > 0),
        bw AS (SELECT DISTINCT item_id, k, array_to_string(w[i:i + k - 1], ' ') AS win FROM (SELECT *, unnest(range(1, len(w) - k + 2)) AS i FROM n)),
        ks AS (SELECT DISTINCT k FROM bw),
        dw AS (SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS win FROM (SELECT d.doc_id, d.w, ks.k, unnest(range(1, len(d.w) - ks.k + 2)) AS i FROM d, ks)),
        hit AS (SELECT doc_id, i, k, item_id FROM dw JOIN bw USING (k, win)),
        hw AS (SELECT doc_id, count(DISTINCT i + j) AS n_hit FROM hit, range(10) AS r(j) WHERE j < k GROUP BY doc_id),
        hi AS (SELECT doc_id, count(item_id) AS n_items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id)
        SELECT d.doc_id, coalesce(len(w), 0)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
               sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN hw USING (doc_id) LEFT JOIN hi USING (doc_id)""",
}
