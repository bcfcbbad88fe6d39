"""What SQL can say of the operators' results: columns and laws that DuckDB works out by itself from the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrounds.llm import bestfit_packing, common, interleaved_media, jaccard_join, pii_bootstrap, quality_rules, sharding


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return common.table(spark, sf_dir, "documents")


def contract_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows, bytes and shards; places without gaps; shards that differ by no more than the greatest slot."""
    rows = sharding.shard_documents(_documents(spark, sf_dir), shards=8)
    slots = rows.groupBy("shard", "virtual_slot").agg(F.sum("size").alias("bytes"), F.count("*").alias("n"), F.min("slot").alias("low"), F.max("slot").alias("high"), F.sum("slot").alias("places"))
    shards = slots.groupBy("shard").agg(F.sum("bytes").alias("bytes"), F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high"), F.sum("places").alias("places"), F.max("bytes").alias("slot"))
    gapless = F.every((F.col("low") == 0) & (F.col("high") == F.col("n") - 1) & (F.col("places") * 2 == F.col("n") * (F.col("n") - 1)))
    return shards.agg(F.sum("n").alias("n_rows"), F.sum("bytes").alias("n_bytes"), F.count("*").alias("shards"), gapless.alias("gapless"), (F.max("bytes") - F.min("bytes") <= F.max("slot")).alias("near_equal"))


def contract_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_join(_documents(spark, sf_dir)).select("doc_id", "class_id", "n_links", "n_copies")


def contract_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(_documents(spark, sf_dir)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def contract_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_bootstrap.find_personal_data(_documents(spark, sf_dir)).select("doc_id", "n_email", "n_ip", "n_card", "n_phone")


def contract_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interleaved_media.document_media(_documents(spark, sf_dir)).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256")


def contract_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document, its pieces follow each other; per sequence, places have no gap and end within the limit."""
    pieces = bestfit_packing.pack_documents(_documents(spark, sf_dir))
    by_sequence, by_document = Window.partitionBy("sequence_id").orderBy("offset"), Window.partitionBy("doc_id").orderBy("piece")
    ends = F.coalesce(F.lag(F.col("offset") + F.col("length")).over(by_sequence), F.lit(0))
    starts = F.coalesce(F.lag(F.col("start") + F.col("length")).over(by_document), F.lit(0))
    marked = pieces.withColumns({"fits": (F.col("offset") == ends) & (F.col("offset") + F.col("length") <= bestfit_packing.LIMIT), "follows": F.col("start") == starts, "cut_well": (F.col("piece") == 0) | (F.col("length") == bestfit_packing.LIMIT)})
    return marked.agg(F.count_distinct("doc_id").alias("documents"), F.every("fits").alias("fit"), F.every("follows").alias("follow"), F.every("cut_well").alias("cut_well"))


_WORDS = r"list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"

ORACLES = {
    "contract_sharding": "SELECT count(*)::BIGINT AS n_rows, sum(strlen(coalesce(text, '')) + 1)::BIGINT AS n_bytes, 8::BIGINT AS shards, TRUE AS gapless, TRUE AS near_equal FROM documents",
    "contract_jaccard_join": f"""WITH RECURSIVE d AS (SELECT doc_id, {_WORDS} AS words FROM documents),
        c AS MATERIALIZED (SELECT min(doc_id) AS rep, count(*) AS copies, words FROM d WHERE len(words) > 0 GROUP BY words),
        s AS MATERIALIZED (SELECT DISTINCT rep, unnest(CASE WHEN len(words) < 5 THEN [array_to_string(words, ' ')] ELSE list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' ')) END) AS g FROM c),
        z AS (SELECT rep, count(*) AS n FROM s GROUP BY rep),
        p AS MATERIALIZED (SELECT a.rep AS a, b.rep AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.rep <> b.rep GROUP BY 1, 2),
        l AS MATERIALIZED (SELECT p.a, p.b FROM p JOIN z x ON x.rep = p.a JOIN z y ON y.rep = p.b WHERE 10 * k >= 8 * (x.n + y.n - k)),
        r(k, rep, root) AS (SELECT 0, rep, rep FROM c UNION ALL
          SELECT k + 1, rep, min(root) FROM (SELECT r.k, r.rep, r.root FROM r WHERE r.k < 12 UNION ALL SELECT r.k, l.b, r.root FROM r JOIN l ON l.a = r.rep WHERE r.k < 12) GROUP BY k, rep)
        SELECT d.doc_id, coalesce(r.root, d.doc_id)::BIGINT AS class_id, (coalesce(c.copies, 1) - 1 + coalesce((SELECT sum(o.copies) FROM l JOIN c o ON o.rep = l.b WHERE l.a = c.rep), 0))::BIGINT AS n_links, coalesce(c.copies, 1)::BIGINT AS n_copies
        FROM d LEFT JOIN c ON c.words = d.words LEFT JOIN r ON r.rep = c.rep AND r.k = 12""",
    "contract_quality_rules": rf"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text, {_WORDS} AS words FROM documents),
        w AS (SELECT doc_id, unnest(words) AS w, generate_subscripts(words, 1) AS i, len(words) AS n FROM d),
        t AS (SELECT doc_id, i, n, w, lead(w) OVER o AS w2, lead(w, 2) OVER o AS w3 FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
        f AS (SELECT doc_id, i, w3 IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, w, w2, w3) > 1 AS again FROM t),
        g AS (SELECT doc_id, bool_or(again) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS again FROM f),
        h AS (SELECT doc_id, count(*) FILTER (WHERE again) AS n FROM g GROUP BY doc_id),
        e AS (SELECT doc_id, len(words)::BIGINT AS n_words, coalesce(list_sum(list_transform(words, lambda x: length(x))), 0)::BIGINT AS word_chars,
          length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d)
        SELECT e.doc_id, n_words, word_chars, n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(h.n, 0)::BIGINT AS n_repeat_words,
          n_words < 50 OR 100 * coalesce(h.n, 0) > 50 * n_words AS base_failed FROM e LEFT JOIN h USING (doc_id)""",
    "contract_personal_data": r"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
        m AS (SELECT doc_id, regexp_extract_all(text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+') AS emails, regexp_extract_all(text, '[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)') AS ips,
          list_transform(regexp_extract_all(text, '[0-9]([\x20-]?[0-9])+'), lambda x: regexp_replace(x, '[^0-9]', '', 'g')) AS cards, list_transform(regexp_extract_all(text, '\+[0-9][\x20().0-9-]+[0-9]'), lambda x: regexp_replace(x, '[^0-9]', '', 'g')) AS phones FROM d)
        SELECT doc_id, len(emails)::BIGINT AS n_email, len(list_filter(ips, lambda x: list_bool_and(list_transform(string_split(x, '.'), lambda y: coalesce(try_cast(y AS HUGEINT), 999) <= 255))))::BIGINT AS n_ip,
          len(list_filter(cards, lambda x: length(x) BETWEEN 16 AND 19 AND list_sum(list_transform(range(1, length(x) + 1), lambda i: CASE WHEN (length(x) - i) % 2 = 0 THEN x[i]::INTEGER ELSE 2 * x[i]::INTEGER - CASE WHEN x[i]::INTEGER > 4 THEN 9 ELSE 0 END END)) % 10 = 0))::BIGINT AS n_card,
          len(list_filter(phones, lambda x: length(x) BETWEEN 8 AND 15))::BIGINT AS n_phone FROM m""",
    "contract_media": r"""WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS data, strlen(coalesce(text, '')) AS n FROM documents), p AS (SELECT *, greatest(64, (n + 63) // 64 * 64) AS size FROM d)
        SELECT doc_id, n::BIGINT AS n_bytes, size::BIGINT AS payload_bytes, sha256(data || repeat('\x00'::BLOB, size - n)) AS payload_sha256 FROM p""",
    "contract_packing": "SELECT count(DISTINCT doc_id)::BIGINT AS documents, TRUE AS fit, TRUE AS follow, TRUE AS cut_well FROM documents",
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (contract_sharding, contract_jaccard_join, contract_quality_rules, contract_personal_data, contract_media, contract_packing)}
