"""The registered queries of the training-data operators, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch.llm import ann, html_text, language, media, minhash, mixing, pieces, pseudo_likelihood, suffix_dedup, warc
from treesearch.llm.common import table


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "copies", "part")


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"), digest_only=True)
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op3_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.main_text(table(spark, sf_dir, "pages"))


def op4_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudo_likelihood.score_documents(table(spark, sf_dir, "documents"))


def op5_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.features(media.store(table(spark, sf_dir, "documents")))


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampled pieces of every text, with digests of the text and of what the pieces decode to."""
    return pieces.round_trip(table(spark, sf_dir, "documents"))


def op7_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents"), k=2)


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents")).select("doc_id", "held_out", "lang_pred", "score")


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    files, root = warc.archive(pages)
    return warc.read_captures(pages.select("url"), files, root).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op10_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of the mix that no draw decides."""
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", F.round("target", 4).alias("target"))


def media_payloads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is read back from the stored images."""
    return media.features(media.store(table(spark, sf_dir, "documents"))).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256")


def pieces_decoded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What sampled pieces decode to."""
    return pieces.round_trip(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "decoded_sha256")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_mix_sources": op1_mix_sources,
        "op2_suffix_dedup": op2_suffix_dedup,
        "op3_main_text": op3_main_text,
        "op4_pseudo_likelihood": op4_pseudo_likelihood,
        "op5_media_columns": op5_media_columns,
        "op6_sentencepiece": op6_sentencepiece,
        "op7_minhash": op7_minhash,
        "op8_language": op8_language,
        "op9_warc": op9_warc,
        "op10_nearest": op10_nearest,
        "mix_targets": mix_targets,
        "media_payloads": media_payloads,
        "pieces_decoded": pieces_decoded,
    }


def oracle_sql() -> dict[str, str]:
    return {
        # every 50 bytes of a text by their digest; runs of repeats are merged, what stays is joined again
        "op2_suffix_dedup": r"""
            WITH b AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
            c AS (SELECT doc_id, p * 1000 AS pos, substring(h, p * 2000 + 1, 2098) AS x FROM (SELECT doc_id, h, unnest(range(CAST(ceil(len(h) / 2000) AS BIGINT))) AS p FROM b)),
            w AS MATERIALIZED (SELECT doc_id, pos + j AS i, md5_number(substring(x, CAST(2 * j + 1 AS BIGINT), 100)) AS g FROM (SELECT doc_id, pos, x, unnest(range(least(1000, len(x) // 2 - 49))) AS j FROM c WHERE len(x) >= 100)),
            m AS (SELECT g, min(doc_id) AS lo, max(doc_id) AS hi FROM w GROUP BY 1 HAVING min(doc_id) < max(doc_id)),
            s AS (SELECT doc_id, i FROM w JOIN m USING (g) WHERE lo < doc_id),
            o AS (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 THEN 0 ELSE 1 END AS new FROM s),
            f AS (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS r FROM o),
            r AS MATERIALIZED (SELECT doc_id, r, min(i) AS a, max(i) + 50 AS z FROM f GROUP BY 1, 2),
            k AS (SELECT r.doc_id, count(*) AS n_spans, sum(z - a) AS n_removed FROM r GROUP BY 1),
            q AS (SELECT doc_id, a, z, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM r),
            t AS (SELECT q.doc_id, string_agg(substring(h, CAST(2 * before + 1 AS BIGINT), CAST(2 * (a - before) AS BIGINT)), '' ORDER BY a) || substring(any_value(h), CAST(2 * max(z) + 1 AS BIGINT)) AS kept FROM q JOIN b USING (doc_id) GROUP BY 1)
            SELECT b.doc_id, CAST(len(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(kept, h))) AS kept_sha256
            FROM b LEFT JOIN k USING (doc_id) LEFT JOIN t USING (doc_id)
        """,
        # links by counting shared shingles, components by following links
        "op7_minhash": r"""
            WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
            s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) WHEN len(w) = 1 THEN [w[1]] ELSE [] END) AS g FROM d),
            k AS MATERIALIZED (SELECT g, row_number() OVER () AS i FROM (SELECT g FROM s GROUP BY 1 HAVING count(*) > 1)),
            e AS MATERIALIZED (SELECT s.doc_id, k.i FROM s JOIN k USING (g)),
            n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
            p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM e AS a JOIN e AS b ON a.i = b.i AND a.doc_id < b.doc_id GROUP BY 1, 2),
            l AS MATERIALIZED (SELECT u, v FROM p JOIN n AS x ON x.doc_id = u JOIN n AS y ON y.doc_id = v WHERE 100 * c >= 80 * (x.n + y.n - c)),
            r AS (WITH RECURSIVE r(id, c) AS (SELECT v, u FROM l UNION SELECT u, v FROM l UNION SELECT r.id, CASE WHEN l.u = r.c THEN l.v ELSE l.u END FROM r JOIN l ON r.c = l.u OR r.c = l.v) SELECT id, min(c) AS c FROM r GROUP BY 1)
            SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(r.c, d.doc_id)) AS component_id, least(d.doc_id, coalesce(r.c, d.doc_id)) = d.doc_id AS kept
            FROM documents AS d LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.id = d.doc_id
        """,
        # caps are settled one after the other until none is above
        "mix_targets": r"""
            WITH RECURSIVE d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
            s AS (SELECT source, CAST(sum(size) AS BIGINT) AS n, [5.0, 2.0, 1.0][CAST((row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 + 1 AS INTEGER)] AS w FROM d GROUP BY 1),
            r AS (SELECT source, n, w, FALSE AS capped, 0 AS turn FROM s
                  UNION ALL SELECT source, n, w, capped OR left_ * w > 3 * n * open_, turn + 1 FROM (
                      SELECT *, sum(CASE WHEN capped THEN -2 * n ELSE n END) OVER () AS left_, sum(CASE WHEN capped THEN 0 ELSE w END) OVER () AS open_ FROM r) WHERE turn <= 40),
            z AS (SELECT source, n, CASE WHEN capped THEN 3.0 * n ELSE CAST(sum(CASE WHEN capped THEN -2 * n ELSE n END) OVER () AS DOUBLE) * w / sum(CASE WHEN capped THEN 0 ELSE w END) OVER () END AS target FROM r WHERE turn = 40)
            SELECT d.doc_id, d.size, z.n AS source_size, round(CAST(target AS DOUBLE), 4) AS target FROM d JOIN z ON d.source IS NOT DISTINCT FROM z.source
        """,
        "media_payloads": r"""
            WITH b AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
            p AS (SELECT doc_id, len(h) // 2 AS n, CASE WHEN len(h) = 0 THEN 576 ELSE CAST(ceil(len(h) / 1152) AS BIGINT) * 576 END AS m, h FROM b)
            SELECT doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(m AS BIGINT) AS payload_bytes, sha256(unhex(h || repeat('FF', CAST(m - n AS BIGINT)))) AS payload_sha256 FROM p
        """,
        "pieces_decoded": "SELECT doc_id, strlen(coalesce(text, '')) AS n_bytes, sha256(coalesce(text, '')) AS decoded_sha256 FROM documents",
        "op9_warc": r"""
            WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
            d AS (SELECT page_id, strlen(h) AS payload_bytes, sha256(h) AS payload_digest FROM p),
            f AS (SELECT payload_digest, min(page_id) AS first_id FROM d WHERE payload_bytes >= 100 GROUP BY 1)
            SELECT d.page_id, d.payload_bytes, d.payload_digest,
                   CASE WHEN f.first_id <> d.page_id THEN 'revisit' ELSE 'response' END AS record_type,
                   CASE WHEN f.first_id <> d.page_id THEN f.first_id END AS refers_to
            FROM d LEFT JOIN f ON d.payload_digest = f.payload_digest AND d.payload_bytes >= 100
        """,
    }
