"""The registered queries of the corpus operators: thin, whole tables, production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .common import documents


def _vocabulary(name: str) -> str:
    from layered_amq import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_ogg(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .ogg import ogg_digests

    return ogg_digests(documents(spark, sf_dir))


def op2_block_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .blocks import exact_groups

    return exact_groups(documents(spark, sf_dir))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from layered_amq import _tokenizer_assets

    from .bpe import bpe_digests

    return bpe_digests(documents(spark, sf_dir), _vocabulary("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lines import line_report

    return line_report(documents(spark, sf_dir))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secrets import default_sample, secret_report, train

    docs = documents(spark, sf_dir)
    return secret_report(docs, train(default_sample(docs)))


def op6_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffixes import passage_digests

    return passage_digests(documents(spark, sf_dir))


def op7_wordpiece_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .wordpiece import wordpiece_counts

    return wordpiece_counts(documents(spark, sf_dir), _vocabulary("piece_bpe_32k.model"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality_scores, train

    docs = documents(spark, sf_dir)
    return quality_scores(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op9_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard import jaccard_components

    return jaccard_components(documents(spark, sf_dir))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack_documents

    return pack_documents(documents(spark, sf_dir), _vocabulary("byte_bpe_50k.json"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ogg": op1_ogg,
    "op2_block_names": op2_block_names,
    "op3_byte_bpe": op3_byte_bpe,
    "op4_lines": op4_lines,
    "op5_secrets": op5_secrets,
    "op6_passages": op6_passages,
    "op7_wordpiece_counts": op7_wordpiece_counts,
    "op8_quality": op8_quality,
    "op9_jaccard": op9_jaccard,
    "op10_packing": op10_packing,
}

ORACLE_SQL: dict[str, str] = {
    "op2_block_names": """
        WITH d AS (
            SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents
        ), g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY t)
        SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id IS NOT DISTINCT FROM g.keep_id AS kept, sha256(d.t) AS text_sha256
        FROM d JOIN g USING (t)
    """,
    # Every 100-byte string in hexadecimal; those whose hash occurs once are left out before strings are compared.
    "op6_passages": """
        WITH d AS MATERIALIZED (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
        c AS (SELECT doc_id, k, substr(h, 512 * k + 1, 710) AS part FROM (SELECT doc_id, h, unnest(range((len(h) // 2 - 100) // 256 + 1)) AS k FROM d WHERE len(h) >= 200)),
        s AS MATERIALIZED (SELECT doc_id, 256 * k + i AS i, substr(part, 2 * i + 1, 200) AS g FROM (SELECT doc_id, k, part, unnest(range(least(256, len(part) // 2 - 99))) AS i FROM c)),
        m AS (SELECT hash(g) AS x FROM s GROUP BY x HAVING count(*) > 1),
        r AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY g ORDER BY doc_id, i) AS n FROM s WHERE hash(g) IN (SELECT x FROM m)) WHERE n > 1),
        g AS (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER w + 100 THEN 0 ELSE 1 END AS fresh FROM r WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
        p AS MATERIALIZED (SELECT doc_id, min(i) AS a, max(i) + 100 AS b FROM (SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i) AS k FROM g) GROUP BY doc_id, k),
        e AS (SELECT doc_id, b AS kept_from, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS kept_to FROM p UNION ALL SELECT doc_id, 0, min(a) FROM p GROUP BY doc_id),
        k AS (SELECT e.doc_id, string_agg(substr(h, 2 * kept_from + 1, 2 * (coalesce(kept_to, len(h) // 2) - kept_from)), '' ORDER BY kept_from) AS kept FROM e JOIN d USING (doc_id) GROUP BY e.doc_id),
        t AS (SELECT doc_id, sum(b - a)::BIGINT AS n_removed, count(*) AS n_spans FROM p GROUP BY doc_id)
        SELECT d.doc_id, len(h) // 2 AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept, h))) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id) LEFT JOIN t USING (doc_id)
    """,
    # All pairs that share a shingle, and everything that links reach.
    "op9_jaccard": r"""
        WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
        s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w) - 3))) AS i FROM w WHERE len(w) > 0)),
        n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
        c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
        l AS (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
        e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
        t AS (SELECT a AS doc_id, a AS root FROM e UNION SELECT e.b, t.root FROM t JOIN e ON e.a = t.doc_id)
        SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce((SELECT min(root) FROM t WHERE t.doc_id = w.doc_id), w.doc_id) AS component_id FROM w LEFT JOIN n USING (doc_id)
    """,
}
