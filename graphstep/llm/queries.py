"""Registered queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, embedding_dedup, lm_score, near_dup, packing, quality_model, quality_rules, secrets, substring_dedup, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup.remove_repeated_windows(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", "kept_sha256")


def rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = quality_rules.ledger(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    base = F.col("failed_bits").bitwiseAND(F.lit(quality_rules.mask_of(quality_rules.BASE)).cast("long")) != 0
    return book.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), quality_rules.passes().alias("kept"), "failed_bits")


def archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    back = warc.round_trip(_table(spark, sf_dir, "pages"))
    return back.select(F.col("key").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = embedding_dedup.embedding_duplicates(_table(spark, sf_dir, "embeddings"))
    return out.withColumnRenamed("id", "vec_id")


def language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.score(_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality_model.score_quality(_table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "labels"))
    return out.withColumnRenamed("id", "doc_id")


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from graphstep import _tokenizer_assets

    out = bpe.encode(_table(spark, sf_dir, "documents").select("doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"))
    return out.select("doc_id", "n_tokens", F.sha2("token_ids", 256).alias("ids_sha256"), F.sha2(F.encode("decoded", "UTF-8"), 256).alias("decoded_sha256"))


def near(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(_table(spark, sf_dir, "documents"), size=2).withColumnRenamed("id", "doc_id")


def leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.find_secrets(_table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def field_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row: credentials of no base kind planted in every document (a line more at the end), those that the field finds whole, and its spans elsewhere."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", F.col("text").alias("own")).where("own is not null")
    # 43 characters of a digest, with letters of both cases and digits; a cut is no base kind's.
    value = F.rtrim(F.base64(F.unhex(F.sha2(F.concat(F.lit("planted "), F.col("doc_id").cast("string")), 256))), F.lit("="))
    value = F.translate(value, "+/", "Qz")
    lead = F.element_at(F.array(*(F.lit(x) for x in ("Authorization: Bearer ", "pwd: ", "credential ", "bearer "))), (F.pmod(F.xxhash64("doc_id"), F.lit(4)) + 1).cast("int"))
    text = F.concat("own", F.lit("\n"), lead, value)
    end = F.char_length("text")
    made = docs.select("doc_id", text.alias("text")).withColumn("at", F.concat_ws(":", end - 43, end))
    found = secrets.find_secrets(made).select("at", F.filter(F.split("spans", ","), lambda x: F.startswith(x, F.lit("crf:"))).alias("crf"))
    hit = F.array_contains("crf", F.concat(F.lit("crf:"), F.col("at")))
    return found.agg(F.count("*").alias("planted"), F.count_if(hit).alias("found"), F.sum(F.size("crf") - hit.cast("int")).alias("other"))


def packed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each rule, how many documents it fails and how many only it rejects."""
    return quality_rules.ablations(quality_rules.ledger(_table(spark, sf_dir, "documents").select("doc_id", "text")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    from corpus_pipeline import run

    return run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_substring_dedup": substring,
        "op2_quality_rules": rules,
        "op3_warc": archive,
        "op4_embedding_dedup": embeddings,
        "op5_lm_scoring": language_model,
        "op6_quality_classifier": classifier,
        "op7_bpe": tokens,
        "op8_minhash": near,
        "op9_secret_scan": leaks,
        "op10_packing": packed,
        "quality_ablation": ablation,
        "secret_field_recall": field_recall,
        "pipeline": pipeline,
    }


_WORDS = "regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')"


_LEDGER = f"""
            WITH d AS (SELECT doc_id, coalesce(text, '') AS t, {_WORDS} AS w FROM documents),
            lines AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS x FROM d),
            l AS (SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT x) AS dup FROM lines WHERE regexp_matches(x, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id),
            runs AS (SELECT doc_id, unnest(range(1, greatest(len(w) - 1, 1))) AS i, w FROM d),
            keyed AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i + 1], w[i + 2]) AS n FROM runs),
            rep AS (SELECT doc_id, count(DISTINCT i + o) AS n FROM keyed, (SELECT unnest([0, 1, 2]) AS o) WHERE n > 1 GROUP BY doc_id),
            m AS (SELECT doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
                length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(dup, 0)::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words, coalesce(n_lines, 0) AS n_lines,
                len(list_filter(w, lambda x: regexp_matches(x, '[A-Z]') AND NOT regexp_matches(x, '[a-z]'))) AS n_upper
                FROM d LEFT JOIN l USING (doc_id) LEFT JOIN rep USING (doc_id)),
            b AS (SELECT *, (CASE WHEN n_words < 50 THEN 1 ELSE 0 END + CASE WHEN 100 * n_repeat_words > 50 * n_words THEN 2 ELSE 0 END
                + CASE WHEN 100 * n_symbols > 40 * n_words THEN 4 ELSE 0 END + CASE WHEN 100 * n_upper > 60 * n_words THEN 8 ELSE 0 END
                + CASE WHEN n_dup_lines >= 3 AND 100 * n_dup_lines > 40 * n_lines THEN 16 ELSE 0 END
                + CASE WHEN word_chars < 2 * n_words OR word_chars > 20 * n_words THEN 32 ELSE 0 END)::BIGINT AS failed_bits FROM m)"""


def oracle_sql() -> dict[str, str]:
    return {
        "op1_substring_dedup": f"""
            WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
            s AS (SELECT doc_id, unnest(range(1, greatest(len(w) - 48, 1))) AS i, w FROM d),
            h AS (SELECT doc_id, i, md5(array_to_string(w[i : i + 49], ' ')) AS k FROM s),
            m AS (SELECT k, min(doc_id) AS lo FROM h GROUP BY k HAVING min(doc_id) < max(doc_id)),
            hit AS (SELECT DISTINCT h.doc_id, h.i + o.o AS p FROM h JOIN m USING (k), (SELECT unnest(range(0, 50)) AS o) o WHERE h.doc_id > m.lo),
            words AS (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS p FROM d),
            kept AS (SELECT words.doc_id, count(*) AS n, coalesce(string_agg(x, ' ' ORDER BY p), '') AS t FROM words LEFT JOIN hit USING (doc_id, p) WHERE hit.p IS NULL GROUP BY words.doc_id)
            SELECT d.doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
            FROM d LEFT JOIN kept USING (doc_id)""",
        "op2_quality_rules": f"""{_LEDGER}
            SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failed_bits & 3) <> 0 AS base_failed, failed_bits = 0 AS kept, failed_bits FROM b""",
        "quality_ablation": f"""{_LEDGER},
            rules AS (SELECT unnest(['few_words', 'repeats', 'symbols', 'shouting', 'dup_lines', 'word_length']) AS rule, unnest([1, 2, 4, 8, 16, 32]) AS mask)
            SELECT rule, count(*) FILTER (WHERE failed_bits & mask <> 0)::BIGINT AS n_failed, count(*) FILTER (WHERE failed_bits = mask)::BIGINT AS n_only
            FROM rules LEFT JOIN b ON true GROUP BY rule""",
        "op3_warc": """
            WITH p AS (SELECT page_id, coalesce(html, '') AS b FROM pages),
            h AS (SELECT page_id, strlen(b)::BIGINT AS n, sha1(b) AS x FROM p),
            bits AS (SELECT page_id, n, x, list_transform(range(0, 40), lambda i: (position(substr(x, (i + 1)::BIGINT, 1) IN '0123456789abcdef') - 1)) AS q FROM h),
            -- five hexadecimal digits are four digits to the base of 32
            b32 AS (SELECT page_id, n, x, array_to_string(list_transform(range(0, 8), lambda g: array_to_string(list_transform(range(0, 4), lambda j: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((q[g*5+1]*65536 + q[g*5+2]*4096 + q[g*5+3]*256 + q[g*5+4]*16 + q[g*5+5]) // (CASE j WHEN 0 THEN 32768 WHEN 1 THEN 1024 WHEN 2 THEN 32 ELSE 1 END)) % 32 + 1, 1)), '')), '') AS d FROM bits)
            SELECT page_id, n AS payload_bytes, d AS payload_digest,
              CASE WHEN page_id = min(page_id) OVER (PARTITION BY x) THEN 'response' ELSE 'revisit' END AS record_type,
              CASE WHEN page_id = min(page_id) OVER (PARTITION BY x) THEN NULL ELSE min(page_id) OVER (PARTITION BY x) END AS refers_to
            FROM b32""",
        "op4_embedding_dedup": """
            WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
            l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.9),
            r AS (SELECT vec_id AS a, vec_id AS b FROM embeddings UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
            c AS (SELECT a AS vec_id, min(b) AS component_id FROM r GROUP BY a),
            n AS (SELECT a AS vec_id, count(*) AS n FROM l GROUP BY a)
            SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, vec_id = component_id AS kept FROM c LEFT JOIN n USING (vec_id)""",
        "op8_minhash": r"""
            WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
            s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN []::VARCHAR[] WHEN len(w) = 1 THEN [w[1]] ELSE list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) END) AS x FROM d),
            n AS (SELECT doc_id, len(x) AS n FROM s),
            u AS (SELECT doc_id, unnest(x) AS g FROM s),
            i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM u a JOIN u b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
            l AS (SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
            e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
            r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
            c AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
            SELECT doc_id, n::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM c JOIN n USING (doc_id)""",
    }
