"""Registered queries of the llm subpackage: each applies one operator to a whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catseries import _tokenizer_assets

from catseries.llm import ann, bpe, chat_format, exact_dedup, html_extract, lang_id, license_scan, lm_score, mixing, near_dedup
from catseries.session import table


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: places and labels of the base phrases, labels of all rules, and the highest confidence. Null text: no words, empty labels, score 0."""
    both = license_scan.scan(table(spark, sf_dir, "documents"))
    labels = lambda found: F.array_sort(F.array_distinct(F.transform(found, lambda d: d["label"])))
    every = F.array_sort(F.array_union(labels("base"), labels("found")))
    score = F.array_max(F.transform(F.concat("base", "found"), lambda d: d["confidence"]))
    starts = F.transform("base", lambda d: d["first"])
    return both.select(
        "doc_id",
        "n_words",
        F.size("base").cast("long").alias("n_base"),
        F.array_min(starts).cast("long").alias("first_word"),
        F.array_max(starts).cast("long").alias("last_word"),
        F.array_join(labels("base"), ",").alias("base_labels"),
        F.array_join(every, ",").alias("labels"),
        F.coalesce(score, F.lit(0.0)).alias("score"),
        F.size("found").cast("long").alias("n_found"),
    )


def op2_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: size of its set of 3-word shingles, its component at 85 %, and whether it stays. Null or empty text: size 0, a component of its own."""
    found = near_dedup.near_duplicates(table(spark, sf_dir, "documents"), near_dedup.Settings(shingle=3, percent=85))
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: whether it was held out of the fit, predicted language, posterior. No letter or null text: und, score 0."""
    docs = table(spark, sf_dir, "documents")
    held_out = lang_id.fold(F.col("doc_id"), 4) == 2
    model = lang_id.fit(docs.where(~held_out))
    return lang_id.predict(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: number and digest of its token ids, and digest of what they decode to. Null text: no ids."""
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    back = bpe.encode(table(spark, sf_dir, "documents"), path, _tokenizer_assets.PATTERN, with_decoded=True)
    return back.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), ",").cast("binary"), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: its words, its source's words and target, and the words that the mix takes of it. Null text: 0 words; null source: a source of its own."""
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_tree_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five rows for each usable vector whose id is divisible by 50 (fewer, if there are fewer others): its nearest others, in order."""
    vectors = table(spark, sf_dir, "embeddings")
    return ann.search(vectors, vectors.where("vec_id % 50 = 0"))


def op7_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of pages: main text and its length. Null or empty html: empty text."""
    return html_extract.extract(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: the least id with an equal text, size of the group, whether the row stays, digest of the normalised text. Null text counts as empty."""
    found = exact_dedup.refine(table(spark, sf_dir, "documents"), with_digest=True)
    return found.select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each conversation and the planted one: turns and loss text read back from the formatted examples. Null text: empty turn."""
    given = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    planted = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    back = chat_format.read_back(chat_format.expand(given.unionByName(planted)))
    turns = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(turns, 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"),
        "formatted_chars",
    )


def op10_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each row of documents: tokens, known tokens, unigram base and the model's score. Null text: one end token."""
    docs = table(spark, sf_dir, "documents")
    held_out = lang_id.fold(F.col("doc_id"), 10) == 0
    model, counts = lm_score.train(docs.where(~held_out))
    scored = lm_score.score(docs, model, counts)
    return scored.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", F.lit(model.total).cast("long").alias("train_tokens"), "base_score", "score")


QUERIES = {
    "op10_maxent_lm": op10_maxent_lm,
    "op6_tree_ann": op6_tree_ann,
    "op7_html_extract": op7_html_extract,
    "op1_license_scan": op1_license_scan,
    "op2_minhash_near_dedup": op2_minhash_near_dedup,
    "op3_language_id": op3_language_id,
    "op4_byte_bpe": op4_byte_bpe,
    "op5_source_mixing": op5_source_mixing, "op8_exact_dedup": op8_exact_dedup, "op9_chat_format": op9_chat_format}

ORACLES = {
    "op2_minhash_near_dedup": r"""
        WITH RECURSIVE w AS (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
        s AS MATERIALIZED (
            SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 3 THEN list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2])
                WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS g FROM w),
        n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
        p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
        l AS MATERIALIZED (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * i >= 85 * (a.n + b.n - i)),
        b AS MATERIALIZED (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
        r AS (SELECT x AS doc_id, x AS far FROM b UNION SELECT r.doc_id, b.y FROM r JOIN b ON r.far = b.x),
        c AS (SELECT doc_id, min(far) AS least FROM r GROUP BY doc_id)
        SELECT doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.least, doc_id) AS component_id, coalesce(c.least, doc_id) = doc_id AS kept
        FROM documents LEFT JOIN n USING (doc_id) LEFT JOIN c USING (doc_id)""",
    "op5_source_mixing": r"""
        WITH d AS (
            SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, length(coalesce(text, '')) AS chars,
                length(regexp_replace(coalesce(text, ''), '[\x00-\x40\x5B-\x60\x7B-\x7F]+', '', 'g')) AS letters,
                (CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), md5(coalesce(text, ''))) || ':1'), 1, 12) AS BIGINT) + 0.5) / 281474976710656.0 AS u FROM documents),
        k AS (SELECT doc_id, source, size, -ln(u) / greatest(0.05::DOUBLE, CASE WHEN chars BETWEEN 3 * size AND 12 * size THEN 1.0::DOUBLE ELSE 0.5::DOUBLE END * letters / greatest(chars, 1)) AS key FROM d),
        s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM k GROUP BY source),
        w AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS w, 3 * source_size AS cap FROM s),
        l AS (SELECT a.source, (SELECT CAST(sum(source_size) AS DOUBLE) FROM s) AS whole,
                sum(CASE WHEN b.cap / b.w < a.cap / a.w THEN b.cap ELSE 0 END) AS before, sum(CASE WHEN b.cap / b.w < a.cap / a.w THEN 0 ELSE b.w END) AS ahead,
                any_value(a.cap / a.w) AS r FROM w a CROSS JOIN w b GROUP BY a.source),
        v AS (SELECT min_by((whole - before) / ahead, r) AS level FROM l WHERE (whole - before) / ahead <= r),
        t AS (SELECT source, source_size, least(w * level, CAST(cap AS DOUBLE)) AS target FROM w, v),
        e AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS epochs FROM t),
        o AS (SELECT k.*, source_size, target, epochs, target - epochs * source_size AS rest,
                sum(size) OVER (PARTITION BY k.source ORDER BY key, doc_id, size ROWS UNBOUNDED PRECEDING) - size AS before
            FROM k JOIN e ON k.source IS NOT DISTINCT FROM e.source)
        SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target,
            CAST(size * (epochs + CASE WHEN before + size / 2 <= rest AND (size > 0 OR rest > 0) THEN 1 ELSE 0 END) AS BIGINT) AS taken
        FROM o""",
    "op8_exact_dedup": r"""
        WITH d AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents),
             g AS (SELECT norm, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY norm)
        SELECT doc_id, keep_id, group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, sha256(norm) AS text_sha256
        FROM d JOIN g USING (norm)""",
    "op9_chat_format": r"""
        WITH c AS (
            SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
            UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')),
        e AS (
            SELECT *, 24 + length(replace(role, '\', '\\')) + length(regexp_replace(replace(text, '\', '\\'), '([<\[])(\||/?s>|/?INST\]|</?SYS>>)', '\1\\\2', 'g')) AS chars,
                row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) AS k,
                count(*) OVER (PARTITION BY conv_id) AS n FROM c),
        p AS (SELECT *, sum(chars) OVER (PARTITION BY conv_id ORDER BY k) AS upto FROM e)
        SELECT conv_id, count(*) AS n_turns,
            sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY k)) AS turns_sha256,
            CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
            sha256(coalesce(string_agg(text, '' ORDER BY k) FILTER (role = 'assistant'), '')) AS loss_sha256,
            CAST(sum(upto) FILTER (role = 'assistant' OR k = n) AS BIGINT) AS formatted_chars
        FROM p GROUP BY conv_id""",
}
