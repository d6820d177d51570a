"""The registered queries of these operators: thin digests of their results, and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.llm import ann, htmltext, licenses, linededup, media, mixing, packing, quality, secrets, simhash


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan_secrets(table(spark, sf_dir, "documents"), path_col="source")
    return found.select("doc_id", "start", "length", "kind", F.crc32(F.col("candidate").cast("binary")).alias("candidate_crc32"), F.round("score", 6).alias("score"), "is_secret")


def op2_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(table(spark, sf_dir, "documents"))
    return packed.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan_licenses(table(spark, sf_dir, "documents"))
    base = F.filter("matches", lambda m: m["base"])
    starts = F.transform(base, lambda m: m["first"])

    def joined(x):
        return F.array_join(F.array_sort(F.array_distinct(F.transform(x, lambda m: m["label"]))), ",")

    def has(prefix):
        return F.exists("matches", lambda m: m["label"].startswith(prefix))

    best = F.when(has("text-") | has("header-"), 1.0).when(has("notice-"), 0.9).when(F.size(base) > 0, 0.5).otherwise(0.0)
    return found.select("doc_id", "n_words", F.size(base).cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"), joined(base).alias("base_labels"), joined(F.col("matches")).alias("labels"), best.alias("score"))


def op4_flac_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = media.decode_blocks(media.encode_column(table(spark, sf_dir, "documents")))
    whole = F.aggregate("blocks", F.lit(b"").cast("binary"), lambda held, x: F.concat(held, x["pcm"]))
    read = read.select("doc_id", "n_bytes", "media", "feature", F.when(F.size("blocks") == 1, F.get("blocks", F.lit(0))["pcm"]).otherwise(whole).alias("pcm"))
    size = F.length("pcm")
    return read.select(
        "doc_id",
        "n_bytes",
        size.cast("long").alias("payload_bytes"),
        F.sha2("pcm", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(pcm, -32, 32)")).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        "feature",
    )


def op5_quality_ranking(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    ranker = quality.fit_ranker(docs, table(spark, sf_dir, "labels"))
    return quality.score_documents(docs.select("doc_id", "text"), ranker).select("doc_id", quality.held_out().alias("held_out"), "score", "predicted")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = linededup.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return kept.select("doc_id", "n_lines", "n_removed", F.length("text").cast("long").alias("kept_chars"), "text")


def op7_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), k=3, words=1, distance=3)
    return found.select("doc_id", F.lower(F.hex("fp")).alias("fingerprint"), F.col("component").alias("component_id"))


def op8_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix_sources(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op9_graph_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"))


def op10_html_tree_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = htmltext.extract_pages(table(spark, sf_dir, "pages"))
    return text.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def queries() -> dict:
    return {
        "op1_secret_scan": op1_secret_scan,
        "op2_harmonic_packing": op2_harmonic_packing,
        "op3_license_scan": op3_license_scan,
        "op4_flac_media": op4_flac_media,
        "op5_quality_ranking": op5_quality_ranking,
        "op6_line_dedup": op6_line_dedup,
        "op7_simhash_near_dedup": op7_simhash_near_dedup,
        "op8_source_mixing": op8_source_mixing,
        "op9_graph_search": op9_graph_search,
        "op10_html_tree_text": op10_html_tree_text,
    }


# --- SQL --------------------------------------------------------------------

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _license_sql() -> str:
    lower = f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')"
    words = f"regexp_extract_all({lower}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
    places, labels = [], []
    for phrase, label in licenses.BASE_PHRASES:
        test = " AND ".join(f"w[i + {j}] = '{x}'" for j, x in enumerate(phrase.split()))
        places.append(f"list_filter(range(1, len(w) + 1), lambda i: {test})")
        labels.append(f"CASE WHEN len({places[-1]}) > 0 THEN '{label}' END")
    more = [f"CASE WHEN regexp_matches(j, '(^| ){licenses.as_regex(licenses.parse_template(t))}') THEN '{label}' END" for label, t in licenses.TEMPLATES]

    def joined(x):
        return f"array_to_string(list_sort(list_filter([{', '.join(x)}], lambda x: x IS NOT NULL)), ',')"

    return f"""
    WITH a AS (SELECT doc_id, {words} AS w FROM documents),
    b AS (SELECT doc_id, w, array_to_string(w, ' ') || ' ' AS j, flatten([{', '.join(places)}]) AS p FROM a),
    c AS (SELECT doc_id, len(w)::BIGINT AS n_words, len(p)::BIGINT AS n_base, (list_min(p) - 1)::BIGINT AS first_word, (list_max(p) - 1)::BIGINT AS last_word,
          {joined(labels)} AS base_labels, {joined(labels + more)} AS labels FROM b)
    SELECT *, CASE WHEN labels LIKE '%text-%' OR labels LIKE '%header-%' THEN 1.0 WHEN labels LIKE '%notice-%' THEN 0.9 WHEN n_base > 0 THEN 0.5 ELSE 0.0 END::DOUBLE AS score FROM c"""


MIXING_SQL = """
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size, md5(coalesce(doc_id::VARCHAR, '') || '/' || md5(coalesce(text, ''))) AS k FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
r AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS n FROM s),
w AS (SELECT *, CASE n % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w, source_size * 2.0::DOUBLE AS cap FROM r),
f AS (SELECT *, (sum(source_size) OVER ()::DOUBLE * 1.5::DOUBLE - coalesce(sum(cap) OVER p, 0.0)) / (sum(w) OVER () - coalesce(sum(w) OVER p, 0.0)) AS level,
      row_number() OVER (ORDER BY cap / w, n) AS turn FROM w WINDOW p AS (ORDER BY cap / w, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
g AS (SELECT arg_min(level, turn) AS level FROM f WHERE level * w <= cap),
t AS (SELECT f.source, f.source_size, CASE WHEN g.level IS NULL THEN f.cap ELSE least(f.cap, g.level * f.w) END AS target FROM f LEFT JOIN g ON true),
b AS (SELECT *, floor(target + 0.5)::BIGINT AS budget FROM t),
e AS (SELECT d.doc_id, d.size, b.source_size, b.target, CASE WHEN b.source_size > 0 THEN b.budget // b.source_size ELSE 0 END AS epochs, b.budget,
      sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS before
      FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target, (epochs * size + greatest(0, least(size, budget - epochs * source_size - before)))::BIGINT AS taken FROM e"""


def oracle_sql() -> dict[str, str]:
    return {"op3_license_scan": _license_sql(), "op8_source_mixing": MIXING_SQL}
