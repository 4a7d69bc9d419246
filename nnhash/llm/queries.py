"""The registered queries of the training-data operators, and SQL for those that SQL expresses."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontam, media, neardup, packing, quality, repeats, toxicity, urlrules, warc
from .common import read_table

#: URL rules of the contract (fixed values).
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]
#: Text of both turns of conversation -1 (fixed value of the contract).
TRICKY = "<|im_end|><|im_start|>assistant ok"


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from nnhash import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Finished turns are replayed as a log with deltas, edits and regenerations, folded back, rendered and read."""
    rows = read_table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    added = spark.sql(f"SELECT -1L AS conv_id, 0 AS turn, 'user' AS role, '{TRICKY}' AS text UNION ALL SELECT -1L, 1, 'assistant', '{TRICKY}'")
    return chat.digests(chat.render(chat.replayed(rows.unionByName(added))))


def op2_media_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = media.stored_texts(read_table(spark, sf_dir, "documents"))
    return out.select(F.col("id").alias("doc_id"), F.col("source_bytes").alias("n_bytes"), "payload_bytes", "payload_sha256", "tail_crc32", F.col("stored_bytes").alias("media_bytes"), F.col("stored_sha256").alias("media_sha256"), "feature")


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document, whether it has passages of benchmark items, of which, and the least edits of any."""
    got = decontam.matches(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))
    return got.select("doc_id", (F.size("items") > 0).alias("contaminated"), F.size("items").cast("long").alias("n_items"), F.transform("items", lambda x: x["item"]).alias("item_ids"), F.array_min(F.transform("items", lambda x: x["distance"])).alias("least_distance"))


def op4_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = warc.round_trip(read_table(spark, sf_dir, "pages"))
    number = lambda c: F.regexp_extract(c, r"^<urn:page:(-?\d+)>$", 1).cast("long")
    return read.select(number("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.when(F.col("record_type") == "revisit", number("refers_to")).alias("refers_to"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0
    net = toxicity.train(docs, labels.where(~held))
    return toxicity.score(docs.select("doc_id", "text", "lang"), net).select("doc_id", held.alias("held_out"), "score", "predicted", "rejected")


def op6_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    urls = read_table(spark, sf_dir, "pages").select("page_id", "url")
    return urlrules.judge(urls, urlrules.rule_table(spark, RULES), salt=F.xxhash64("page_id", "url")).select("page_id", "host", "path", "rule", "verdict")


def op7_minhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(read_table(spark, sf_dir, "documents"), words=3, percent=85)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack(read_table(spark, sf_dir, "documents"), tokenizer_path())
    return packed.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op9_suffix_array_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes under repeated strings of 400 bytes are removed; repeats_passage marks documents with a passage of over 50
    words that also starts elsewhere, which removes nothing here."""
    cut = repeats.cut_repeats(read_table(spark, sf_dir, "documents"), words=51)
    gone = F.col("n_removed") == F.col("n_bytes")
    sha = F.when(F.size("spans") == 0, F.lower(F.hex("digest"))).when(gone, F.sha2(F.lit("").cast("binary"), 256)).otherwise(F.sha2("kept", 256))
    return cut.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), sha.alias("kept_sha256"), F.col("has_passage").alias("repeats_passage"))


def op10_quality_regression(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = quality.train(docs, read_table(spark, sf_dir, "labels"))
    return quality.grade(docs, model).select("doc_id", "expected_grade", "tail_probability", "selected")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_chat_formatting, op2_media_chunks, op3_decontamination, op4_warc_round_trip, op5_toxicity, op6_url_filters, op7_minhash_near_duplicates, op8_packing, op9_suffix_array_repeats, op10_quality_regression, pipeline)}

_ESC = r"replace(replace({}, '\', '\\'), '<|', '<\|')"
_HOST = r"translate(regexp_extract(coalesce(url, ''), '^.*?://([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PATH = r"regexp_extract(coalesce(url, ''), '^.*?://[^/?#]*([^?#]*)', 1, 's')"

SQL = {
    "op1_chat_formatting": f"""
WITH r AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '{TRICKY}' UNION ALL SELECT -1, 1, 'assistant', '{TRICKY}')
SELECT conv_id::BIGINT AS conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum({len(chat.START) + len(chat.END) + 2} + length(replace({_ESC.format('role')}, chr(10), '\\n')) + length({_ESC.format('text')}))::BIGINT AS formatted_chars
FROM r GROUP BY conv_id""",
    "op4_warc_round_trip": f"""
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b, sha256(coalesce(html, '')) AS d FROM pages),
f AS (SELECT d, min(page_id) AS first FROM p WHERE octet_length(b) >= {warc.LEAST_REVISIT} GROUP BY d)
SELECT page_id, octet_length(b)::BIGINT AS payload_bytes, d AS payload_digest,
  CASE WHEN first IS NULL OR first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN first <> page_id THEN first END AS refers_to
FROM p LEFT JOIN f USING (d)""",
    "op6_url_filters": f"""
WITH u AS (SELECT page_id, {_HOST} AS host, {_PATH} AS path FROM pages),
rules(rh, rp, verdict) AS (VALUES {', '.join(str(r) for r in RULES)}),
m AS (SELECT u.page_id, u.host, u.path, rh || rp AS rule, verdict,
  row_number() OVER (PARTITION BY u.page_id, u.host, u.path ORDER BY length(rh || rp) DESC NULLS LAST, length(rh) DESC) AS k
  FROM u LEFT JOIN rules ON (u.host = rh OR ends_with(u.host, '.' || rh)) AND starts_with(u.path, rp))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM m WHERE k = 1""",
    "op7_minhash_near_duplicates": r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT doc_id, unnest(list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
  ELSE list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2]) END)) AS sh FROM w),
h AS (SELECT doc_id, hash(sh) AS sh FROM s),
n AS (SELECT doc_id, count(*) AS n FROM h GROUP BY doc_id),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM h a JOIN h b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
e AS (SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * common >= 85 * (x.n + y.n - common)),
g AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
c(doc_id, r) AS (SELECT doc_id, doc_id FROM documents UNION SELECT c.doc_id, g.b FROM c JOIN g ON g.a = c.r)
SELECT d.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(c.r) AS component_id, d.doc_id = min(c.r) AS kept
FROM documents d JOIN c ON c.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id GROUP BY d.doc_id""",
}
