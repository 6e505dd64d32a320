"""The subpackage's queries and their SQL, added to the driver's tables by __spark_entry__.py."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .neardup import classes
from .packing import pack
from .quality import quality
from .runtime import table
from .sharding import shard
from . import langmix, media, personal, pieces, toxicity, urlfilter


def tokenizer_path(name: str) -> str:
    """Where a public tokenizer's file lies on this machine and on the executors."""
    from walkcover import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = quality(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "ratio_score")


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(spark, table(spark, sf_dir, "documents"))


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark, table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = shard(spark, table(spark, sf_dir, "documents"))
    return got.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.where(~toxicity.held_out()))
    got = toxicity.score(docs, model)
    return got.select("doc_id", toxicity.held_out().alias("held_out"), F.col("toxic_score").alias("score"), (F.col("toxic_score") >= toxicity.THRESHOLD).cast("int").alias("predicted"), F.size("passages").alias("n_passages"))


def op8_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = media.encode(table(spark, sf_dir, "documents"))
    feature = F.concat_ws(":", F.size("pairs").cast("string"), F.sha1(F.concat_ws(",", F.transform(F.arrays_zip("times", "pairs"), lambda x: F.concat_ws("@", x["pairs"].cast("string"), x["times"].cast("string"))))))
    return got.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", feature.alias("feature"), "times", "pairs")


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = langmix.identify(table(spark, sf_dir, "documents"))
    return got.select("doc_id", toxicity.held_out().alias("held_out"), "lang_pred", "score", F.size("mixture").alias("n_languages"))


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(spark, table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode(table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


def op5_personal(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = personal.scan(table(spark, sf_dir, "documents"))
    return got.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "n_secret", "n_identity", "base_sha256", "spans")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {f.__name__: f for f in (op1_packing, op2_sharding, op3_sentencepiece, op4_toxicity, op5_personal, op6_minhash, op7_url_filter, op8_media, op9_language, op10_quality, pipeline)}


#: The near-duplicate classes by joining all equal shingles; for small tables.
_OP6_SQL = r"""WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS shingle FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
e AS MATERIALIZED (SELECT a.doc_id AS x, b.doc_id AS y FROM s a JOIN s b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
 GROUP BY a.doc_id, b.doc_id, na.n, nb.n HAVING 100 * count(*) >= 85 * (na.n + nb.n - count(*))),
r AS (SELECT doc_id AS id, doc_id AS root FROM d UNION SELECT y, root FROM r JOIN e ON x = id)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, min(root) AS component_id, d.doc_id = min(root) AS kept FROM d LEFT JOIN n USING (doc_id) JOIN r ON r.id = d.doc_id GROUP BY d.doc_id, n.n"""


def oracle_sql() -> dict[str, str]:
    return {"op6_minhash": _OP6_SQL}
