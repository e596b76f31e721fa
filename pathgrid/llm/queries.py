"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgrid.llm import flac, langid, licenses, merkle, mixing, neardup, packing, pii, secrets, toxicity
from pathgrid.runtime import ship, table


TOXIC_FROM = 0.7


def _id_remainder(n: int) -> F.Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % n


def _equals(value: str) -> Callable[[F.Column], F.Column]:
    return lambda x: x == value


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.pack_documents(table(ship(spark), sf_dir, "documents"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "tier", "step_group", "doc_number")


def op2_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan(table(ship(spark), sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"] != "format")
    counts = [F.size(F.filter(F.col("spans")["kind"], _equals(k))).cast("long").alias(f"n_{k}") for k in secrets.KINDS]
    out = found.withColumn("__base", base)
    return out.select("doc_id", *counts[:3], F.sha2(secrets.joined("__base").cast("binary"), 256).alias("base_sha256"), secrets.joined().alias("spans"), counts[3])


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicate_classes(table(ship(spark), sf_dir, "documents"))


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(ship(spark), sf_dir, "documents")
    held = F.coalesce(_id_remainder(4) == 2, F.lit(False))
    found = langid.identify(docs, langid.learn(docs.where(~held)))
    return found.select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op5_flac(spark: SparkSession, sf_dir: str) -> DataFrame:
    decoded = flac.decode_media(flac.store_texts(table(ship(spark), sf_dir, "documents")))
    size = F.length("pcm").cast("long")
    return decoded.select(
        "doc_id", "n_bytes", size.alias("payload_bytes"), F.sha2("pcm", 256).alias("payload_sha256"), F.crc32(F.substring("pcm", -64, 64)).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"), "feature",
        F.size("block_start").cast("long").alias("n_blocks"), F.element_at("block_start", -1).alias("last_block_start"),
    )


def op6_merkle(spark: SparkSession, sf_dir: str) -> DataFrame:
    return merkle.fingerprint_edits(table(ship(spark), sf_dir, "documents"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(table(ship(spark), sf_dir, "documents"))


def op8_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pseudonymise(table(ship(spark), sf_dir, "documents"))


def op9_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(ship(spark), sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(ship(spark), sf_dir, "documents"), table(spark, sf_dir, "labels")
    held = F.coalesce(_id_remainder(3) == 1, F.lit(False))
    scored = toxicity.score(docs.withColumn("doc_id", F.col("doc_id").cast("long")), toxicity.train(docs, labels, held))
    return scored.select("doc_id", held.alias("held_out"), F.col("__score").alias("score"), (F.col("__score") >= TOXIC_FROM).cast("int").alias("predicted"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_packing, op2_secrets, op3_near_duplicates, op4_language, op5_flac, op6_merkle, op7_mixing, op8_pseudonyms, op9_licenses, op10_toxicity)}


def oracle_sql() -> dict[str, str]:
    return {"op7_mixing": mixing.SQL}
