"""One query per operator over its whole table, and SQL where SQL can say it."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplerank.llm import (
    bpe, langid, license_scan, line_dedup, packing, quality, simhash, threshold_search, token_count, warc,
)
from tuplerank.llm.common import new_folder, small_batches


def vocabulary(name: str) -> str:
    """Place of a vocabulary file; ``TOKENIZER_DIR`` names another folder."""
    folder = os.environ.get("TOKENIZER_DIR")
    if folder:
        return os.path.join(folder, name)
    from tuplerank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pretoken_pattern() -> str:
    from tuplerank import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.train(docs.where(~langid.held_out()))
    found = docs.select("doc_id", langid.held_out().alias("held_out"), langid.predict_column(model, spark).alias("p"))
    return found.select("doc_id", "held_out", "p.lang_pred", "p.score")


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_tokens(table(spark, sf_dir, "documents"), vocabulary("piece_bpe_32k.model"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    judged = docs.select("doc_id", quality.judge_column("text", with_text=False).alias("q"))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return judged.select("doc_id", *[F.col(f"q.{n}") for n in names])


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    done = line_dedup.dedup_lines(docs, min_docs=10, min_chars=1)
    return done.select("doc_id", "line_dedup.n_lines", "line_dedup.n_dropped", F.sha2("line_dedup.kept", 256).alias("kept_sha256"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", simhash.to_hex("fingerprint").alias("fingerprint"), "component_id")


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.token_pieces(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))
    return packing.pack(pieces, room=4096)


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = vocabulary("byte_bpe_multi_50k.tiktoken")
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    coded = bpe.encode(docs, path, pretoken_pattern(), out="d", keep=["doc_id"], finish=bpe.digests, kind="binary")
    part = lambda a, n: F.lower(F.hex(F.substring("d", a, n)))
    return coded.select(
        "doc_id", F.conv(part(1, 8), 16, 10).cast("long").alias("n_tokens"),
        part(9, 32).alias("ids_sha256"), part(41, 32).alias("decoded_sha256"),
    )


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    folder = new_folder(spark, "warc")
    warc.write_archive(warc.plan_records(pages), folder)
    kind = pages.schema["page_id"].dataType
    # each kind of record by its own pushed predicate; revisits have no payload to read
    responses = warc.read_archive(spark, folder).where("record_type = 'response'").select(
        warc.urn_id("record_id").cast(kind).alias("page_id"), F.length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_digest"), "record_type", F.lit(None).cast(kind).alias("refers_to"),
    )
    revisits = warc.read_archive(spark, folder, payload=False).where("record_type = 'revisit'").select(
        warc.urn_id("record_id").cast(kind).alias("page_id"), "payload_bytes",
        F.regexp_extract("payload_digest", "^sha256:(.*)$", 1).alias("payload_digest"), "record_type",
        warc.urn_id("refers_to").cast(kind).alias("refers_to"),
    )
    return responses.unionByName(revisits)


def op9_threshold_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return threshold_search.top_k(rows, rows.where(F.col("vec_id") % 50 == 0), k=5)


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(table(spark, sf_dir, "pages"))


def queries() -> dict:
    found = [
        op1_language_id, op2_token_counts, op3_quality_rules, op4_line_dedup, op5_simhash, op6_packing,
        op7_byte_bpe, op8_warc, op9_threshold_search, op10_license_scan,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {
        "op3_quality_rules": quality.ORACLE_SQL,
        "op4_line_dedup": line_dedup.ORACLE_SQL,
        "op8_warc": warc.ORACLE_SQL,
        "op9_threshold_search": threshold_search.ORACLE_SQL,
    }
