"""The corpus pipeline: clean, identify, dedup lines, dedup documents, pack."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tuplerank.llm import langid, line_dedup, packing, quality, simhash
from tuplerank.llm.common import cut, new_folder, small_batches
from tuplerank.llm.queries import vocabulary

#: Least posterior of the best language. Further columns of the input pass through all stages
#: but the last untouched, whatever their names.
MIN_LANGUAGE_SCORE = 0.5


def _with_text(rows: DataFrame, columns: list[str], schema: StructType, text: str) -> DataFrame:
    """The documents in struct ``row`` with the field ``text`` as their text and n_chars (if any) in step."""
    new = {"text": F.col(text)}
    if "n_chars" in columns:
        new["n_chars"] = F.length(F.col(text)).cast(schema["n_chars"].dataType)
    return rows.select(*[new.get(c, F.col(f"row.`{c}`")).alias(c) for c in columns])


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass, without the lines that failed; null and short texts go."""
    small_batches(spark)
    judged = docs.select(F.struct("*").alias("row"), quality.judge_column("text").alias("q"))
    return _with_text(judged.where("q.kept"), docs.columns, docs.schema, "q.cleaned")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of a learned language; lang becomes the prediction.

    Rejected: no letter (``und``), a posterior below ``MIN_LANGUAGE_SCORE``, and more bits
    per byte than ``langid.fit_bounds`` allows the best language's texts. With no labelled row
    to learn from nothing can be identified or rejected: all documents stay, as ``und``.
    """
    small_batches(spark)
    learned = docs.where(~langid.held_out())
    model = langid.train(learned)
    if model is None:
        return docs.withColumn("lang", F.lit("und")).select(*docs.columns)
    judged = langid.predict_column(model, spark, bounds=langid.fit_bounds(learned, model))
    found = docs.select(F.struct("*").alias("row"), judged.alias("p"))
    kept = found.where((F.col("p.lang_pred") != "und") & (F.col("p.score") >= MIN_LANGUAGE_SCORE) & F.col("p.known"))
    return kept.select(*[F.col("p.lang_pred" if c == "lang" else f"row.`{c}`").alias(c) for c in docs.columns])


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without the lines that ten or more of them share."""
    small_batches(spark)
    packed = docs.select("doc_id", "text", F.struct("*").alias("row"))
    done = line_dedup.dedup_lines(packed, out="l")
    return _with_text(done, docs.columns, docs.schema, "l.kept")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: that with the smallest id.

    Without any id in a group, and where rows share that id, the smallest fingerprint and
    then the smallest text (null first) decides; of rows equal in these any one stays.
    """
    small_batches(spark)
    found = cut(simhash.near_duplicates(docs))
    order = F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id").alias("id"), F.col("fingerprint").alias("fp"))
    chosen = found.groupBy("component").agg(F.min(order).alias("b")).select("b.unnamed", "b.id", "b.fp")
    rows = found.where("doc_id is not null").groupBy(F.col("doc_id").alias("id")).agg(F.count("*").alias("n"))
    chosen = cut(chosen.join(rows, "id", "left"))  # ids repeat here only if they repeat in docs
    packed = docs.select(F.col("doc_id").alias("id"), F.struct("*").alias("row"))
    # these ids are unique; a semi join never broadcasts the texts, whose size in memory Spark takes from packed files
    single = packed.join(chosen.where("n = 1").select("id"), "id", "left_semi").select("row.*")
    # rows that their id does not tell apart: their fingerprints do, or else their texts
    shared = chosen.where("unnamed or n > 1")
    several = packed.join(shared.where("n > 1").select("id").distinct(), "id", "left_semi")
    if shared.where("unnamed").limit(1).count():
        several = several.unionByName(packed.where("id is null"))
    told = several.withColumn("fp", simhash.fingerprint_column("row.text")).alias("a")
    mine = told.join(shared.select("id", "fp").alias("b"), F.expr("a.fp = b.fp and a.id <=> b.id"), "left_semi")
    first = mine.groupBy("id", "fp").agg(F.min_by("row", F.struct("row.text")).alias("row"))
    return single.unionByName(first.select("row.*"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents and their places in sequences."""
    small_batches(spark)
    pieces = packing.token_pieces(docs, vocabulary("word_bpe_49k.json"))
    return packing.pack(pieces, room=4096)


STAGES = [
    ("quality rules", quality_rules),
    ("language id", language_id),
    ("line dedup", lines),
    ("simhash near-dedup", near_duplicates),
    ("best-fit packing", pack),
]

#: Language models, fingerprints and packing are beyond SQL; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn, each written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            path = new_folder(spark, f"stage{i}")
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
