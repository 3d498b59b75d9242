"""A corpus pipeline of five stages over documents: toxicity, near-duplicates, repeated passages,
source mix, packing. Each stage takes and returns the columns of documents; the last returns pieces.

Columns that a stage does not work on ride along in one structure, so that a documents table may have
columns of any name, also of those that an operator adds, and gets them back as they were. Nulls:
a text that is null is empty for every stage; a null id is a document of its own; a null source is a
source. Documents with equal ids share their fate in near-dedup and mixing. An empty table passes
every stage and gives no piece.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repseq.llm import mixing, packing, simhash, substring, toxicity
from repseq.llm.common import forget, stored, table

REST = "_rest_of_document"
BROADCAST_IDS = 1_000_000  # ids that are broadcast at most, 8 bytes each


def apart(docs: DataFrame, *used: str) -> DataFrame:
    """The columns that a stage works on, and all others in one."""
    rest = [F.col(f"`{c}`") for c in docs.columns if c not in used]
    return docs.select(*used, (F.struct(*rest) if rest else F.lit(None).cast("boolean")).alias(REST))


def together(df: DataFrame, docs: DataFrame, *used: str) -> DataFrame:
    """The columns of ``docs`` again, in their order."""
    return df.select(*[F.col(f"`{c}`") if c in used else F.col(f"{REST}.`{c}`").alias(c) for c in docs.columns])


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose predicted label is 1 go."""
    labels = table(spark, sf_dir, "labels").select("doc_id", "toxic")
    scored = toxicity.rejected(apart(docs, "doc_id", "text"), labels)
    return together(scored.where("predicted = 0"), docs, "doc_id", "text")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked fingerprints the document with the smallest id stays."""
    groups = simhash.near_duplicates(docs.select("doc_id", "text"))
    gone = stored(groups.where("doc_id != component_id").select(F.col("doc_id").alias("gone")).distinct())
    if gone.count() <= BROADCAST_IDS:  # else Spark joins as sizes ask
        gone = F.broadcast(gone)
    return docs.join(gone, docs["doc_id"] == gone["gone"], "left_anti")


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of passages that a document with a smaller id has go; texts without such stay as they
    are, others become their kept words; a document without words left goes."""
    done = substring.dedup_substrings(apart(docs, "doc_id", "text"))
    cut = F.col("n_removed") > 0
    kept = done.where("n_removed = 0 or n_removed < n_words").withColumn("text", F.when(cut, F.col("kept_text")).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        n = F.when(cut, F.length("text").cast("long")).otherwise(F.col(f"{REST}.n_chars"))
        kept = kept.withColumn(REST, F.col(REST).withField("n_chars", n.cast(docs.schema["n_chars"].dataType)))
    return together(kept, docs, "doc_id", "text")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's repetition rate asks."""
    used = ("doc_id", "text", "source")
    return together(mixing.emit(mixing.mix(apart(docs, *used)), [*used, REST]), docs, *used)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 2048 ids."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash_near_dedup", drop_near_duplicates),
    ("substring_dedup", drop_repeats),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: Toxicity, fingerprints and BM25 are beyond SQL; the tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs)
            if before is not None:
                forget(before)
            before = docs
    return docs
