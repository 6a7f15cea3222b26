"""A training-data pipeline over documents: five stages, each written as Parquet and read again.

1. toxicity: documents that the string-kernel machine rejects go; it learns from labels of the table's own documents.
2. near_duplicates: of each group of documents linked by a similarity of 0.8 or more (Jaccard of five-word shingles) the one
   with the least id stays. Candidates share Golay keys of wide SimHash fingerprints (64 bits cannot cover that level), and
   links are verified on whole shingle sets. Rows without an id stand behind all others; rows of one id with different texts are
   different documents.
3. repeated_passages: bytes of strings that an earlier document has go; a code point that loses a byte goes whole; n_chars
   is counted anew. Documents stay, if need be with an empty text.
4. mix: sources are mixed to target weights; a document that the mix takes several times stands that many times, one that
   it does not take (or that has no words left) goes.
5. tokens: byte-level BPE ids and their number; the ids are checked to decode to the text.

Every stage takes whatever the one before has kept, whole texts and all rows; null texts count as empty, null sources as a
source of their own, and repeated rows are carried through as the operators say.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmerge.llm import byte_bpe, mixing, suffix_dedup, toxicity, wide_simhash
from rankmerge.llm.common import forget, read, shared_dir, ship, stored, written

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Bytes of an Arrow batch, which the JVM and a worker hold at the same time: Spark's own limits allow 64 MB or 10,000 rows.
BATCH = 8 << 20
BATCH_BYTES, OWN_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", "rankmerge.pipeline.arrowBytesBefore"
#: The machine and the near-duplicate links have no SQL; tests compare with brute force.
ORACLE_SQL = None


def arrow_batches(spark: SparkSession, size: int | None = None) -> None:
    """Sets, for what the session runs from now on, the bytes of an Arrow batch: to size, or to what the session had at first where
    that is less or no size is given."""
    own = spark.conf.get(OWN_BYTES, None) or spark.conf.get(BATCH_BYTES)
    spark.conf.set(OWN_BYTES, own)
    have = 0 if own.startswith("-") else spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(own)
    spark.conf.set(BATCH_BYTES, str(size) if size and not 0 < have <= size else own)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    arrow_batches(spark)
    model = toxicity.train(toxicity.labelled_texts(docs, read(spark, sf_dir, "labels")))
    return toxicity.score(docs, model, keep=COLUMNS).where("score < 0.5").select(*COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    arrow_batches(spark)
    docs = docs.select(*COLUMNS)
    marked = docs.withColumn("mark", F.xxhash64(*COLUMNS))
    groups = stored(wide_simhash.similar_documents(marked, carry=("mark",)).select("doc_id", "mark", "group"), "groups")
    # of each group the row with the least id stays; an id counts before none, and rows with one id are told apart by what they hold
    first = groups.groupBy("group").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark")).alias("first"))
    told = groups.groupBy("group", "doc_id", "mark").agg(F.count("*").alias("many")).join(first, "group")
    stays = F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("mark") == F.col("first.mark"))
    told = stored(told.select(F.col("doc_id").alias("id"), F.col("mark").alias("own"), "many", stays.alias("stays")), "told")
    met = marked.doc_id.eqNullSafe(F.col("id")) & (marked.mark == F.col("own"))
    kept = marked.join(told.where("not stays or many > 1").select("id", "own"), met, "left_anti").select(*COLUMNS)
    twice = marked.join(told.where("stays and many > 1").select("id", "own"), met, "left_semi").dropDuplicates(["doc_id", "mark"])
    return kept.union(twice.select(*COLUMNS))


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    arrow_batches(spark, BATCH)
    out = suffix_dedup.suffix_dedup(docs.select(*COLUMNS), carry=("lang", "source"), as_text=True)
    return out.select("doc_id", F.col("kept").alias("text"), "lang", "source").withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    out = mixing.mix_sources(docs, carry=("text", "lang", "n_chars")).where("copies > 0")
    return out.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from rankmerge import _tokenizer_assets

    ship(spark)
    arrow_batches(spark, BATCH)
    out = byte_bpe.bpe_encode(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), carry=("text", "lang", "source", "n_chars"), decoded=True)
    return out.select(*COLUMNS, "n_tokens", "ids", (F.col("decoded") == F.coalesce("text", F.lit("")).cast("binary")).alias("decodes"))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("repeated_passages", drop_repeated_passages),
    ("mix", mix),
    ("tokens", tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        mark = written()
        out = stage(spark, docs, sf_dir)
        path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        out.write.parquet(path)
        forget(spark, mark)  # what the stage stored on the way
        docs = spark.read.parquet(path)
    arrow_batches(spark)
    return docs
