"""The training-data pipeline: toxicity, line dedup, SimHash near-dedup, benchmark decontamination, packing.

Every stage takes (spark, docs, sf_dir), where docs is a stored table with the columns of `documents`, and works on all
rows that the one before kept. All but the last return those columns; packing returns its pieces.

Training labels of the toxicity stage are those rows of `labels` whose documents are still there; near duplicates are
texts whose 5-word shingles have a Jaccard similarity of 0.8 or more, together with the groups of operator 5 (3-word
shingles, 2 bits) over four fingerprints.

Defined results: null text is empty: it scores 0, has no lines or words, is one near-duplicate group with other empty texts and is packed as
the end token alone; a null doc_id is kept and comes last; repeated rows are near duplicates, of which the first stays; empty tables
give no rows; further columns, whatever their names, are passed on as they are.
"""

from __future__ import annotations

from cubefind import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubefind.llm.decontaminate import clean_documents
from cubefind.llm.line_chunks import remove_repeated_lines
from cubefind.llm.near_pairs import similar_rows
from cubefind.llm.packing import pack
from cubefind.llm.shared import stored
from cubefind.llm.simhash import keep_one
from cubefind.llm.toxicity import score, train

REJECT = 0.7


def private(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """docs under column names that no operator adds, and the new name of each: inputs may hold columns of any name."""
    names = [f"given_{i}" for i in range(len(docs.columns))]
    return docs.toDF(*names), dict(zip(docs.columns, names))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    """Rows that score under REJECT stay, as they are; null and empty texts score 0."""
    plain, names = private(docs)
    scored = score(plain, train(docs.select("doc_id", "text"), labels.select("doc_id", "toxic")), column=names["text"])
    return scored.where(F.col("toxic_score") < REJECT).select(*(F.col(c).alias(n) for n, c in zip(docs.columns, plain.columns)))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts lose lines, no row goes; n_chars follows the text where it changed. Null texts stay null."""
    plain, names = private(docs)
    out = remove_repeated_lines(plain, names["doc_id"], names["text"])
    if "n_chars" in names:
        chars = names["n_chars"]
        changed = F.when(F.col("lines_removed") > 0, F.char_length(names["text"])).otherwise(F.col(chars))
        out = out.withColumn(chars, changed.cast(docs.schema["n_chars"].dataType))
    return out.select(*(F.col(c).alias(n) for n, c in zip(docs.columns, plain.columns)))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one(docs, also=similar_rows(docs))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json")).assignment.drop("row_id")


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("simhash near-dedup", drop_near_duplicates),
    ("benchmark decontamination", drop_contaminated),
    ("packing", pack_sequences),
]
ORACLE_SQL = None  # training, line chunks and tokenisation have no SQL


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = stored(docs, "stage-" + name.replace(" ", "-"))
    return docs
