"""A corpus pipeline of five stages; each is written and read again before the next.

language ID, line deduplication, SimHash near-deduplication, personal data, best-fit packing.
All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hybridclean.llm import language_id, line_dedup, near_copies, packing, personal_data
from hybridclean.session import cut_lineage, ship_package, table

#: Documents whose language is this uncertain, or that have no letter, are rejected.
LEAST_SCORE = 0.4


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents whose language is known with a score of LEAST_SCORE or more.

    Null and empty texts and texts without a letter go; repeated rows share their fate; without a labelled row nothing is known
    and all go; an empty table gives an empty one; other columns are kept, whatever their names.
    """
    cols = docs.columns
    told = language_id.predict(docs, language_id.fit(docs), keep=cols, names_out=("__lang", "__score"))
    return told.where((F.col("__lang") != language_id.UNKNOWN) & (F.col("__score") >= LEAST_SCORE)).select(*cols)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes copied lines out of the texts; all documents stay, and `n_chars` follows the text where there is such a column.

    Null texts stay null; rows that repeat an id and a text lose the same lines; rows with a null id come first in the order;
    columns named `n_lines` or `n_dropped` are kept as they are.
    """
    cols = docs.columns
    own = {c: f"__own_{c}" for c in ("n_lines", "n_dropped") if c in cols}
    done = line_dedup.dedup_lines(docs.withColumnsRenamed(own), whole=True).drop("n_lines", "n_dropped").withColumnsRenamed({v: k for k, v in own.items()})
    return counted(done).select(*cols)


def counted(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.length("text").cast("bigint")) if "n_chars" in docs.columns else docs


def copies_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies (five-word shingles, similarity 0.8): that of the smallest id.

    Null ids come last; of repeated rows one stays; null and empty texts are copies of one another; other columns are kept.
    """
    return near_copies.without_copies(docs)


def personal_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data in the texts by their kind; all documents stay.

    Null and empty texts stay as they are; repeated rows are treated alike; a column named `pii` is kept as it is.
    """
    cols = docs.columns
    own = {"pii": "__own_pii"} if "pii" in cols else {}
    done = personal_data.redact(docs.withColumnsRenamed(own)).drop("pii").withColumnsRenamed({v: k for k, v in own.items()})
    return counted(done).select(*cols)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row for each piece of a document, with its sequence and place.

    A null text is an empty one, with its end id only; repeated rows are documents of their own; other columns are not read.
    """
    from hybridclean import _tokenizer_assets

    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language_stage),
    ("line_dedup", line_stage),
    ("simhash_near_dedup", copies_stage),
    ("personal_data", personal_stage),
    ("best_fit_packing", packing_stage),
]
#: Trained models, closures and tokenisers have no SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship_package(spark)
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = cut_lineage(docs)
    return docs
