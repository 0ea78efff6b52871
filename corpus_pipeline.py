"""A pipeline of corpus operators: from documents to bins of training sequences.

Every stage takes (spark, docs, sf_dir), and works on all that the stage before it kept.  All but the last return the columns of documents.
Ids name documents: rows that repeat an id and a text are one document.  Input columns may have any names.  Null ids are ids like others: such documents stay unless
a stage rejects them for their text, or another text of a null id is alike.  Null and empty texts go with the language stage.  Empty tables give an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prepscope.llm import langid, lines, minhash, packing, toxicity
from prepscope.llm.common import annotated, crc_remainder, free, staged, table

#: Texts whose dominant language is less sure than this are rejected; so is every text without letters.
LEAST_LANGUAGE_SCORE = 0.3
#: So are texts that no learned language explains better than chance by this many nats a gram: on held-out documents of sf0.1 and sf0.01
#: the least is 3.3, the most that random letters reached is 0.9.
LEAST_EVIDENCE = 2.0


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised classifier finds toxic go."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"), crc_remainder("id", 3) != 1)
    name = free(docs.columns, "_toxicity")
    scored = annotated(docs, "text", f"{name} double", lambda texts: {name: [model.score(t) for t in texts]})
    return scored.where(F.col(name) < toxicity.THRESHOLD).select(*docs.columns)


def reject_unknown_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a recognisable language go."""
    model = langid.fit(docs, crc_remainder("doc_id", 4) != 2)

    names = [free(docs.columns, n) for n in ("_language", "_sure", "_evidence")]

    def label(texts):
        return dict(zip(names, zip(*(langid.recognise(model, t) for t in texts)))) if texts else {n: [] for n in names}

    labelled = annotated(docs, "text", "{} string, {} double, {} double".format(*names), label)
    language, sure, evidence = (F.col(n) for n in names)
    known = (language != "und") & (sure >= LEAST_LANGUAGE_SCORE) & (evidence >= LEAST_EVIDENCE)
    return labelled.where(known).select(*docs.columns)


def delete_copied_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of line runs of 50 words or more go; n_chars follows the text."""
    left = lines.dedup_lines(docs, stats=False)
    return left.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity 0.8 or more), the document with the smallest id stays.

    Pairs come from SimHash blocks, and from bands of minhashes beyond the reach of those; the shingle sets decide.
    """
    groups = staged(minhash.near_copies(docs), "near-copies")
    low = groups.where(F.col("component_id").isNull() | (F.col("doc_id") == F.col("component_id")))
    # null ids as a key of their own, so that one deal by id serves the join and the numbering
    key, void, nth = (free(docs.columns, n) for n in ("_key", "_void", "_nth"))
    stay = low.select(F.coalesce("doc_id", F.lit(0)).alias(key), F.col("doc_id").isNull().alias(void)).distinct()
    keyed = docs.withColumn(key, F.coalesce("doc_id", F.lit(0))).withColumn(void, F.col("doc_id").isNull())
    copy = F.row_number().over(Window.partitionBy(key, void, F.xxhash64("text")).orderBy(F.lit(1)))
    return keyed.join(stay, [key, void], "left_semi").withColumn(nth, copy).where(F.col(nth) == 1).select(*docs.columns)


def pack_bins(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The bin and the place of each piece of each document, by its tokens."""
    from prepscope import _tokenizer_assets

    return packing.pack_encoded(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", reject_toxic),
    ("language_id", reject_unknown_language),
    ("line_dedup", delete_copied_lines),
    ("near_dedup", keep_one_of_near_copies),
    ("best_fit_packing", pack_bins),
]

#: Learned models and bin packing have no SQL form; tests/llm/test_pipeline.py compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
