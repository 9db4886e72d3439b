"""A corpus pipeline over `documents`: language identification, near-duplicate
removal, secret redaction, mixing to target weights, packing.

Each stage takes (spark, docs, sf_dir), works on every row that its predecessor
kept, and returns the columns of documents; the last returns packed pieces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm import language, mixing, near_dedup, packing, secret_scan
from tandem.llm.common import table
from tandem.sources.scratch import Scratch

def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the identifier rejects: texts without a letter, and those that
    it calls ambiguous (two codewords about equally near). The model learns from
    the documents it is given, held-out ids excepted; if these teach it nothing
    (no languages given), all texts with a letter stay. Null texts go; null and
    repeated ids, repeated rows and further columns of any name are kept as they
    come; an empty table gives none."""
    model = language.learn(docs)
    if not model.languages:
        return language.with_letters(docs)
    return language.accepted(docs, model)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group: the one that has the group's id. Rows
    with a null id are kept; of rows that repeat an id, the one first by text, null
    last (which the group's id stands for whatever their texts)."""
    groups = near_dedup.near_duplicates(docs).filter("not kept").select("doc_id").distinct()
    order = [F.col(c).asc_nulls_last() for c in ("text", "source", "lang", "n_chars") if c in docs.columns]
    rank = "_rank" + "_" * max(map(len, docs.columns))  # no column of docs has this name
    single = docs.filter("doc_id is not null").withColumn(rank, F.row_number().over(W.partitionBy("doc_id").orderBy(*order))).filter(F.col(rank) == 1)
    return single.join(groups, "doc_id", "left_anti").select(*docs.columns).unionByName(docs.filter("doc_id is null"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces every secret by a mark; n_chars follows the text. All rows stay,
    null texts as they are."""
    clean = secret_scan.redact(docs)
    if "n_chars" not in docs.columns:
        return clean
    return clean.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.char_length("text").cast("long"))).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats each row as often as the mix takes it, to the nearest whole number:
    0, 1 or 2 times. Rows of null or repeated ids are rows like others, each with
    its own number of times. Documents of no words are not in any mix."""
    row = "_row" + "_" * max(map(len, docs.columns))  # no column of docs has this name
    # the key is written once, so that both sides of the join see the same
    keyed = Scratch(spark, "mixing-rows").keep(docs.withColumn(row, F.monotonically_increasing_id()))
    times = F.floor(F.col("taken") / F.col("size") + 0.5).cast("int")
    taken = mixing.mix(keyed, row_col=row).filter("taken > 0").select(row, times.alias("times")).filter("times > 0")
    repeated = keyed.join(taken.select(F.col(row), F.explode(F.sequence(F.lit(1), F.col("times")))).select(row), row)
    return repeated.select(*docs.columns)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into training windows; its columns are those of
    `packing.pack`, which says what becomes of nulls and repeated rows."""
    return packing.pack(docs)


STAGES = [
    ("language", keep_languages),
    ("near_dedup", drop_near_duplicates),
    ("secrets", redact_secrets),
    ("mixing", mix_sources),
    ("packing", pack_windows),
]

#: No SQL expresses the classifier, the tokenizer or differencing.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written to the shared folder and read again."""
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
