"""A corpus pipeline of five stages over the documents table.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes every stage's result
as Parquet in the shared folder and reads it again as the next one's input.  All stages but the
last return the columns of the documents they were given, more columns than the usual five too.

1. quality classifier: documents scored under ``LEAST_SCORE`` go.
2. quality rules: documents that the base rule or the posterior rejects go.
3. n-gram Jaccard join: of each group the document with the smallest id stays (one row of
   repeated rows); documents without words have no group and stay.
4. personal data: every span is replaced by its kind, and ``n_chars`` follows the text.
5. best-fit packing: every token of every remaining document gets a place in a sequence.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.llm import jaccard_join, packing, pii, quality_classifier, quality_rules
from repsample.llm.queries import HELD_OUT, LEAST_SCORE, vocabulary
from repsample.llm.shared import crc_mod, kind_of, new_path, table, written


def free_name(docs: DataFrame, name: str) -> str:
    """A column name that docs does not have."""
    while name.lower() in (c.lower() for c in docs.columns):
        name += "_"
    return name


def _kept(docs: DataFrame, kept_ids: DataFrame) -> DataFrame:
    """The documents whose id is in kept_ids, with their own columns."""
    own = free_name(docs, "__kept")
    return docs.join(kept_ids.select(F.col("doc_id").alias(own)), F.col("doc_id").eqNullSafe(F.col(own)), "left_semi")


def with_verdict(docs: DataFrame, name: str, kind: str, judge: Callable[[pa.Array], pa.Array]) -> DataFrame:
    """docs with one more column that a function of the text column gives; all other columns pass through."""
    at = docs.columns.index("text")

    def run(batches):
        for b in batches:
            yield b.append_column(name, judge(b.column(at)))

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields), f"`{name}` {kind}"])
    return docs.mapInArrow(run, schema)


def quality_classifier_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    usable = crc_mod(F.col("doc_id"), HELD_OUT) != 0
    model = quality_classifier.fit(docs, "doc_id", "text", table(spark, sf_dir, "labels"), "doc_id", "quality", usable)
    shared = spark.sparkContext.broadcast(model.blob)
    judge = lambda texts: quality_classifier.score_array(texts, shared.value)
    own = free_name(docs, "__score")
    return with_verdict(docs, own, "double", judge).where(F.col(own) >= LEAST_SCORE).drop(own)


def quality_rules_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = quality_rules.fit_patterns(quality_rules.measured(docs, "doc_id", "text"))
    judge = lambda texts: quality_rules.keep_array(texts, model)
    own = free_name(docs, "__keep")
    return with_verdict(docs, own, "boolean", judge).where(F.col(own)).drop(own)


def jaccard_join_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = jaccard_join.joined(docs, "doc_id", "text")
    # a group's name is its smallest id; documents without words have their own id
    stays = groups.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select("doc_id").distinct()
    # a repeated row is a copy; rows that share an id but not their text are documents of their own
    own = free_name(docs, "__text")
    return _kept(docs, stays).withColumn(own, F.xxhash64("text")).dropDuplicates(["doc_id", own]).drop(own)


def personal_data_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = pii.fit_corpus(docs, "text")
    own = free_name(docs, "__clean")
    clean = with_verdict(docs, own, "string", lambda texts: pa.array([pii.redact(t, model) for t in texts.to_pylist()], pa.string()))
    changed = ~F.col(own).eqNullSafe(F.col("text"))
    named = {"text": F.col(own)} | ({"n_chars": F.when(changed, F.length(own).cast(kind_of(docs, "n_chars"))).otherwise(F.col("n_chars"))} if "n_chars" in docs.columns else {})
    return clean.withColumns(named).drop(own)


def best_fit_packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed(written(packing.token_lengths(docs, "doc_id", "text", *vocabulary()), "token-lengths"), "doc_id")


STAGES = [
    ("quality classifier", quality_classifier_stage),
    ("quality rules", quality_rules_stage),
    ("n-gram Jaccard join", jaccard_join_stage),
    ("personal data", personal_data_stage),
    ("best-fit packing", best_fit_packing_stage),
]

#: Learnt models and shortest-label groups cannot be said in SQL; the tests hold every stage
#: against brute force on small tables.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        path = new_path(spark, f"pipeline-{k}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
