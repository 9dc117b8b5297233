"""Corpus pipeline: language ID, n-gram Jaccard join, benchmark decontamination, source mixing, token-ID output.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which run() writes as Parquet in the shared folder and reads
again as the next stage's docs.  All stages but the last return the columns of documents.  Stages hold for nulls, empty
tables and repeated rows as the operators' docstrings say; extra columns are kept by all stages but the last.

Stages that decide on rows give each row a number of its own first, so rows without doc_id, and rows that share one, are told
apart; the number is written with the rows, since decisions are made in other jobs than the one that applies them.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternshare.llm import decontam, jaccard, langid, materialise, mixing
from patternshare.llm.common import Workspace

ROW = "pipeline_row"


_left: list[Workspace] = []  # opened by the last stages


def tidy(stage: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """The stage, after deletion of the tables that earlier stages left and docs doesn't read."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str, **options: object) -> DataFrame:
        read = docs.inputFiles() if _left else []
        for ws in list(_left):
            if not any(ws.name in path for path in read):
                ws.release()
                _left.remove(ws)
        since = len(Workspace.held)
        out = stage(spark, docs, sf_dir, **options)
        _left.extend(Workspace.held[since:])
        return out

    return run


def numbered(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return Workspace(spark, "rows").save(docs.withColumn(ROW, F.monotonically_increasing_id()), "numbered")


@tidy
def language(spark: SparkSession, docs: DataFrame, sf_dir: str, keep: Sequence[str] | None = None) -> DataFrame:
    """Documents whose text has a language, with that language as their lang, whatever they stated; keep: of these only.

    Language ID rejects texts without letters as und; they go.  A table without lang keeps its columns.
    """
    found = langid.detect(docs, langid.learn(docs), as_col="pipeline_found")
    told = F.col("pipeline_found.lang_pred")
    found = found.where(told != "und" if keep is None else told.isin(list(keep)))
    return found.select(*[told.alias(c) if c == "lang" else found[f"`{c}`"] for c in docs.columns])


@tidy
def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: of rows with an id the one with the least id, whichever rows without id
    there are; of rows that share it, and of groups without any id, the first row."""
    rows = numbered(spark, docs)
    groups = jaccard.classes(rows, id_col=ROW).select(ROW, F.col("component_id").alias("pipeline_group"))
    groups = Workspace(spark, "groups").save(rows.select(ROW, F.col("doc_id").alias("pipeline_id")).join(groups, ROW), "rows")
    first = groups.groupBy("pipeline_group").agg(F.min(F.struct(F.col("pipeline_id").isNull(), "pipeline_id", F.col(ROW).alias("r"))).alias("m"))
    kept = Workspace(spark, "kept").save(first.select(F.col("m.r").alias("pipeline_kept")), "rows")
    # those that go are far fewer than those that stay, so their numbers are what meets the whole rows
    gone = groups.select(F.col(ROW).alias("pipeline_gone")).join(kept, F.col("pipeline_gone") == kept.pipeline_kept, "left_anti")
    gone = Workspace(spark, "gone").save(gone, "rows")
    return rows.join(gone, rows[ROW] == gone.pipeline_gone, "left_anti").drop(ROW)


@tidy
def without_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    rows = numbered(spark, docs)
    leaks = decontam.leaks(rows, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), id_col=ROW)
    leaked = Workspace(spark, "leaked").save(leaks.select(F.col(ROW).alias("pipeline_leak")).distinct(), "rows")
    return rows.join(leaked, rows[ROW] == leaked.pipeline_leak, "left_anti").drop(ROW)


@tidy
def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, whole, as often as it passes over them."""
    return mixing.repeat_taken(mixing.mix(docs), docs.columns)


@tidy
def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every training sequence at its slot, in shard files under the shared folder, and the rows read from them."""
    return materialise.written_order(docs)


STAGES = [("language ID", language), ("n-gram Jaccard join", near_copies), ("benchmark decontamination", without_leaks), ("mixing sources to target weights", mix), ("token-ID output", token_ids)]

ORACLE_SQL = None  # language ID and tokens can't be told in SQL; tests/llm hold the stages against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order, each one's result written; what the stages wrote on their way is deleted as they go."""
    kept = Workspace(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    before = None
    for name, stage in STAGES[:-1]:
        docs = kept.save(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        if before is not None:
            kept.drop(before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
