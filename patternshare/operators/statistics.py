"""Histograms over triples, and what the optimizer looks up in them."""

from __future__ import annotations

import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Const, TriplePattern
from ..plans.cost import Statistics


def predicate_histogram(triples: DataFrame, exact: bool = True) -> DataFrame:
    """(p, n, ndv_s, ndv_o); not exact: distinct counts by sketches, one pass without a second shuffle."""
    ndv = F.count_distinct if exact else F.approx_count_distinct
    return triples.groupBy("p").agg(F.count("*").alias("n"), ndv("s").alias("ndv_s"), ndv("o").alias("ndv_o"))


def term_histogram(triples: DataFrame, end: str = "o", top: int = 100) -> DataFrame:
    """(p, term, n) of each predicate's most frequent objects (or subjects); ties by text."""
    counts = triples.groupBy("p", end).agg(F.count("*").alias("n"))
    best = F.row_number().over(Window.partitionBy("p").orderBy(F.desc("n"), end))
    return counts.withColumn("k", best).where(F.col("k") <= top).select("p", F.col(end).alias(end), "n")


def rest_buckets(triples: DataFrame, end: str = "o", top: int = 100, buckets: int = 64) -> DataFrame:
    """(p, bucket, lo, hi, n, ndv): terms that aren't among the most frequent, in equal-count ranges by text.

    Terms are range-sorted over all predicates and written to the shared folder with their range; a term's rank is its place
    in the range plus the predicate's terms in the ranges before.  So no task holds a whole predicate.
    """
    from ..sources.store import shared_folder

    spark = triples.sparkSession
    where = f"{shared_folder(spark)}/term-ranges-{uuid.uuid4().hex}"
    triples.groupBy("p", end).agg(F.count("*").alias("n")).write.parquet(f"{where}/counts")
    counts = spark.read.schema(f"p string, {end} string, n long").parquet(f"{where}/counts")
    best = F.row_number().over(Window.partitionBy("p").orderBy(F.desc("n"), end))
    heavy = counts.withColumn("k", best).where(F.col("k") <= top).select(F.col("p").alias("p_"), F.col(end).alias("term_"))
    rest = counts.join(heavy, (F.col("p") == F.col("p_")) & (F.col(end) == F.col("term_")), "left_anti")
    rest.repartitionByRange("p", end).withColumn("r", F.spark_partition_id()).write.parquet(f"{where}/ranges")
    rest = spark.read.schema(f"p string, {end} string, n long, r int").parquet(f"{where}/ranges")
    per = rest.groupBy("p", "r").agg(F.count("*").alias("m"))
    of_p = Window.partitionBy("p")
    per = per.select("p", "r", (F.sum("m").over(of_p.orderBy("r")) - F.col("m")).alias("start"), F.sum("m").over(of_p).alias("all"))
    place = F.row_number().over(Window.partitionBy("p", "r").orderBy(end)) - 1
    rest = rest.withColumn("place", place).join(per, ["p", "r"]).withColumn("at", F.col("place") + F.col("start"))
    # the first all % buckets of the buckets hold one term more than the others
    rest = rest.withColumn("each", F.expr(f"all div {buckets}")).withColumn("long_", F.expr(f"all % {buckets} * (each + 1)"))
    bucket = F.expr(f"1 + if(at < long_, at div (each + 1), all % {buckets} + (at - long_) div greatest(each, 1))").cast("int")
    rest = rest.withColumn("bucket", bucket)
    return rest.groupBy("p", "bucket").agg(F.min(end).alias("lo"), F.max(end).alias("hi"), F.sum("n").alias("n"), F.count("*").alias("ndv"))


def sketch_histograms(triples: DataFrame) -> DataFrame:
    """(p, n, ndv_s, ndv_o, numeric quartiles): mergeable sketches only, for inputs where exact histograms cost too much."""
    return triples.groupBy("p").agg(F.count("*").alias("n"), F.hll_sketch_estimate(F.hll_sketch_agg("s")).alias("ndv_s"), F.hll_sketch_estimate(F.hll_sketch_agg("o")).alias("ndv_o"), F.percentile_approx("o_num", [0.25, 0.5, 0.75]).alias("quartiles"))


def merge_counts(old: DataFrame, delta: DataFrame, keys: list[str]) -> DataFrame:
    """Histograms of counts add up."""
    return old.unionByName(delta).groupBy(*keys).agg(F.sum("n").alias("n"))


def collect_statistics(triples: DataFrame, patterns: Iterable[TriplePattern], top: int = 100, exact: bool = True) -> Statistics:
    """What a batch's patterns need, in one round trip for each histogram: totals by predicate and counts of its constants.

    not exact: distinct counts by sketches.  They estimate only constants that aren't the patterns'."""
    stats = Statistics()
    for r in predicate_histogram(triples, exact).collect():
        stats.predicates[r["p"]] = (r["n"], r["ndv_s"], r["ndv_o"])
    stats.total = sum(n for n, _, _ in stats.predicates.values())
    count_constants(triples, patterns, stats)
    return stats


def count_constants(triples: DataFrame, patterns: Iterable[TriplePattern], stats: Statistics) -> None:
    """Adds how often the patterns' constants stand at their ends, beside each predicate that has them and over all."""
    patterns = list(patterns)
    for at, held in (("o", stats.objects), ("s", stats.subjects)):
        consts = sorted({x.lex for t in patterns if isinstance(x := getattr(t, at), Const)})
        if consts:
            for r in triples.where(F.col(at).isin(consts)).groupBy("p", at).agg(F.count("*").alias("n")).collect():
                held[r["p"], r[at]] = r["n"]
                stats.terms[at, r[at]] = stats.terms.get((at, r[at]), 0) + r["n"]
            for t in patterns:
                if isinstance(x := getattr(t, at), Const):
                    stats.terms.setdefault((at, x.lex), 0)
                    if isinstance(t.p, Const):
                        held.setdefault((t.p.lex, x.lex), 0)


def save_stats(triples: DataFrame, path: str, top: int = 100, buckets: int = 64) -> None:
    """Writes pred_stats, obj_top, subj_top and obj_hist as Parquet."""
    predicate_histogram(triples).write.mode("overwrite").parquet(f"{path}/pred_stats")
    term_histogram(triples, "o", top).write.mode("overwrite").partitionBy("p").parquet(f"{path}/obj_top")
    term_histogram(triples, "s", top).write.mode("overwrite").partitionBy("p").parquet(f"{path}/subj_top")
    rest_buckets(triples, "o", top, buckets).write.mode("overwrite").parquet(f"{path}/obj_hist")


def load_stats(spark, path: str, patterns: Iterable[TriplePattern]) -> Statistics:
    """Statistics of a batch from written histograms: only the batch's predicates and constants reach the driver."""
    names = {t.p.lex for t in patterns if isinstance(t.p, Const)}
    stats = Statistics()
    for r in spark.read.parquet(f"{path}/pred_stats").collect():
        stats.predicates[r["p"]] = (r["n"], r["ndv_s"], r["ndv_o"])
    stats.total = sum(n for n, _, _ in stats.predicates.values())
    for at, held, table in (("o", stats.objects, "obj_top"), ("s", stats.subjects, "subj_top")):
        rows = spark.read.parquet(f"{path}/{table}").where(F.col("p").isin(sorted(names)))
        consts = [x.lex for t in patterns for x in ((t.o,) if at == "o" else (t.s,)) if isinstance(x, Const)]
        for r in rows.where(F.col(at).isin(consts)).collect() if consts else []:
            held[r["p"], r[at]] = r["n"]
        for r in rows.groupBy("p").agg(F.count("*").alias("k"), F.sum("n").alias("n")).collect():
            old = stats.heavy.get(r["p"], (0, 0, 0, 0))
            stats.heavy[r["p"]] = (r["k"], r["n"], *old[2:]) if at == "o" else (*old[:2], r["k"], r["n"])
    return stats


def sampled_counts(triples: DataFrame, fraction: float, seed: int = 1) -> DataFrame:
    """(p, n) estimated from a sample of each predicate alike."""
    return triples.sample(fraction=fraction, seed=seed).groupBy("p").agg((F.count("*") / fraction).alias("n"))
