"""Batches of queries as tables: similarity in built-in functions, optimization as table function and by group."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import PatternQuery
from ..plans.grouping import predicates
from ..sources.readers import query_from_json, query_to_json


def batch_table(spark: SparkSession, batch: Iterable[PatternQuery]) -> DataFrame:
    """(qid, preds, query)."""
    return spark.createDataFrame([(q.qid, sorted(predicates(q)), query_to_json(q)) for q in batch], "qid string, preds array<string>, query string")


def jaccard_column(a, b):
    """Jaccard of two array columns."""
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


def pair_similarities(batch: DataFrame) -> DataFrame:
    """(a, b, jaccard) of queries that share a predicate: joined on predicates, so that unlike pairs never meet."""
    one = batch.select("qid", F.size("preds").alias("n"), F.explode("preds").alias("p"))
    two = one.select(F.col("qid").alias("b"), F.col("n").alias("m"), "p")
    both = one.join(two, "p").where("qid < b").groupBy(F.col("qid").alias("a"), "b", "n", "m").agg(F.count("*").alias("k"))
    return both.select("a", "b", (F.col("k") / (F.col("n") + F.col("m") - F.col("k"))).alias("jaccard"))


def minhash_groups(batch: DataFrame, threshold: float = 0.5, tables: int = 8) -> DataFrame:
    """(a, b, distance): near pairs of very large batches by min-hash tables."""
    from pyspark.ml.feature import CountVectorizer, MinHashLSH

    counted = CountVectorizer(inputCol="preds", outputCol="v", binary=True).fit(batch).transform(batch)
    lsh = MinHashLSH(inputCol="v", outputCol="h", numHashTables=tables, seed=1).fit(counted)
    near = lsh.approxSimilarityJoin(counted, counted, 1 - threshold, distCol="distance").where("datasetA.qid < datasetB.qid")
    return near.select(F.col("datasetA.qid").alias("a"), F.col("datasetB.qid").alias("b"), "distance")


def optimize_by_group(batch: DataFrame, group_col: str, sizes: dict[str, int], s: int = 3) -> DataFrame:
    """(grp, bundle_id, qid, core, cost): groups are independent, so each is a task's work."""
    import pandas as pd

    def one(key, pdf: pd.DataFrame) -> pd.DataFrame:
        from ..plans.cost import CostModel, Statistics
        from ..plans.refine import Options, refine_group
        from ..plans.rewrite import rewrite_bundle

        stats = Statistics(sum(sizes.values()), {p: (n, n, n) for p, n in sizes.items()})
        cost = CostModel(stats)
        rows = []
        for i, b in enumerate(refine_group([query_from_json(x) for x in pdf["query"]], cost, Options(s=s))):
            r = rewrite_bundle(b, i, b.cost)
            rows += [(str(key[0]), i, m, " . ".join(map(str, r.core)), float(b.cost)) for m in r.branches]
        return pd.DataFrame(rows, columns=["grp", "bundle_id", "qid", "core", "cost"])

    return batch.groupBy(group_col).applyInPandas(one, "grp string, bundle_id int, qid string, core string, cost double")


def optimize_batch_tvf(sizes: dict[str, int]):
    """A table function: (query json) rows in, (bundle_id, qid, core, cost) out when its partition ends."""

    class OptimizeBatch:
        def __init__(self):
            self.queries = []

        def eval(self, row):
            self.queries.append(query_from_json(row["query"]))

        def terminate(self):
            from ..plans.cost import Statistics
            from ..plans.rewrite import optimize_batch, plan_rows

            stats = Statistics(sum(sizes.values()), {p: (n, n, n) for p, n in sizes.items()})
            for bundle, qid, core, cost in plan_rows(optimize_batch(sorted(self.queries, key=lambda q: q.qid), stats)):
                yield bundle, qid, core, float(cost)

    return F.udtf(OptimizeBatch, returnType="bundle_id int, qid string, core string, cost double")


def fill_gaps(df: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """As-of helper: the last non-null value up to each row of a key."""
    from pyspark.sql import Window

    return df.withColumn(value, F.last(value, ignorenulls=True).over(Window.partitionBy(key).orderBy(at).rowsBetween(Window.unboundedPreceding, 0)))


def report_rollup(report: DataFrame) -> DataFrame:
    """Mean total seconds by (layout, strategy), by layout and over all."""
    return report.rollup("layout", "strategy").agg(F.avg("total_s").alias("total_s"), F.count("*").alias("runs"))
