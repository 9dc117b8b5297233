"""The experiments: sweeps of batch and data parameters under each strategy and layout."""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import PatternQuery
from .operators.compile import to_sql
from .operators.execute import RunReport, answer_counts, run_strategy, stage_totals
from .operators.statistics import collect_statistics
from .operators.walk import ALL_NS, CORE_NS, CORE_ROWS, HAND_NS, MOVED, SCANNED, walk_counts, walk_measured, walkable
from .plans.cost import CostModel, Statistics
from .plans.refine import Options
from .plans.rewrite import optimize_batch, seed_recovery
from .sources.layouts import PredicateTablesLayout, PropertyLayout, TripleTableLayout
from .sources.store import NOMINAL, WIDTH, ExperimentStore, PivotedLayout, experiment_store, pivot, units_sql
from .sources.triples import SYNTHETIC, base_table
from .workload import DEFAULTS, Settings, make_batch

SWEEPS = {
    "batch_size": ("m", (60, 80, 100, 120, 140, 160)),
    "seed_size": ("seed_size", (1, 2, 3, 4, 5)),
    "kappa": ("kappa", (5, 6, 7, 8, 9, 10)),
    "query_size": ("n", (5, 6, 7, 8, 9)),
    "alpha_min": ("amin", (0.001, 0.005, 0.01, 0.02, 0.04)),
    "alpha_max": ("amax", (0.001, 0.005, 0.01, 0.02, 0.04)),
}


def settings_of(sweep: str, value) -> Settings:
    field, _ = SWEEPS[sweep]
    s = replace(DEFAULTS, **{field: value})
    return replace(s, seed_size=max(1, value // 2)) if sweep == "query_size" else s


class SyntheticLayout(PredicateTablesLayout):
    """The synthetic family, made once and cached, as any of the three layouts."""

    def __init__(self, spark: SparkSession, directory: str, kind: str = "predicate"):
        super().__init__(spark, directory)
        self.rows = base_table(spark, directory, "synthetic").persist()
        self.name, self.kind = kind, kind

    def table(self, p: str) -> DataFrame:
        return self.rows.where(F.col("p") == p).select("s", "o")

    def names(self) -> list[str]:
        return [f"P{i:02d}" for i in range(1, 51)]

    def triples(self) -> DataFrame:
        return self.rows

    def as_kind(self):
        if self.kind == "property":
            return PivotedLayout(pivot(self.rows).persist())
        return TripleTableLayout(self.rows) if self.kind == "triple" else self


def synthetic_statistics(layout: SyntheticLayout, batch: Iterable[PatternQuery] = ()) -> Statistics:
    return collect_statistics(layout.triples(), [p for q in batch for p in q.patterns])


def plan_sweep(sweep: str, stats: Statistics, strategies: Iterable[str] = ("independent", "structure_only", "cost_aware", "min_cost"), seed: int = 42, opts: Options | None = None) -> list[tuple]:
    """(sweep, value, strategy, n_queries, est_cost, pair_checks, cluster_s, recovered) on the driver only."""
    sizes = {p: n for p, (n, _, _) in stats.predicates.items()}
    out = []
    for value in SWEEPS[sweep][1]:
        batch, planted = make_batch(settings_of(sweep, value), sizes, seed)
        for s in strategies:
            plan = optimize_batch(batch, stats, s, opts)
            out.append((sweep, float(value), s, plan.n_queries, float(plan.est_cost), plan.counters.pair_checks, plan.seconds, seed_recovery(plan, planted)))
    return out


MAIN = ("independent", "structure_only", "cost_aware")


def sweep_batch(sweep: str, value, m: int | None = None, seed: int = 42) -> list[PatternQuery]:
    """A sweep's batch at a value, drawn from nominal sizes; m reduces it (the sweep of batch sizes has its own)."""
    s = settings_of(sweep, value)
    return make_batch(s if m is None or sweep == "batch_size" else replace(s, m=m), NOMINAL, seed)[0]


def run_sweep(spark: SparkSession, directory: str, sweep: str, values: Iterable | None = None, strategies: Iterable[str] = MAIN, kinds: Iterable[str] = ("predicate",), m: int | None = None, width: int = WIDTH, seed: int = 42) -> list[tuple[str, float, RunReport]]:
    """Runs a sweep's batches on the written store; a report for each layout, value and strategy."""
    store = experiment_store(spark, directory, width)
    out = []
    for kind in kinds:
        layout = store.layout(kind)
        for value in values or SWEEPS[sweep][1]:
            batch = sweep_batch(sweep, value, m, seed)
            stats = store.statistics([p for q in batch for p in q.patterns])
            out += [(sweep, float(value), run_strategy(batch, s, layout, stats, cold=True)) for s in strategies]
    return out


def plan_counts(spark: SparkSession, directory: str, runs: Sequence[tuple[list[PatternQuery], str]], kind: str = "predicate", width: int = WIDTH, threads: int = 3) -> list[dict[str, int]]:
    """Answers of each (batch, strategy) on a layout of the written store, the bundles of all in one walk; bundle by bundle where
    terms other than objects are constant or order keys stand twice."""
    store = experiment_store(spark, directory, width)
    stats = [store.statistics([p for q in batch for p in q.patterns]) for batch, _ in runs]
    plans = [optimize_batch(batch, of, strategy) for (batch, strategy), of in zip(runs, stats, strict=True)]
    walks = [k for k, plan in enumerate(plans) if store.unique and walkable(plan, SYNTHETIC)]
    walked = dict(zip(walks, walk_counts([plans[k] for k in walks], store.packed(kind), [stats[k] for k in walks]), strict=True)) if walks else {}
    got = [walked[k] if k in walked else answer_counts(plan, store.layout(kind), stats[k], threads=threads) for k, plan in enumerate(plans)]
    return [{q.qid: n.get(q.qid, 0) for q in batch} for (batch, _), n in zip(runs, got, strict=True)]


def batch_counts(spark: SparkSession, directory: str, batch: list[PatternQuery], strategy: str, kind: str = "predicate", width: int = WIDTH, threads: int = 3) -> dict[str, int]:
    """Answers of one batch under one strategy."""
    return plan_counts(spark, directory, [(batch, strategy)], kind, width, threads)[0]


def counts_query(kind: str, strategy: str, settings: Settings = DEFAULTS):
    """(qid, n) of a batch of the settings (by default the published defaults: 100 queries of 6 patterns, 6 seeds)."""

    def run(spark: SparkSession, directory: str) -> DataFrame:
        got = batch_counts(spark, directory, make_batch(settings, NOMINAL)[0], strategy, kind)
        return spark.createDataFrame(sorted(got.items()), "qid string, n long")

    return run


def _members_sql(batch: Iterable[PatternQuery], columns: str = "", family: str = "syn") -> str:
    table = lambda p: f"SELECT s, o FROM {family} WHERE p = '{p}'"
    return " UNION ALL ".join(f"SELECT {columns}'{q.qid}' AS qid, count(*) AS n FROM ({to_sql(q, table=table)})" for q in batch)


def batch_sql(batch: Iterable[PatternQuery], width: int = WIDTH) -> str:
    """DuckDB SQL of a batch's (qid, n), every query by itself."""
    return f"WITH syn AS MATERIALIZED ({units_sql(width)}) {_members_sql(batch)}"


def _totals_sql(value: str, families: dict[str, str], members: list[str]) -> str:
    """DuckDB SQL of (value, strategy, answers): the members' counts summed by value, for each strategy alike."""
    names = ", ".join(f"({s!r})" for s in MAIN)
    made = ", ".join(f"{k} AS MATERIALIZED ({v})" for k, v in families.items())
    return f"WITH {made}, every AS ({' UNION ALL '.join(members)}) SELECT {value}, strategy, CAST(sum(n) AS BIGINT) AS answers FROM every, (VALUES {names}) AS t(strategy) GROUP BY {value}, strategy"


#: Values at which the registered sweeps run, with batches of SWEEP_M queries (batch_size: 10 and 20); run_sweep runs them whole.
SWEEP_ENDS = {"batch_size": (10, 20), "seed_size": (1, 5), "kappa": (2, 4), "query_size": (5, 9), "alpha_min": (0.001, 0.04), "alpha_max": (0.005, 0.04)}
SWEEP_M = 8


def sweep_query(sweep: str):
    """(value, strategy, answers): all answers of the batch at the sweep's ends under the three strategies."""

    def run(spark: SparkSession, directory: str) -> DataFrame:
        runs = [(v, sweep_batch(sweep, v, SWEEP_M), s) for v in SWEEP_ENDS[sweep] for s in MAIN]
        got = plan_counts(spark, directory, [(batch, s) for _, batch, s in runs])
        rows = [(float(v), s, sum(n.values())) for (v, _, s), n in zip(runs, got, strict=True)]
        return spark.createDataFrame(rows, "value double, strategy string, answers long")

    return run


def sweep_sql(sweep: str) -> str:
    return _totals_sql("value", {"syn": units_sql()}, [_members_sql(sweep_batch(sweep, v, SWEEP_M), f"{float(v)}::DOUBLE AS value, ") for v in SWEEP_ENDS[sweep]])


DATA_WIDTHS = (3, 9)  # about 3.2 and 9.5 million triples over 150,000 orders


def data_size_query(spark: SparkSession, directory: str) -> DataFrame:
    """(width, strategy, answers) of a batch over the smallest and the largest of the published data sizes."""
    batch = sweep_batch("batch_size", SWEEP_M)
    rows = [(w, s, sum(n.values())) for w in DATA_WIDTHS for s, n in zip(MAIN, plan_counts(spark, directory, [(batch, s) for s in MAIN], width=w), strict=True)]
    return spark.createDataFrame(rows, "width int, strategy string, answers long")


def data_size_sql() -> str:
    return _totals_sql("width", {f"syn{w}": units_sql(w) for w in DATA_WIDTHS}, [_members_sql(sweep_batch("batch_size", SWEEP_M), f"CAST({w} AS INT) AS width, ", f"syn{w}") for w in DATA_WIDTHS])


def walk_strategy(batch: list[PatternQuery], name: str, store: ExperimentStore, kind: str, stats: Statistics) -> RunReport:
    """A report of a batch walked on a layout, its bundles' rows handed to their members; bundle by bundle where it can't be walked.

    Bundles run side by side in one job, so the job's seconds are divided by the tasks' work: handing rows over is distribute_s,
    the rest exec_s, and core_s what the cores of several members take of it.  Rows scanned are triples, rows shuffled bindings.
    """
    plan = optimize_batch(batch, stats, name)
    if not (store.unique and walkable(plan, SYNTHETIC)):
        return run_strategy(batch, name, store.layout(kind), stats, cold=True, parse=True, measure=True)
    packed = store.packed(kind)
    store.spark.catalog.clearCache()
    seen, began = stage_totals(store.spark)[0], time.perf_counter()
    got, m = walk_measured(plan, packed, stats)
    s = time.perf_counter() - began
    part = lambda i: s * m.get(i, 0) / max(1, m.get(ALL_NS, 0))
    size = stage_totals(store.spark, seen)[3]
    answers = {q.qid: got.get(q.qid, 0) for q in batch}
    return RunReport(name, kind, plan.n_queries, plan.est_cost, plan.counters.pair_checks, plan.seconds, s - part(HAND_NS), part(HAND_NS), part(CORE_NS), m.get(CORE_ROWS, 0), sum(answers.values()), answers, m.get(SCANNED, 0), m.get(MOVED, 0), size)


def measures_query(spark: SparkSession, directory: str) -> DataFrame:
    """Measures of a reduced default batch (20 queries) on the three layouts: times, shares, rows moved and saving."""
    rows = []
    batch = sweep_batch("batch_size", 20)
    for kind in ("predicate", "triple", "property"):
        store = experiment_store(spark, directory)
        stats, alone = store.statistics([p for q in batch for p in q.patterns]), None
        for s in MAIN:
            r = walk_strategy(batch, s, store, kind, stats)
            alone = alone or r
            rows.append((kind, s, r.n_queries, r.est_cost, r.cluster_s, r.exec_s, r.distribute_s, r.total_s, r.core_share, r.optimizer_share, r.saving(alone), r.rows_scanned, r.rows_shuffled, r.bytes_shuffled, r.answer_rows))
    return spark.createDataFrame(rows, "layout string, strategy string, n_queries int, est_cost double, cluster_s double, exec_s double, distribute_s double, total_s double, core_share double, optimizer_share double, saving double, rows_scanned long, rows_shuffled long, bytes_shuffled long, answer_rows long")


def data_size_layouts(spark: SparkSession, directory: str) -> Iterable[tuple[int, PropertyLayout]]:
    """The given tables with growing parts of lineitem (l_orderkey % 6 < m): the data-size experiment."""
    for m in range(1, 7):
        yield m, _PartOfItems(spark, directory, m)


class _PartOfItems(PredicateTablesLayout):
    def __init__(self, spark: SparkSession, directory: str, m: int):
        super().__init__(spark, directory)
        self.m, self.name = m, f"predicate/{m}"

    def table(self, p: str) -> DataFrame:
        from .sources.triples import PREDICATES

        own = PREDICATES[p]
        if own.table != "items":
            return super().table(p)
        df = base_table(self.spark, self.directory, "items").where(F.col("l_orderkey") % 6 < self.m)
        return df.select(F.expr(own.s).alias("s"), F.expr(own.o).alias("o")).where("s is not null and o is not null")


def fit_delta(reports: Iterable[RunReport], spark: SparkSession) -> float:
    """Weight of the branch term from logged runs: slope of branch seconds on core seconds times number of branches."""
    rows = [(float(r.core_s * max(1, len(r.answers) - r.n_queries)), float(r.exec_s - r.core_s)) for r in reports if r.core_s > 0]
    if len(rows) < 2:
        return 1.0
    got = spark.createDataFrame(rows, "x double, y double").agg(F.regr_slope("y", "x")).first()[0]
    return float(got or 1.0)


def ablation_grouping(stats: Statistics, m: int = 100, seed: int = 42) -> dict[str, tuple[int, float]]:
    """Pair checks and clustering seconds with and without the first grouping."""
    sizes = {p: n for p, (n, _, _) in stats.predicates.items()}
    batch, _ = make_batch(replace(DEFAULTS, m=m), sizes, seed)
    out = {}
    for s in ("cost_aware", "no_grouping", "grouping_only"):
        plan = optimize_batch(batch, stats, s)
        out[s] = (plan.counters.pair_checks, plan.seconds)
    return out


def estimate_report(batch: Iterable[PatternQuery], layout, stats: Statistics) -> list[tuple[str, float, float, int, float]]:
    """(pattern, conditional estimate, independent estimate, true count, q-error of the first) of each distinct pattern."""
    out, seen = [], set()
    cost = CostModel(stats)
    for q in batch:
        for t in q.patterns:
            if t.label not in seen:
                seen.add(t.label)
                true = layout.scan(t).count() if t.vars() else 0
                est = cost.pattern(t)
                out.append((str(t), float(est), float(stats.sel_pattern(t, "independent") * stats.total), true, max(max(est, 1) / max(true, 1), max(true, 1) / max(est, 1))))
    return out
