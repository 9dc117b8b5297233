"""Running sharing plans: optional semantics, shared cores, and handing rows back to the queries they belong to."""

from __future__ import annotations

import time
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, field
from multiprocessing.pool import ThreadPool

from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import OptionalQuery, PatternQuery, TriplePattern, Var, variables
from ..plans.cost import Statistics
from ..plans.rewrite import Rewritten, SharingPlan
from ..sources.layouts import Layout
from .compile import compile_core, evaluate

#: Scans that exact counts put under so many rows are sent to the tasks, so that what they join isn't shuffled.
BROADCAST_ROWS = 200_000
#: The same where bundles run side by side: the driver holds each table that is sent, in every thread.
SIDE_ROWS = 50_000
#: Members of a bundle that one job counts; the driver plans and watches all joins of a job at once.
JOB_MEMBERS = 3
SHARE = ("cache", "table", "exchange", "none")


def _wide(df: DataFrame, select: Sequence[str], kinds: dict | None = None) -> DataFrame:
    return df.select(*[(F.col(v) if v in df.columns else F.lit(None).cast((kinds or {}).get(v, "string"))).alias(v) for v in select])


def eval_optional(q: OptionalQuery, layout: Layout, stats: Statistics | None = None, semantics: str = "independent", answers: str = "bag") -> DataFrame:
    """An optional query by itself.

    independent: each branch is matched with the core on its own, core rows alone where no branch matches.  left_union: union
    of the core's left joins with each branch, as a set.  chained: successive left joins, branch variables being apart.
    """
    core = compile_core(q.core, layout, stats)
    keys = core.columns
    matched = [compile_core(b, layout, stats, core) for b in q.branches]
    if semantics == "independent":
        out = None
        for m in matched:
            part = _wide(m, q.select)
            out = part if out is None else out.unionByName(part)
        alone = core
        for b, m in zip(q.branches, matched, strict=True):
            shared = [v for v in variables(b) if v in keys]
            on = shared or keys
            hit = m.select(*on).distinct()
            alone = alone.join(hit, on, "left_anti")
        alone = _wide(alone, q.select)
        out = alone if out is None else out.unionByName(alone)
    elif semantics == "left_union":
        out = None
        for b, m in zip(q.branches, matched, strict=True):
            shared = [v for v in variables(b) if v in keys]
            rest = core.join(m.select(*(shared or keys)).distinct(), shared or keys, "left_anti")
            part = _wide(m, q.select).unionByName(_wide(rest, q.select))
            out = part if out is None else out.unionByName(part)
        return (out if out is not None else _wide(core, q.select)).distinct()
    elif semantics == "chained":
        out = core
        for b in q.branches:
            own = compile_core(b, layout, stats)
            shared = [v for v in own.columns if v in keys]
            marked = own.select(*[F.col(c) for c in own.columns if c in shared or c not in out.columns])
            out = out.join(marked, shared, "left") if shared else out.join(marked, how="left")
        out = _wide(out, q.select)
    else:
        raise ValueError(f"unknown semantics {semantics}")
    return out.distinct() if answers == "set" else out


@dataclass
class BundleResult:
    """A bundle's rows by branch, and what to release afterwards."""

    query: Rewritten
    core: DataFrame
    branches: dict[str, DataFrame]
    held: list[DataFrame] = field(default_factory=list)

    def long(self) -> DataFrame:
        """All branches' rows with branch_id (the member's place) and hit; columns of other branches are null."""
        kinds = {f.name: f.dataType for df in (self.core, *self.branches.values()) for f in df.schema}
        select, out = list(kinds), None
        for i, df in enumerate(self.branches.values()):
            part = _wide(df, select, kinds).withColumn("branch_id", F.lit(i)).withColumn("hit", F.lit(True))
            out = part if out is None else out.unionByName(part)
        return out

    def release(self) -> None:
        for df in self.held:
            df.unpersist()


def choose_share(q: Rewritten, stats: Statistics | None, memory_rows: float = 5e7) -> str:
    """auto: a lone query isn't held; a core estimated under memory_rows is cached, a larger one is written."""
    if len(q.branches) < 2:
        return "none"
    return "cache" if stats is None or min(stats.rows(p) for p in q.core) <= memory_rows else "table"


def needed_columns(q: Rewritten, core_columns: Sequence[str]) -> list[str]:
    """Core variables that some member selects or some branch joins on."""
    wanted = set(q.select) | {v for b in q.branches.values() for v in variables(b)}
    return [c for c in core_columns if c in wanted] or list(core_columns[:1])


def run_bundle(q: Rewritten, layout: Layout, stats: Statistics | None = None, share: str = "auto", path: str | None = None, broadcast_rows: float = BROADCAST_ROWS) -> BundleResult:
    """The core once, and each branch joined to it.  Members of a basic batch need no left join: a core row without their
    branch isn't theirs."""
    core = compile_core(q.core, layout, stats, None, broadcast_rows)
    core = core.select(*needed_columns(q, core.columns)) if core.columns else core
    mode = choose_share(q, stats) if share == "auto" else share
    held = []
    if mode == "cache":
        core = core.persist(StorageLevel.MEMORY_AND_DISK)
        held.append(core)
    elif mode == "table":
        where = f"{path or default_folder(core.sparkSession)}/core-{uuid.uuid4().hex}"
        core.write.parquet(where)
        core = core.sparkSession.read.schema(core.schema).parquet(where)
    elif mode == "exchange":
        key = next((v for b in q.branches.values() for v in variables(b) if v in core.columns), None)
        core = core.repartition(F.col(key)) if key else core
    branches = {m: compile_core(b, layout, stats, core, broadcast_rows) if b else core for m, b in q.branches.items()}
    return BundleResult(q, core, branches, held)


def default_folder(spark) -> str:
    """The folder that driver and executors share, from the session."""
    from ..sources.store import shared_folder

    return shared_folder(spark)


def distribute(result: BundleResult, rule: str = "flag", answers: str = "bag") -> dict[str, DataFrame]:
    """Each member's answers in its own variable names.

    flag (exact): by the branch that made the row.  nonnull (as published): any row of the bundle whose columns of the member
    are all non-null; needs at least one column of its own branch, and gives a set.
    """
    q = result.query
    out = {}
    long = result.long() if rule == "nonnull" else None
    for m, df in result.branches.items():
        names = q.names[m]
        if rule == "nonnull":
            cols = list(dict.fromkeys(names[v] for v in q.selects[m]))
            df = long
            for c in cols:
                df = df.where(F.col(c).isNotNull())
        picked = df.select(*[F.col(names[v]).alias(v) for v in q.selects[m]])
        out[m] = picked.distinct() if answers == "set" or rule == "nonnull" else picked
    return out


def distribute_long(result: BundleResult) -> DataFrame:
    """(qid, row) of all members from one pass over the bundle's rows; row is a map of the member's variables."""
    return spread_rows(result.long(), result.query)


def spread_rows(long: DataFrame, q: Rewritten) -> DataFrame:
    """(qid, row) of a bundle's rows with branch_id."""
    members = list(q.branches)
    pairs = lambda m: [x for v in q.selects[m] for x in (F.lit(v), F.col(q.names[m][v]))]
    copies = F.array(*[F.when(F.col("branch_id") == i, F.struct(F.lit(m).alias("qid"), F.create_map(*pairs(m)).alias("row"))) for i, m in enumerate(members)])
    return long.select(F.inline(F.filter(copies, lambda x: x.isNotNull())))


def run_batch(plan: SharingPlan, layout: Layout, stats: Statistics | None = None, share: str = "auto", rule: str = "flag", answers: str = "bag") -> tuple[dict[str, DataFrame], list[BundleResult]]:
    """Every query's answers, and the bundles to release when they have been used."""
    results = [run_bundle(q, layout, stats, share) for q in plan.queries]
    out: dict[str, DataFrame] = {}
    for r in results:
        out |= distribute(r, rule, answers)
    for qid, (kept, names) in plan.same.items():
        out[qid] = out[kept].select(*[F.col(names[v]).alias(v) for v in plan.selects[qid]])
    for qid, (q, parts) in plan.optional.items():
        out[qid] = reassemble_optional(q, [out.pop(p) for p in parts])
    return out, results


def reassemble_optional(q: OptionalQuery, parts: Sequence[DataFrame]) -> DataFrame:
    """An optional query's answers from those of its core and of the core with each branch: core rows that some branch
    matched are left out."""
    core, matched = parts[0], parts[1:]
    keys = list(variables(q.core))
    alone = core
    for m in matched:
        alone = alone.join(m.select(*keys).distinct(), keys, "left_anti")
    out = _wide(alone, q.select)
    for m in matched:
        out = out.unionByName(_wide(m, q.select))
    return out


def one_job(batch: Sequence[PatternQuery], layout: Layout, stats: Statistics | None = None) -> DataFrame:
    """(qid, row): all queries without sharing in one job, where Spark may reuse equal exchanges."""
    out = None
    for q in batch:
        df = evaluate(q, layout, stats)
        part = df.select(F.lit(q.qid).alias("qid"), F.create_map(*[x for v in q.select for x in (F.lit(v), F.col(v))]).alias("row"))
        out = part if out is None else out.unionByName(part)
    return out


def counts(answers: dict[str, DataFrame]) -> DataFrame:
    """(qid, n) of all answers in one job."""
    out = None
    for qid, df in sorted(answers.items()):
        part = df.agg(F.count("*").alias("n")).select(F.lit(qid).alias("qid"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def counted(answers: dict[str, DataFrame]) -> dict[str, int]:
    """How many rows each answer has, by jobs of JOB_MEMBERS answers."""
    names, out = sorted(answers), {}
    for i in range(0, len(names), JOB_MEMBERS):
        out |= {x["qid"]: x["n"] for x in counts({m: answers[m] for m in names[i : i + JOB_MEMBERS]}).collect()}
    return out


def check_equivalence(batch: Sequence[PatternQuery | OptionalQuery], plan: SharingPlan, layout: Layout, stats: Statistics | None = None) -> bool:
    """Whether each query's shared answers are its own answers, as bags, both ways."""
    got, results = run_batch(plan, layout, stats)
    try:
        for q in batch:
            alone = evaluate(q, layout, stats) if isinstance(q, PatternQuery) else eval_optional(q, layout, stats)
            if alone.exceptAll(got[q.qid]).limit(1).count() or got[q.qid].exceptAll(alone).limit(1).count():
                return False
    finally:
        for r in results:
            r.release()
    return True


def answer_counts(plan: SharingPlan, layout: Layout, stats: Statistics | None = None, share: str = "auto", threads: int = 4) -> dict[str, int]:
    """How many answers each query has: bundles run side by side from threads, each core counted before its branches are
    planned, so that Spark knows its size, and released when its members have been answered."""

    def one(q: Rewritten) -> dict[str, int]:
        r = run_bundle(q, layout, stats, share, broadcast_rows=SIDE_ROWS)
        try:
            if r.held:
                r.core.count()
            return counted(distribute(r))
        finally:
            r.release()

    out: dict[str, int] = {}
    with ThreadPool(threads) as pool:
        for part in pool.map(inheritable_thread_target(_session())(one), plan.queries, 1):
            out |= part
    for qid, (kept, _) in plan.same.items():
        out[qid] = out[kept]
    return out


def stage_totals(spark, after: int = -1) -> tuple[int, int, int, int]:
    """Of the stages with ids over after that the session still remembers: the last id, records read from files and caches,
    records shuffled and bytes shuffled."""
    sc = spark.sparkContext
    new = sc._jvm.java.util.ArrayList
    rows = sc._jsc.sc().statusStore().stageList(new(), False, False, sc._gateway.new_array(sc._jvm.double, 0), new())
    last, read, records, size = after, 0, 0, 0
    for i in range(rows.size()):  # newest first
        x = rows.apply(i)
        if x.stageId() <= after:
            break
        last = max(last, x.stageId())
        if after >= 0:
            read, records, size = read + x.inputRecords(), records + x.shuffleWriteRecords(), size + x.shuffleWriteBytes()
        else:
            break
    return last, read, records, size


@dataclass
class RunReport:
    strategy: str
    layout: str
    n_queries: int
    est_cost: float
    pair_checks: int
    cluster_s: float
    exec_s: float
    distribute_s: float
    core_s: float
    core_rows: int
    answer_rows: int
    answers: dict[str, int]
    rows_scanned: int = 0
    rows_shuffled: int = 0
    bytes_shuffled: int = 0

    @property
    def total_s(self) -> float:
        return self.cluster_s + self.exec_s + self.distribute_s

    @property
    def core_share(self) -> float:
        return self.core_s / self.exec_s if self.exec_s else 0.0

    @property
    def optimizer_share(self) -> float:
        return (self.cluster_s + self.distribute_s) / self.total_s if self.total_s else 0.0

    def saving(self, independent: RunReport) -> float:
        """The share of the time without sharing that is saved."""
        return 1 - self.total_s / independent.total_s if independent.total_s else 0.0


def run_strategy(batch: Sequence[PatternQuery], name: str, layout: Layout, stats: Statistics, opts=None, share: str = "auto", k: int | None = None, cold: bool = False, parse: bool = False, measure: bool = False) -> RunReport:
    """Optimizes and runs a batch, bundle after bundle, counting every query's answers.

    cold: Spark's cached tables are dropped first (the system's file cache isn't).  parse: the rows of a bundle of several
    members are held, and handing them back, one pass that filters and projects them to their members, is timed by itself as
    distribute_s; otherwise rows go from branches to members in the job that makes them and distribute_s is 0.  measure: rows
    read and shuffled are taken from Spark's stages.
    """
    from ..plans.rewrite import optimize_batch

    spark = _session()
    if cold:
        spark.catalog.clearCache()
    seen, moved = stage_totals(spark)[0] if measure else 0, [0, 0, 0]
    materialize = name == "materialize"
    plan = optimize_batch(list(batch), stats, "cost_aware" if materialize else "independent" if name == "one_job" else name, opts, k)
    exec_s = core_s = dist_s = 0.0
    core_rows = 0
    answers: dict[str, int] = {}
    clock = time.perf_counter
    if name == "one_job":
        began = clock()
        answers = {r["qid"]: r["n"] for r in one_job(batch, layout, stats).groupBy("qid").agg(F.count("*").alias("n")).collect()}
        exec_s = clock() - began
    else:
        for q in plan.queries:
            began = clock()
            r = run_bundle(q, layout, stats, "table" if materialize and len(q.branches) > 1 else share)
            if r.held or materialize and len(q.branches) > 1:
                core_rows += r.core.count()
                core_s += clock() - began
                r.branches = {m: compile_core(b, layout, stats, r.core) if b else r.core for m, b in q.branches.items()}
            if parse and len(q.branches) > 1:
                whole = r.long().persist(StorageLevel.MEMORY_AND_DISK)
                r.held.append(whole)
                whole.count()
                exec_s += clock() - began
                mid = clock()
                handed = spread_rows(whole, q).groupBy("qid").agg(F.count("*").alias("n"))
                answers |= {x["qid"]: x["n"] for x in handed.collect()}
                dist_s += clock() - mid
            else:
                answers |= counted(distribute(r))
                exec_s += clock() - began
            r.release()
            if measure:
                seen, *more = stage_totals(spark, seen)
                moved = [a + b for a, b in zip(moved, more, strict=True)]
        for qid, (kept, _) in plan.same.items():
            answers[qid] = answers.get(kept, 0)
    for q in batch:
        answers.setdefault(q.qid, 0)
    return RunReport(name, layout.name, plan.n_queries, plan.est_cost, plan.counters.pair_checks, plan.seconds, exec_s, dist_s, core_s, core_rows, sum(answers.values()), answers, *moved)


def _session():
    from pyspark.sql import SparkSession

    return SparkSession.getActiveSession()
