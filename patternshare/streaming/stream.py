"""Standing batches over streams: shared cores are static, branches may be a stream."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Batch, Const, TriplePattern
from ..operators.compile import compile_core
from ..plans.cost import Statistics
from ..plans.rewrite import Rewritten, SharingPlan, optimize_batch
from ..sources.layouts import Layout, bind
from ..sources.triples import PREDICATES

EVENT_PREDICATES = ("byUser", "etype", "evalue")


def events_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table's files as a stream."""
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def event_triples_stream(events: DataFrame) -> DataFrame:
    """(s, p, o, ts): each event's triples, by one generator without a join."""
    parts = [F.struct(F.lit(p).alias("p"), F.expr(PREDICATES[p].o).alias("o")) for p in EVENT_PREDICATES]
    return events.select(F.expr(PREDICATES["byUser"].s).alias("s"), "ts", F.inline(F.array(*parts)))


class StreamRow(Layout):
    """Scans of event predicates as one streaming star: all of a subject's patterns come from one row, so no stream joins
    with itself."""

    name = "stream"

    def __init__(self, events: DataFrame):
        self.events = events

    def scan(self, t: TriplePattern) -> DataFrame:
        return self.scan_star([t])[0]

    def scan_star(self, ts: Sequence[TriplePattern]) -> tuple[DataFrame, list[int]]:
        fit = [i for i, t in enumerate(ts) if t.s == ts[0].s and isinstance(t.p, Const) and t.p.lex in PREDICATES and PREDICATES[t.p.lex].table == "events"]
        df = self.events.select("ts", F.expr(PREDICATES["byUser"].s).alias("s"), *[F.expr(PREDICATES[ts[i].p.lex].o).alias(f"o{i}") for i in fit])
        names = {}
        for i in fit:
            for at, x in (("s", ts[i].s), (f"o{i}", ts[i].o)):
                if isinstance(x, Const):
                    df = df.where(F.col(at) == x.lex)
                elif x.name in names:
                    df = df.where(F.col(names[x.name]) == F.col(at))
                else:
                    names[x.name] = at
        return df.select("ts", *[F.col(c).alias(v) for v, c in names.items()]), fit


def run_bundle_stream(q: Rewritten, static: Layout, events: DataFrame, stats: Statistics | None = None) -> dict[str, DataFrame]:
    """Static core joined with each member's streaming branch; members whose branch has no event pattern aren't streams and are
    left out."""
    core = compile_core(q.core, static, stats)
    out = {}
    for m, branch in q.branches.items():
        mine = [t for t in branch if isinstance(t.p, Const) and t.p.lex in PREDICATES and PREDICATES[t.p.lex].table == "events"]
        rest = [t for t in branch if t not in mine]
        if not mine:
            continue
        base = compile_core(rest, static, stats, core) if rest else core
        star, taken = StreamRow(events).scan_star(mine)
        if len(taken) != len(mine):
            raise ValueError("a streaming branch must be one star on an event")
        on = [c for c in star.columns if c in base.columns]
        joined = star.join(base, on)
        out[m] = joined.select("ts", *[F.col(q.names[m][v]).alias(v) for v in q.selects[m]])
    return out


def distribute_stream(rows: DataFrame, q: Rewritten, sink: Callable[[str, DataFrame, int], None]):
    """A bundle's streaming rows (with branch_id) handed to a sink for each member, batch by batch, by stateless filters."""
    members = list(q.branches)

    def each(batch: DataFrame, epoch: int) -> None:
        batch.persist()
        for i, m in enumerate(members):
            sink(m, batch.where(F.col("branch_id") == i).select(*[F.col(q.names[m][v]).alias(v) for v in q.selects[m]]), epoch)
        batch.unpersist()

    return rows.writeStream.foreachBatch(each)


def windowed_counts(matches: DataFrame, qid: str, late: str = "1 hour", length: str = "1 day", slide: str | None = None, session_gap: str | None = None) -> DataFrame:
    """Matches of a query in tumbling, sliding or session windows; rows later than late are dropped."""
    w = F.session_window("ts", session_gap) if session_gap else F.window("ts", length, slide) if slide else F.window("ts", length)
    return matches.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.lit(qid).alias("qid"), F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def distinct_matches(matches: DataFrame, columns: Sequence[str], late: str = "1 hour") -> DataFrame:
    """Matches without repeats inside the watermark."""
    return matches.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(columns))


class BatchCollector:
    """Gathers arriving queries for each trigger and optimizes them together."""

    def __init__(self, stats: Statistics, strategy: str = "cost_aware"):
        self.stats, self.strategy, self.plans = stats, strategy, []

    def __call__(self, arrived: DataFrame, epoch: int) -> None:
        from ..parser import parse_query

        batch: Batch = [parse_query(r["text"], r["qid"]) for r in arrived.select("qid", "text").orderBy("qid").collect()]
        if batch:
            self.plans.append(optimize_batch(batch, self.stats, self.strategy))

    def start(self, queries: DataFrame, checkpoint: str, seconds: int | None = None):
        w = queries.writeStream.foreachBatch(self).option("checkpointLocation", checkpoint)
        return (w.trigger(processingTime=f"{seconds} seconds") if seconds else w.trigger(availableNow=True)).start()


def tagged(rows: dict[str, DataFrame], plan: SharingPlan | None = None) -> DataFrame:
    """(qid, ts) of all members' matches as one stream."""
    out = None
    for m, df in rows.items():
        part = df.select(F.lit(m).alias("qid"), "ts")
        out = part if out is None else out.unionByName(part)
    return out


__all__ = ["BatchCollector", "StreamRow", "bind", "distinct_matches", "distribute_stream", "event_triples_stream", "events_stream", "run_bundle_stream", "tagged", "windowed_counts"]
