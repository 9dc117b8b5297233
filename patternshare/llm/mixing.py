"""Mixing sources to target weights by weighted fair queueing, in DataFrame functions only.

Each source is a queue of its documents in a keyed shuffled order, run through at most max_epochs times.  Documents are served
in packets of a few words.  A packet's virtual finish time is the source's words up to and with it, divided by the source's
weight; the mix is the packets by finish time over all sources, cut at the budget.

The order is a global range sort, whose prefix sums tell where the budget ends.  Only packets that can lie near the cut need
sorting: a pass over a document that ends before any possible cut is taken whole, one that begins after is not taken.  Sums of
words by ranges of virtual time (a few thousand numbers, refined once) tell which these are.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, Workspace, running

HEX = 3  # 4096 buckets of each source; a bucket is sorted by one task


def shuffle_key(id_col: str, seed: str) -> Column:
    return F.md5(F.concat(F.lit(seed), F.coalesce(F.col(id_col).cast("string"), F.lit("")))) 


def source_targets(ws: Workspace, sums: DataFrame, weights: Sequence[float], share: float, max_epochs: int) -> DataFrame:
    """(sk, source_size, weight, target) from (sk, words): what each source is to get.

    Weights repeat over the sources by code point, null last.  A source whose cap (max_epochs times its size) is reached at
    the common level stays there; the level is what the others share by weight.
    """
    s = sums.groupBy("sk").agg(F.sum("words").alias("source_size")).withColumn("one", F.lit(1))
    s = running(ws, s, [F.col("sk").like("n%"), F.col("sk")], {"nth": "one"})
    s = s.withColumn("weight", F.element_at(F.array(*map(F.lit, map(float, weights))), (F.col("nth") % len(weights) + 1).cast("int")))
    s = s.withColumn("cap", (F.col("source_size") * max_epochs).cast("double")).withColumn("r", F.col("cap") / F.col("weight"))
    s = running(ws, s, [F.col("r"), F.col("sk")], {"caps": "cap", "ws": "weight"})
    s = ws.save(s, "levels")
    total, all_w = s.agg(F.sum("source_size"), F.sum("weight")).first()
    budget = (total or 0) * share
    s = s.withColumn("full", F.col("caps") + F.col("cap") + F.col("r") * (F.lit(all_w) - F.col("ws") - F.col("weight")) <= budget)
    filled, rest_w = s.agg(F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0.0)), F.sum(F.when(F.col("full"), 0.0).otherwise(F.col("weight")))).first()
    rest = (budget - filled) / rest_w if rest_w else 0.0
    return s.select("sk", "source_size", "weight", F.when(F.col("full"), F.col("cap")).otherwise(F.col("weight") * rest).alias("target"))


def cut_times(served: DataFrame, budget: int, last: float, grid: int = 4096, rounds: int = 2) -> tuple[float, float]:
    """Virtual times between which the cut lies, for passes (start, finish, size): up to the first, even the words of all
    passes begun don't exceed the budget; up to the second, the words of passes that have finished reach it."""
    lo, hi = 0.0, last
    for _ in range(rounds):
        width = (hi - lo) / grid
        if width <= 0:
            break
        at = lambda c, lo=lo, width=width: F.least(F.lit(grid + 1), F.greatest(F.lit(0), F.ceil((F.col(c) - lo) / width))).cast("int")
        ends = served.select(F.explode(F.array(*[F.struct(F.lit(i).alias("kind"), at(c).alias("at"), "size") for i, c in enumerate(("start", "finish"))])).alias("e"))
        got = {(r["kind"], r["at"]): r["n"] for r in ends.groupBy("e.kind", "e.at").agg(F.sum("e.size").alias("n")).collect()}
        begun = done = 0
        below, above = 0, grid
        for k in range(grid + 1):
            begun, done = begun + got.get((0, k), 0), done + got.get((1, k), 0)
            below = k if begun <= budget else below
            above = min(above, k) if done >= budget else above
        # an edge more on each side, as quotients are rounded
        lo, hi = lo + width * max(0, below - 1), hi if above >= grid else lo + width * (above + 1)
    return lo, hi


def mix(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, max_epochs: int = 2, packet: int = 16, seed: str = "mix", id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", size_col: str | None = None) -> DataFrame:
    """docs with mix_size, mix_source_size, mix_target, mix_taken and mix_finish (virtual time at which its first pass ends).

    mix_taken counts words that the mix takes, repeats counted, at most max_epochs times the size; together the documents'
    are the budget (share times all sizes, rounded down) or all there is, and a source's differ from its target by a packet
    at most, so its last document may be taken in part.  Null text has size 0 and takes nothing.  A null source is a source;
    null ids share one shuffle key; equal rows are separate documents, in either order alike.  An empty table gives no row.
    Input columns are kept whatever their names, unless they begin with mix_.  With size_col, sizes are read, not counted.
    """
    ws = Workspace(docs.sparkSession, "mix")
    key = shuffle_key(id_col, seed)
    size = F.col(size_col) if size_col else F.regexp_count(F.coalesce(F.col(text_col).cast("string"), F.lit("")), F.lit(WORD))
    own = docs.select("*", size.cast("long").alias("mix_size"), F.coalesce(F.concat(F.lit("v"), F.col(source_col).cast("string")), F.lit("n")).alias("mix_sk"), key.alias("mix_key"))
    own = own.withColumn("mix_bucket", F.substring("mix_key", 1, HEX))
    sums = ws.save(own.groupBy(F.col("mix_sk").alias("sk"), F.col("mix_bucket").alias("bucket")).agg(F.sum("mix_size").alias("words")), "sums")
    targets = ws.save(source_targets(ws, sums, weights, share, max_epochs), "targets")
    ahead = Window.partitionBy("sk").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = ws.save(sums.withColumn("start", F.coalesce(F.sum("words").over(ahead), F.lit(0))).join(targets, "sk"), "starts").selectExpr("sk mix_sk", "bucket mix_bucket", "start mix_start", "source_size mix_source_size", "weight mix_weight", "target mix_target")
    inside = Window.partitionBy("mix_sk", "mix_bucket").orderBy("mix_key", id_col, "mix_size").rowsBetween(Window.unboundedPreceding, -1)
    own = own.join(starts, ["mix_sk", "mix_bucket"]).withColumn("mix_before", F.col("mix_start") + F.coalesce(F.sum("mix_size").over(inside), F.lit(0)))

    total, last = targets.agg(F.sum("source_size"), F.max(F.col("source_size") * max_epochs / F.col("weight"))).first()
    budget = math.floor((total or 0) * share)
    passes = own.where("mix_size > 0").select(F.col("mix_sk").alias("sk"), F.col("mix_before").alias("before"), F.col("mix_size").alias("size"), F.col("mix_weight").alias("weight"), F.col("mix_source_size").alias("source_size"))
    passes = ws.save(passes, "queues").select("*", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1))).alias("pass"))
    begin = F.col("before") + F.col("pass") * F.col("source_size")
    passes = passes.select("sk", "before", "size", "weight", begin.alias("begin"), (begin / F.col("weight")).alias("start"), ((begin + F.col("size")) / F.col("weight")).alias("finish"))
    lo, hi = cut_times(passes, budget, float(last or 0))
    whole = passes.where(F.col("finish") <= lo).agg(F.sum("size")).first()[0] or 0
    near = passes.where((F.col("finish") > lo) & (F.col("start") < hi))
    packets = near.select("sk", "before", "weight", "begin", "size", F.explode(F.sequence(F.lit(0).cast("long"), (F.col("size") - 1), F.lit(packet).cast("long"))).alias("from"))
    packets = packets.withColumn("words", F.least(F.lit(packet).cast("long"), F.col("size") - F.col("from"))).withColumn("upto", F.col("begin") + F.col("from") + F.col("words"))
    packets = packets.select("sk", "before", "words", "upto", (F.col("upto") / F.col("weight")).alias("time"))
    packets = running(ws, packets, [F.col("time"), F.col("sk").like("n%"), F.col("sk"), F.col("upto")], {"ahead": "words"})
    cut = packets.groupBy("sk", "before").agg(F.sum(F.greatest(F.lit(0), F.least(F.col("words"), F.lit(budget - whole) - F.col("ahead")))).alias("some"))
    cut = ws.save(cut.where("some > 0"), "cut").selectExpr("sk mix_sk", "before mix_before", "some mix_some")

    finish = lambda e: (F.col("mix_before") + e * F.col("mix_source_size") + F.col("mix_size")) / F.col("mix_weight")
    taken = sum((F.when(finish(e) <= lo, F.col("mix_size")).otherwise(0) for e in range(max_epochs)), F.when(F.col("mix_size") > 0, F.coalesce("mix_some", F.lit(0))).otherwise(0))
    out = own.join(cut, ["mix_sk", "mix_before"], "left").withColumn("mix_taken", taken.cast("long")).withColumn("mix_finish", finish(0))
    return out.drop("mix_sk", "mix_bucket", "mix_key", "mix_start", "mix_before", "mix_some")


def schedule(mixed: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The mix in the order of virtual finish times, globally sorted by range: a row for each pass over a document that is taken."""
    per_pass = F.transform(F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(F.col("mix_taken") / F.col("mix_size")) - 1)), lambda e: F.struct(e.alias("epoch"), (F.col("mix_finish") + e * F.col("mix_source_size") / F.col("mix_weight")).alias("finish"), F.least(F.col("mix_size"), F.col("mix_taken") - e * F.col("mix_size")).alias("words")))
    return mixed.where("mix_taken > 0").select(id_col, F.inline(per_pass)).orderBy("finish", id_col, "epoch")


def repeat_taken(mixed: DataFrame, columns: Sequence[str]) -> DataFrame:
    """The documents taken, whole, as often as the mix passes over them (a pass taken in part counts)."""
    return mixed.where("mix_taken > 0").select(*columns, F.explode(F.sequence(F.lit(1), F.ceil(F.col("mix_taken") / F.col("mix_size")).cast("int"))).alias("mix_pass")).drop("mix_pass")
