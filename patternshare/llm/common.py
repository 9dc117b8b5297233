"""Shared pieces of the training-data operators: shared-folder tables, components, hashing of words."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Java regex of a word in the contracts that count or shingle words.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir, which driver and executors share; one is made only where it is unset."""
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not conf:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            conf = found.get()
        else:
            conf = "file://" + tempfile.mkdtemp(prefix="shared-")
            spark.sparkContext.setCheckpointDir(conf)
    return conf.rstrip("/")


class Workspace:
    """Tables written under the shared folder to cut lineage; a lost executor's part is recomputed and rewritten by Spark.

    What a result is read from must outlive the operator; release_workspaces deletes it when the result has been used.
    """

    held: list[Workspace] = []

    def __init__(self, spark: SparkSession, name: str):
        self.name = f"{name}-{uuid.uuid4().hex}"
        self.spark, self.root, self.n = spark, f"{shared_dir(spark)}/{self.name}", 0
        Workspace.held.append(self)

    def path(self, tag: str) -> str:
        self.n += 1
        return f"{self.root}/{self.n:03d}-{tag}"

    def save(self, df: DataFrame, tag: str) -> DataFrame:
        path = self.path(tag)
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._saved_at = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Deletes tables that nothing returned depends on."""
        for t in tables:
            self._delete(t._saved_at)

    def release(self) -> None:
        """Deletes all tables of the workspace."""
        self._delete(self.root)
        if self in Workspace.held:
            Workspace.held.remove(self)

    def _delete(self, where: str) -> None:
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release_workspaces(since: int = 0) -> None:
    """Deletes the tables of all workspaces opened after the first since: call it when what was read from them is written or
    no longer wanted."""
    for ws in Workspace.held[since:]:
        ws.release()


def running(ws: Workspace, df: DataFrame, order: list[Column], sums: dict[str, str], rows_per_task: int = 100_000) -> DataFrame:
    """df with a column for each (name, column) of sums: the column's sum over the rows before the row in the order.

    Rows are range-sorted; each range is summed, and what lies before it is added.  So no task holds more than a range, and the
    driver nothing but their number.  Of rows that the order doesn't tell apart, any may come first.
    """
    df = ws.save(df, "rows")
    tasks = max(1, -(-df.count() // rows_per_task))
    if tasks == 1:  # one range, which one task holds
        all_before = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        return df.select("*", *[F.coalesce(F.sum(c).over(all_before), F.lit(0)).alias(n) for n, c in sums.items()])
    ranged = ws.save(df.repartitionByRange(tasks, *order).withColumn("range_", F.spark_partition_id()), "ranges")
    each = ranged.groupBy("range_").agg(*[F.sum(c).alias(n) for n, c in sums.items()])
    before = Window.orderBy("range_").rowsBetween(Window.unboundedPreceding, -1)
    each = ws.save(each.select("range_", *[F.coalesce(F.sum(n).over(before), F.lit(0)).alias(f"{n}_") for n in sums]), "range-sums")
    inside = Window.partitionBy("range_").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = ranged.join(each, "range_").select("*", *[(F.col(f"{n}_") + F.coalesce(F.sum(c).over(inside), F.lit(0))).alias(n) for n, c in sums.items()])
    return out.drop("range_", *[f"{n}_" for n in sums])


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Union-find over one partition's edges: an edge from each vertex to the smallest one it reaches there."""
    got = [(b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)) for b in batches if b.num_rows]
    if not got:
        return
    a, b = (np.concatenate([g[i] for g in got]) for i in (0, 1))
    ids, codes = np.unique(np.concatenate([a, b]), return_inverse=True)
    root = smallest_roots(codes[: len(a)], codes[len(a) :], len(ids))
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[root])], names=["id", "root"])


def smallest_roots(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """For vertices 0..n-1 and edges a-b, the smallest vertex that each reaches."""
    up = list(range(n))

    def find(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        x, y = find(x), find(y)
        if x != y:
            up[max(x, y)] = min(x, y)
    return np.array([find(x) for x in range(n)], dtype=np.int64)


def connected_components(edges: DataFrame, ws: Workspace, edges_per_task: int = 2_000_000) -> DataFrame:
    """(id, root): for every vertex of edges (a long, b long), the smallest vertex it is connected with.

    Edges are dealt to tasks of at most edges_per_task on average, and each task keeps a spanning forest of its part.  One
    task's forest is the answer.  Several forests go on with large-star and small-star rounds, whose tables are written to the
    shared folder so that hubs can be split by adaptive skew joins and lost executors repeat one round at most.
    """
    edges = ws.save(edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a is not null and b is not null"), "edges")
    tasks = max(1, -(-edges.count() // edges_per_task))
    forest = ws.save(edges.repartition(tasks).mapInArrow(_forest, "id long, root long"), "forest")
    if tasks == 1:
        return forest
    pairs = forest.where("id <> root").selectExpr("id a", "root b").distinct()
    before = None
    while True:
        both = ws.save(pairs.union(pairs.selectExpr("b a", "a b")), "both")
        least = ws.save(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")), "least")
        large = ws.save(both.where("b > a").join(least, "a").selectExpr("b a", "m b").where("a <> b").distinct(), "large")
        down = ws.save(large.selectExpr("greatest(a, b) a", "least(a, b) b"), "down")
        least2 = ws.save(down.groupBy("a").agg(F.min("b").alias("m")), "least2")
        small = down.join(least2, "a").selectExpr("inline(array(struct(b as a, m as b), struct(a as a, m as b)))").where("a <> b").distinct()
        pairs = ws.save(small, "pairs")
        now = pairs.agg(F.count("*"), F.sum(F.col("b").cast("decimal(38,0)")), F.sum(F.col("a").cast("decimal(38,0)"))).first()
        ws.drop(both, least, large, down, least2)
        if now == before:
            break
        before = now
    return forest.select("id").distinct().join(pairs.selectExpr("a id", "b root"), "id", "left").selectExpr("id", "coalesce(root, id) root")


def mix64(x: np.ndarray) -> np.ndarray:
    """A fixed bijective mixer of 64-bit words."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_rng = np.random.default_rng(20240607)
_BYTE = _rng.integers(0, 2**64, 256, dtype=np.uint64) | np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_BASE_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 2**64))
_POWERS: list[np.ndarray] = [np.zeros(0, np.uint64)] * 2


def _powers(n: int) -> list[np.ndarray]:
    if len(_POWERS[0]) < n:
        for i, base in enumerate((_BASE, _BASE_INVERSE)):
            p = np.full(max(n, 1 << 20), base, np.uint64)
            p[0] = 1
            _POWERS[i] = np.cumprod(p, dtype=np.uint64)
    return _POWERS


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts data[starts[i]:ends[i]], and where each text's words begin (one more than texts).

    Equal words have equal hashes wherever they stand: prefix sums of byte values times powers of an odd base, shifted back.
    """
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(len(starts) + 1, np.int64)
    black = ~WHITE[data]
    first = black.copy()
    first[1:] &= ~black[:-1]
    inside = starts[(starts < ends)]
    first[inside] = black[inside]
    begin = np.flatnonzero(first)
    last = black.copy()
    last[:-1] &= ~black[1:] | first[1:]
    end = np.flatnonzero(last) + 1
    up, down = _powers(len(data))
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((_BYTE[LOWER[data]] if lower else _BYTE[data]) * up[: len(data)], out=total[1:])
    h = mix64((total[end] - total[begin]) * down[begin] + (end - begin).astype(np.uint64))
    return h, np.append(np.searchsorted(begin, starts), np.searchsorted(begin, ends[-1:]) if len(ends) else 0).astype(np.int64)


_TURN = np.array([0x8CB92BA72F3D8DD7, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x589965CC75374CC3], dtype=np.uint64)


def shingles(h: np.ndarray, size: int = 5) -> np.ndarray:
    """Distinct sorted hashes of runs of size words; of fewer words, of the whole sequence; of none, empty."""
    n = len(h)
    if n == 0:
        return np.zeros(0, np.uint64)
    k = min(n, size)
    out = np.zeros(n - k + 1, np.uint64)
    for i in range(k):
        out += h[i : n - k + 1 + i] * _TURN[i % 5] + np.uint64(i // 5)
        if k > 5:
            out = mix64(out)
    return np.unique(mix64(out + np.uint64(k if k < size else 0)))


def text_buffers(column: pa.Array, max_bytes: int = 1 << 20) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """Runs of rows whose texts have about max_bytes at most (a longer text comes alone): first row, bytes, starts, ends.  Null is empty."""
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    n = len(column)
    if n == 0:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64, n + 1 + column.offset)[column.offset :]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    starts, ends = offsets[:-1].copy(), offsets[1:].copy()
    if column.null_count:
        gone = ~column.is_valid().to_numpy(zero_copy_only=False)
        ends[gone] = starts[gone]
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + max_bytes, "right")) - 1)
        j = min(j, n)
        lo, hi = offsets[i], offsets[j]
        yield i, data[lo:hi], starts[i:j] - lo, ends[i:j] - lo
        i = j


def sorted_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Tables of equal key, from batches sorted by key; a key's rows may span batches."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        k = b.column(b.schema.get_field_index(key)).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(k[1:] != k[:-1]) + 1).tolist(), len(k)]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            if held and held[0].column(b.schema.get_field_index(key))[0].as_py() != k[lo]:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held)
