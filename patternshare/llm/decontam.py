"""Benchmark decontamination in DataFrame functions only.

Documents are looked at in windows as long as benchmark items are, wherever they begin; a window knows its length only, not
the item.  A window similar to an item holds a least number of shingles that items of its length have, in whatever order, so
starts whose windows hold fewer are left out (the bound is exact, none that passes is lost).  Each window and item gets a
64-bit SimHash of its shingles, weighted by how often they occur, and the multi-index blocks tell which items a window may
be: they find every pair of one length within the radius (two words of 64 bits within radius r differ by at most r // 8 bits
in one of 8 bytes, and items are indexed under all bytes that near).  What they find is verified by exact weighted Jaccard
similarity (sum of least over sum of greatest counts).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Workspace

BLOCKS = 8
CHUNK = 4096  # words of a document that travel with one of its windows, besides a window's own


def words(text: Column) -> Column:
    """Lower-cased runs of letters and digits; none for null."""
    plain = F.trim(F.regexp_replace(F.lower(F.coalesce(text.cast("string"), F.lit(""))), r"[^\p{L}\p{N}]+", " "))
    return F.when(plain == "", F.array().cast("array<string>")).otherwise(F.split(plain, " "))


def hashes(text: Column) -> Column:
    return F.transform(words(text), lambda w: F.xxhash64(w))


def shingles(h: str, first: str, n: str, size: int) -> str:
    """SQL of the shingle hashes of n words of array h from index first; of fewer words than size, the hash of all."""
    parts = ", ".join(f"get({h}, i + {k})" for k in range(size))
    return f"CASE WHEN {n} >= {size} THEN transform(sequence(int({first}), int({first} + {n} - {size})), i -> xxhash64({parts})) WHEN {n} > 0 THEN array(xxhash64(slice({h}, int({first} + 1), int({n})))) ELSE cast(array() AS array<bigint>) END"


def simhash(s: str) -> str:
    """SQL of the SimHash of shingle hashes s (equal ones count again).  Bits are counted in lanes of longs: four lanes of 16
    bits hold up to 65,535 shingles; more are counted in two lanes of 32."""

    def form(lane: int) -> str:
        n = 64 // lane
        mask, low = f"{sum(1 << lane * i for i in range(n))}L", f"{(1 << lane) - 1}L"
        sums = f"transform(sequence(0, {lane - 1}), k -> aggregate({s}, 0L, (a, x) -> a + (shiftrightunsigned(x, k) & {mask})))"
        return f"aggregate(sequence(0, 63), named_struct('v', 0L, 'c', {sums}), (a, b) -> named_struct('v', a.v | IF((shiftrightunsigned(get(a.c, b % {lane}), {lane} * (b DIV {lane})) & {low}) * 2 > size({s}), shiftleft(1L, b), 0L), 'c', a.c), a -> a.v)"

    return f"IF(size({s}) <= 65535, {form(16)}, {form(32)})"


def near_bytes(radius: int) -> list[int]:
    """Bytes to XOR with so that every byte within radius // 8 bits is met."""
    return [x for x in range(256) if x.bit_count() <= radius // BLOCKS]


def similarity(a: str, b: str) -> str:
    """SQL of the exact weighted Jaccard similarity of two arrays of hashes, counts being the weights."""
    both = f"aggregate(array_intersect({a}, {b}), 0L, (t, x) -> t + least(size(filter({a}, y -> y = x)), size(filter({b}, y -> y = x))))"
    return f"({both} / (size({a}) + size({b}) - {both}))"


def least_common(a: str, b: str, threshold: float) -> str:
    """SQL of the fewest shingles that a and b shingles have in common at a similarity of threshold."""
    return f"greatest(1, cast(ceil({threshold}D * ({a} + {b}) / {1 + threshold}D - 1e-9D) AS int))"


def starts(at: str, need: str, n: str, w: str, own: str) -> str:
    """SQL of the starts of windows of w words (own shingles) of n that hold need of the sorted positions at or more.

    need neighbours from the j-th on are in the windows that begin between the last one's position - own + 1 and the j-th's;
    starts up to the position before the j-th were told by the neighbours before.
    """
    last = f"greatest(0, {n} - {w})"
    low = f"greatest(0, get({at}, j + {need} - 1) - {own} + 1, IF(j = 0, 0, least(get({at}, j - 1), {last}) + 1))"
    high = f"least(get({at}, j), {last})"
    return f"CASE WHEN size({at}) >= {need} THEN flatten(transform(sequence(0, size({at}) - {need}), j -> IF({low} <= {high}, sequence({low}, {high}), cast(array() AS array<int>)))) ELSE cast(array() AS array<int>) END"


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.75, size: int = 5, radius: int | None = 23, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", broadcast_rows: int = 1_000_000) -> DataFrame:
    """(id, item, similarity, start_word, n_words): each document and benchmark item with a window of the item's length whose
    similarity is at least threshold; the best window, the first of equals.

    radius is the largest SimHash distance looked at; at a similarity of 0.75 the distance is 11 on average with a deviation
    of 3.  With radius None no fingerprint decides: every window is compared with each item that it holds enough shingles of,
    which is exact and costs a row for each (word, item) with a shingle in common.

    Null and wordless texts and items match nothing.  Windows of fewer than size words, so those of an item that short, are one
    shingle: such an item is found wherever its words follow each other.  Rows that share an id are one document: any of them
    may match.  A null id is dropped.  No row comes from an empty table on either side.  Only the columns named are looked
    at, whatever others are called.  What is broadcast has at most broadcast_rows rows; beyond, joins shuffle.
    """
    ws = Workspace(docs.sparkSession, "leaks")
    items = benchmark.select(F.col(item_col).alias("item"), hashes(F.col(item_text_col)).alias("h")).where("item is not null and size(h) > 0").withColumn("w", F.size("h"))
    items = items.withColumn("s", F.expr(shingles("h", "0", "w", size))).withColumn("fp", F.expr(simhash("s")))
    items = ws.save(items.select("item", "w", "s", "fp"), "items")
    n_items, n_grams, longest, short = items.select(F.count("*"), F.sum(F.size("s")), F.max("w"), F.collect_set(F.when(F.col("w") < size, F.col("w")))).first()
    fit = lambda df, rows: F.broadcast(df) if rows <= broadcast_rows else df
    by = ["w"] if radius is not None else ["w", "item"]  # what a window is told apart by before its fingerprint is looked up
    grams = fit(items.select(*by, F.explode("s").alias("gram")).distinct(), n_grams or 0)

    own = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where("id is not null")
    hashed = lambda rows: rows.select("id", hashes(F.col("text")).alias("h")).withColumn("n", F.size("h")).withColumn("row", F.xxhash64("h"))
    hits = None
    for k in [size, *sorted(short or [])]:
        runs = hashed(own).where(f"n >= {k}").select("id", "row", "n", F.posexplode(F.expr(shingles("h", "0", "n", size) if k == size else f"transform(sequence(0, n - {k}), i -> xxhash64(slice(h, i + 1, {k})))")).alias("pos", "gram"))
        part = runs.join(grams.where(f"w >= {size}" if k == size else f"w = {k}"), "gram")
        hits = part if hits is None else hits.unionByName(part)
    held = hits.groupBy("id", "row", "n", *by).agg(F.sort_array(F.collect_set("pos")).alias("at"))
    held = held.withColumn("own", F.expr(f"greatest(1, least(n, w) - {size - 1})")).withColumn("need", F.expr(least_common("own", f"greatest(1, w - {size - 1})", threshold)))
    windows = ws.save(held.select("id", "row", *by, F.explode(F.expr(starts("at", "need", "n", "w", "own"))).alias("first")), "windows")

    # a window travels with the stretch of its document that holds it, not with the whole
    texts = hashed(own.join(windows.select("id").distinct(), "id", "left_semi")).groupBy("id", "row").agg(F.first("n").alias("n"), F.first("h").alias("h"))
    stretch = f"inline(transform(sequence(0, (n - 1) DIV {CHUNK}), c -> named_struct('chunk', c, 'h', slice(h, c * {CHUNK} + 1, {CHUNK + (longest or 0)}))))"
    seen = texts.where("n > 0").select("id", "row", "n", F.expr(stretch)).join(windows.withColumn("chunk", F.expr(f"first DIV {CHUNK}")), ["id", "row", "chunk"])
    seen = seen.withColumn("words", F.expr("least(w, n - first)")).withColumn("v", F.expr(shingles("h", f"(first - chunk * {CHUNK})", "words", size)))
    seen = seen.select("id", *by, "first", "words", "v")
    if radius is None:
        found = seen.join(fit(items.select("item", "s"), n_grams or 0), "item")
    else:
        found = _within(seen.withColumn("fp", F.expr(simhash("v"))), items, radius, lambda df: fit(df, max(n_grams or 0, n_items * BLOCKS * len(near_bytes(radius)))))
    checked = found.withColumn("similarity", F.expr(similarity("v", "s"))).where(F.col("similarity") >= threshold)
    best = checked.groupBy("id", "item").agg(F.max(F.struct("similarity", (-F.col("first")).alias("back"), "words")).alias("m"))
    return best.select(F.col("id").alias(id_col), F.col("item").alias(item_col), "m.similarity", (-F.col("m.back")).alias("start_word"), F.col("m.words").alias("n_words"))


def _within(seen: DataFrame, items: DataFrame, radius: int, fit) -> DataFrame:
    """Pairs of windows and items of one length whose fingerprints differ in at most radius bits, found by the blocks.

    A window looks up each of its bytes among the items' bytes and those near them; of a pair that meets in several blocks
    the first counts, so pairs come once and nothing needs to be made distinct.
    """
    block = "cast(shiftrightunsigned(fp, 8 * b) & 255L AS int)"
    blocks = F.explode(F.sequence(F.lit(0), F.lit(BLOCKS - 1))).alias("b")
    near = F.array(*map(F.lit, near_bytes(radius)))
    index = items.select("w", F.col("fp").alias("item_fp"), "item", "s", "fp", blocks)
    index = index.select("w", "item_fp", "item", "s", "b", F.explode(F.transform(near, lambda x: F.expr(block).bitwiseXOR(x))).alias("byte"))
    probes = seen.select("*", blocks).withColumn("byte", F.expr(block))
    met = probes.join(fit(index), ["w", "b", "byte"]).withColumn("apart", F.col("fp").bitwiseXOR(F.col("item_fp")))
    before = f"exists(sequence(0, 7), k -> k < b AND bit_count(shiftrightunsigned(apart, 8 * k) & 255L) <= {radius // BLOCKS})"
    return met.where(f"bit_count(apart) <= {radius} AND NOT {before}")
