"""N-gram Jaccard join: size-banded tiles, hashed bitmap signatures, exact intersection of sorted arrays.

1. Every text becomes its sorted distinct shingle hashes (64 bits).  Equal sets form one class, kept as one vertex.
2. Min-hash band keys bring vertices that may be linked into one candidate component.  With bands of 5 minima and 60 bands a
   pair at Jaccard 0.75 shares no key with probability (1 - 0.75^5)^60 < 1e-7, and a component also joins pairs through others.
   In the exact mode all vertices are one candidate component, so that the tiles of step 3 meet every pair of sizes that fit:
   nothing is missed, at a cost that grows with the square of the vertices of a size band.
   Batches link their own vertices first, so that keys are shuffled once and frequent ones send on one row a batch.
3. A component of bounded shingle weight is one tile.  A heavier one is first contracted: vertices are compared with the least
   vertex of their buckets; what is left are pairs of vertices in different parts, compared in tiles by size band.
4. In a tile, bitmaps bound the overlap of a pair from above: each bit that only one side has stands for a shingle that the
   other lacks.  What passes is intersected exactly.  Pairs already in one class need no comparison.
No pair list is made at any time; what leaves a tile is a spanning forest of its links.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Workspace, connected_components, mix64, shingles, sorted_groups, text_buffers, word_hashes

ROWS, BANDS = 5, 60
_rng = np.random.default_rng(5)
_XOR = _rng.integers(0, 2**32, ROWS * BANDS, dtype=np.uint32)
_MUL = _rng.integers(0, 2**32, ROWS * BANDS, dtype=np.uint32) | np.uint32(1)
_SALT = _rng.integers(0, 2**64, BANDS, dtype=np.uint64)


def band_keys(s: np.ndarray) -> np.ndarray:
    """Keys of a non-empty set's bands of minima; a key states its band."""
    low = (s >> np.uint64(32)).astype(np.uint32)
    least = np.full(ROWS * BANDS, 0xFFFFFFFF, np.uint32)
    for lo in range(0, len(low), 2048):
        np.minimum(least, ((low[lo : lo + 2048, None] ^ _XOR) * _MUL).min(0), out=least)
    m = least.reshape(BANDS, ROWS).astype(np.uint64)
    h = _SALT.copy()
    for j in range(ROWS):
        h = mix64(h ^ m[:, j])
    return h.view(np.int64)


def set_of_texts(column: pa.Array, size: int) -> Iterator[np.ndarray]:
    for _, data, starts, ends in text_buffers(column):
        h, w = word_hashes(data, starts, ends)
        for i in range(len(starts)):
            yield shingles(h[w[i] : w[i + 1]], size)


def describe(docs: DataFrame, size: int) -> DataFrame:
    """(id, n, f1, f2, bands) of (id, text): set size, 128-bit fingerprint of the set and its band keys (null if empty)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                part = b.slice(lo, 1024)
                n, f1, f2, bands = [], [], [], []
                for s in set_of_texts(part.column(1), size):
                    n.append(len(s))
                    x = mix64(s ^ np.uint64(0x5851F42D4C957F2D))
                    f1.append(int(x.sum(dtype=np.uint64).view(np.int64)) if len(s) else None)
                    f2.append(int(mix64(x + np.uint64(0x14057B7EF767814F)).sum(dtype=np.uint64).view(np.int64)) if len(s) else None)
                    bands.append(band_keys(s) if len(s) else None)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(f1, pa.int64()), pa.array(f2, pa.int64()), pa.array(bands, pa.list_(pa.int64()))], names=["id", "n", "f1", "f2", "bands"])

    return docs.mapInArrow(run, "id long, n long, f1 long, f2 long, bands array<long>")


def with_sets(rows: DataFrame, size: int, columns: list[str]) -> DataFrame:
    """rows (columns..., text) with the text replaced by its set s as bytes of uint64."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                sets = [s.tobytes() for s in set_of_texts(part.column(len(columns)), size)]
                yield pa.RecordBatch.from_arrays([*part.columns[: len(columns)], pa.array(sets, pa.binary())], names=[*columns, "s"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.select(*columns).schema) + ", s binary"
    return rows.select(*columns, "text").mapInArrow(run, schema)


def needed(a: int | np.ndarray, b: int | np.ndarray, percent: int) -> int | np.ndarray:
    """The least overlap of sets of a and b elements at which 100 * overlap >= percent * union."""
    return -(-percent * (a + b) // (100 + percent))


def bitmap(s: np.ndarray, bits: int) -> np.ndarray:
    m = np.zeros(bits // 8, np.uint8)
    p = (s & np.uint64(bits - 1)).astype(np.int64)
    np.bitwise_or.at(m, p >> 3, (1 << (p & 7)).astype(np.uint8))
    return m.view(np.uint64)


def tile_links(sets: list[np.ndarray], part: list[int], percent: int) -> list[tuple[int, int]]:
    """A spanning forest of the links between sets, on top of the parts that are joined already (part[i]: any label)."""
    n = np.array([len(s) for s in sets])
    order = np.argsort(n, kind="stable")
    bits = 64
    while bits < 4 * n.max() and bits < 1 << 15:
        bits *= 2
    maps = np.stack([bitmap(sets[i], bits) for i in order])
    size = n[order]
    _, label = np.unique(np.asarray(part)[order], return_inverse=True)
    label = label.astype(np.int64)
    out = []
    for i in range(1, len(order)):
        lo = int(np.searchsorted(size[:i], -(-percent * size[i] // 100)))  # smaller sets can't reach the ratio
        while True:
            js = lo + np.flatnonzero(label[lo:i] != label[i])
            if not len(js):
                break
            lack_i = np.bitwise_count(maps[i] & ~maps[js]).sum(1, dtype=np.int64)
            lack_j = np.bitwise_count(~maps[i] & maps[js]).sum(1, dtype=np.int64)
            bound = np.minimum(size[i] - lack_i, size[js] - lack_j)
            js = js[bound >= needed(size[i], size[js], percent)]
            a = sets[order[i]]
            hit = None
            for j in js[::-1]:
                b = sets[order[j]]
                at = np.searchsorted(a, b)
                at[at == len(a)] = 0
                if int((a[at] == b).sum()) >= needed(len(a), len(b), percent):
                    hit = j
                    break
            if hit is None:
                break
            out.append((int(order[i]), int(order[hit])))
            gone, kept = label[i], label[hit]
            label[label == gone] = kept
    return out


def _tile_forests(percent: int):
    """For batches sorted by tile with (tile, id, part, s): links (a, b)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_groups(batches, "tile"):
            if t.num_rows < 2:
                continue
            ids, part = t["id"].to_pylist(), t["part"].to_pylist()
            links = tile_links([np.frombuffer(x, np.uint64) for x in t["s"].to_pylist()], part, percent)
            if links:
                yield pa.RecordBatch.from_arrays([pa.array([ids[x[k]] for x in links], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


def _pair_links(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for i, (x, y) in enumerate(zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                if len(np.intersect1d(x, y, assume_unique=True)) >= needed(len(x), len(y), percent):
                    keep.append(i)
            yield b.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    return run


def classes(docs: DataFrame, percent: int = 75, size: int = 5, tile_shingles: int = 4_000_000, tile_docs: int = 512, exact: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id) of every row of docs: its set's size and the least id reachable by links.

    Two texts link when 100 * intersection >= percent * union of their sets of distinct size-word shingles (A-Z lower-cased;
    words are runs without ASCII white space; a text with fewer words is one shingle).  Null texts and texts without words
    have an empty set, link with nothing and are their own class.  Equal rows are in one class; rows that share an id count
    as one document; a row with null id gets the class of its set, but is no class's name unless nothing else is (null then).
    An empty table gives no row.  Columns of other names aren't looked at.  exact: compare all sets whose sizes fit, without
    band keys.
    """
    ws = Workspace(docs.sparkSession, "jaccard")
    own = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    desc = ws.save(describe(own, size), "described")
    reps = desc.where("n > 0").groupBy("f1", "f2", "n").agg(F.min("id").alias("rep"), F.first("bands").alias("bands"))
    reps = ws.save(reps, "sets")
    near = ws.save(_bucket_links(reps.where("rep is not null").select("rep", "bands")), "near")
    comps = connected_components(near.selectExpr("rep a", "m b"), ws)
    named = comps if not exact else reps.where("rep is not null").selectExpr("rep id", "0L root").distinct()
    members = named.join(reps.selectExpr("rep id", "n"), "id").groupBy("root", "id").agg(F.max("n").alias("n"))
    members = ws.save(members, "members")
    weights = members.groupBy("root").agg(F.sum("n").alias("weight"), F.count("*").alias("docs"))
    weights = ws.save(weights.where(f"weight > {tile_shingles} or docs > {tile_docs}" if not exact else "true"), "heavy")
    texts = _maybe_members(own, members).join(members.selectExpr("id", "root"), "id").select("root", "id", "text")
    # rows of one id with one set are one vertex
    sets = with_sets(texts, size, ["root", "id"])
    if not weights.count():
        light, heavy = sets, None
    else:
        sets = ws.save(sets, "sets-of-members")
        light, heavy = sets.join(weights, "root", "left_anti"), sets.join(weights.select("root"), "root", "left_semi")
    partitions = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    tiles = light.selectExpr("root tile", "id", "id part", "s").repartition(partitions, "tile").sortWithinPartitions("tile")
    links = ws.save(tiles.mapInArrow(_tile_forests(percent), "a long, b long"), "links")
    if heavy is not None:
        links = links.union(_heavy_links(ws, ws.save(heavy, "heavy-sets"), near, percent, tile_docs, partitions))
    roots = connected_components(links, ws)
    named = ws.save(reps.join(roots, reps.rep == roots.id, "left").selectExpr("f1 g1", "f2 g2", "n m", "coalesce(root, rep) component"), "named")
    out = desc.join(named, (desc.f1 == named.g1) & (desc.f2 == named.g2) & (desc.n == named.m), "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component_id"))


def _bucket_links(bands: DataFrame) -> DataFrame:
    """(rep, m): links of every vertex of (rep, bands) to another vertex of its buckets, so that a bucket is connected.

    Vertices of one batch are linked to the least of them in a bucket, and only that one is sent on; across batches these are
    linked to the least of all.  So keys are shuffled once, and a bucket that holds a third of all vertices sends on one row a batch.
    """

    def batch_least(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        lists = b.column(1)
        k = lists.flatten().to_numpy(zero_copy_only=False)
        rep = np.repeat(b.column(0).to_numpy(zero_copy_only=False), lists.value_lengths().to_numpy(zero_copy_only=False))
        order = np.lexsort((rep, k))
        k, rep = k[order], rep[order]
        first = np.append(True, k[1:] != k[:-1])[: len(k)]
        return k, rep, first, rep[np.flatnonzero(first)][np.cumsum(first) - 1]

    def inside(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            _, rep, _, least = batch_least(b)
            pairs = np.unique(np.stack([rep, least])[:, rep != least], axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in pairs], names=["rep", "m"])

    def sent(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            k, rep, first, _ = batch_least(b)
            yield pa.RecordBatch.from_arrays([pa.array(k[first], pa.int64()), pa.array(rep[first], pa.int64())], names=["k", "rep"])

    across = bands.mapInArrow(sent, "k long, rep long").withColumn("m", F.min("rep").over(Window.partitionBy("k"))).where("rep <> m")
    return bands.mapInArrow(inside, "rep long, m long").union(across.select("rep", "m")).distinct()


def _maybe_members(docs: DataFrame, members: DataFrame, bits: int = 1 << 24) -> DataFrame:
    """Rows of docs whose id may be one of members: a bitmap of fixed size, at most bits / 64 broadcast rows, lets all members through.

    It spares the texts of most others the shuffle of the join that follows; with many more members than bits it spares none.
    """
    spot = F.pmod(F.xxhash64("id"), F.lit(bits))
    marked = members.select(spot.alias("h")).selectExpr("h div 64 word", "shiftleft(1L, cast(h % 64 as int)) mark")
    marked = marked.groupBy("word").agg(F.bit_or("mark").alias("marks"))
    rows = docs.withColumn("h", spot).join(F.broadcast(marked), F.expr("h div 64") == F.col("word"))
    return rows.where("bit_get(marks, cast(h % 64 as int)) = 1").select(*docs.columns)


def _heavy_links(ws: Workspace, sets: DataFrame, near: DataFrame, percent: int, tile_docs: int, partitions: int) -> DataFrame:
    """Links of components over the weight of a tile: contraction by bucket leaders, then tiles across the parts left."""
    lead = near.groupBy("rep").agg(F.min("m").alias("m"))
    pairs = lead.join(sets.selectExpr("id rep", "s x"), "rep").join(sets.selectExpr("id m", "s y"), "m").selectExpr("rep a", "m b", "x", "y")
    first = ws.save(pairs.mapInArrow(_pair_links(percent), "a long, b long"), "leader-links")
    parts = connected_components(first, ws)
    rows = sets.join(parts.selectExpr("id", "root part"), "id", "left").selectExpr("root", "id", "coalesce(part, id) part", "s")
    rows = ws.save(rows.withColumn("band", F.floor(F.log(F.length("s") / 8.0) / F.log(F.lit(100.0 / percent)))), "banded")
    big = rows.groupBy("root", "part").agg(F.count("*").alias("docs")).where(f"docs >= {tile_docs}")
    big = ws.save(big.select("root", "part", F.lit(1).alias("big")), "big-parts")
    rows = rows.join(big, ["root", "part"], "left").withColumn("own", F.when(F.col("big") == 1, F.col("part")).otherwise(F.lit(None).cast("long"))).drop("big")
    per = rows.groupBy("root", "own", "band").agg(F.ceil(F.count("*") / tile_docs).alias("tiles"))
    slots = ws.save(per.withColumn("t", F.explode(F.sequence(F.lit(0), F.col("tiles").cast("int") - 1))), "tiles")
    left, right = slots.select(*[F.col(c).alias(f"{c}1") for c in slots.columns]), slots.select(*[F.col(c).alias(f"{c}2") for c in slots.columns])
    cross = left.join(right, (F.col("root1") == F.col("root2")) & (F.abs(F.col("band1") - F.col("band2")) <= 1))
    spot = [F.struct(F.col(f"band{i}"), F.coalesce(F.col(f"own{i}"), F.lit(-1)), F.col(f"own{i}").isNull(), F.col(f"t{i}")) for i in (1, 2)]
    same_big = F.col("own1").isNotNull() & F.col("own2").isNotNull() & (F.col("own1") == F.col("own2"))
    cross = cross.where((spot[0] <= spot[1]) & ~same_big).withColumn("tile", F.xxhash64("root1", *spot))
    each = cross.select("tile", *[F.col(f"{c}1").alias(c) for c in ("root", "own", "band", "t")]).union(cross.select("tile", *[F.col(f"{c}2").alias(c) for c in ("root", "own", "band", "t")])).distinct()
    each = ws.save(each.withColumn("own", F.coalesce("own", F.lit(-1))), "tile-parts")
    counts = per.selectExpr("root", "coalesce(own, -1) own", "band", "tiles")
    rows = rows.withColumn("own", F.coalesce("own", F.lit(-1))).join(counts, ["root", "own", "band"])
    rows = rows.withColumn("t", F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int"))
    tiles = rows.join(each, ["root", "own", "band", "t"]).select("tile", "id", "part", "s").repartition(partitions, "tile").sortWithinPartitions("tile")
    return first.union(tiles.mapInArrow(_tile_forests(percent), "a long, b long"))
