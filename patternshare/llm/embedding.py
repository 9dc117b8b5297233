"""Near-duplicate vectors: randomised-rotation binary codes whose inner-product estimates decide what is computed exactly.

Vectors of a label are unit vectors minus the label's centre, scaled to length one and rotated at random; the signs are the
code, D / 8 bytes.  With x the scaled residual and c the code as a vector of entries +-1/sqrt(D), <c, y> / <c, x> is an
unbiased estimate of <x, y> over rotations, and its error is about sqrt((1 - <c, x>^2) / <c, x>^2 / (D - 1)) times a standard
normal.  Codes are made once and stored with the norm of the residual, <c, x> (the correction factor) and what the centre
adds.  The side of a pair that asks, y, is stored in a byte for each dimension with the length of its rounding error, which
bounds what rounding does to the estimate.  So a pair's cosine gets an estimate and a bound from D + D / 8 bytes.

Equal vectors of a label are one class.  Classes are dealt to tiles of bounded size by hash, and every pair of a label's
tiles is one unit of work, so a label of a third of all rows is many equal units.  Codes alone travel to the units; a unit
tells which of its vectors are in a pair whose bound reaches the threshold.  Only these are fetched and computed in double
precision.  A unit returns link counts and a spanning forest, never a list of its pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, connected_components, smallest_roots, sorted_groups

#: Standard deviations of the estimate's error that bounds allow by default; a pair beyond them is missed once in about 10^8.
SIGMAS = 5.6
CODED = "code binary, asks binary, low float, step float, slack float, norm double, factor double, centred double, csq double"


def rotation(dim: int, seed: int = 11) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def unit_rows(v: np.ndarray) -> np.ndarray:
    """Rows at length one; scaled by a power of two first, so that no finite vector over- or underflows."""
    v = scaled(v)
    return v / np.linalg.norm(v, axis=1)[:, None]


def scaled(v: np.ndarray) -> np.ndarray:
    return np.ldexp(v, -np.frexp(np.abs(v).max(1, initial=0))[1][:, None])


def codes(unit: np.ndarray, centre: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of unit vectors: rotated residuals of length one, their signs, norms of residuals, correction factors <c, x> and <unit, centre>."""
    res = unit - centre
    norm = np.linalg.norm(res, axis=1)
    x = (res / np.maximum(norm, 1e-300)[:, None]) @ turn
    return x, x >= 0, norm, np.abs(x).sum(1) / math.sqrt(x.shape[1]), (unit * centre).sum(1)


def rounded(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """x in bytes: value low + step * byte, and a bound on the length of what rounding lost."""
    low = x.min(1).astype(np.float32)
    step = np.maximum((x.max(1) - low) / 255, 1e-12).astype(np.float32)
    byte = np.clip(np.rint((x - low[:, None]) / step[:, None]), 0, 255).astype(np.uint8)
    lost = np.linalg.norm(x - (low[:, None] + step[:, None] * byte), axis=1)
    return byte, low, step, (lost * 1.001 + 1e-6).astype(np.float32)


def cosine_bounds(asks: np.ndarray, slack: np.ndarray, a: tuple, sign: np.ndarray, b: tuple, csq: float, sigmas: float | None = SIGMAS) -> tuple[np.ndarray, np.ndarray]:
    """Estimates of all cosines between vectors that ask (rounded residuals, a: norms and centre products) and vectors told by
    code (entries +-1, b: norms, factors and centre products), and the half widths of their intervals; without sigmas, infinite."""
    norm, factor, centred = b
    d = sign.shape[1]
    factor = np.maximum(factor, 1e-9).astype(np.float32)
    estimate = (asks @ sign.T) / (math.sqrt(d) * factor)
    scale = (a[0][:, None] * norm).astype(np.float32)
    middle = scale * estimate + (a[1][:, None] + centred - csq).astype(np.float32)
    if sigmas is None:
        return middle, np.full_like(middle, np.inf)
    wide = sigmas * np.sqrt(np.maximum(1 - factor**2, 0) / factor**2 / max(d - 1, 1)) + slack[:, None] / factor
    return middle, scale * wide + 1e-5


class Side:
    """A tile's codes, as pairs look at them."""

    def __init__(self, t: pa.Table, dim: int):
        col = lambda c: t[c].to_numpy()
        self.n, self.norm, self.factor, self.centred, self.csq = t.num_rows, col("norm"), col("factor"), col("centred"), float(t["csq"][0].as_py())
        self.t, self.dim = t, dim

    def asking(self) -> tuple[np.ndarray, np.ndarray]:
        byte = np.frombuffer(b"".join(self.t["asks"].to_pylist()), np.uint8).reshape(self.n, self.dim).astype(np.float32)
        return self.t["low"].to_numpy()[:, None] + self.t["step"].to_numpy()[:, None] * byte, self.t["slack"].to_numpy()

    def signs(self) -> np.ndarray:
        bits = np.frombuffer(b"".join(self.t["code"].to_pylist()), np.uint8).reshape(self.n, -1)
        return np.unpackbits(bits, axis=1, count=self.dim).astype(np.float32) * 2 - 1


def candidates(left: Side, right: Side, same: bool, cosine: float, sigmas: float | None, block: int = 512) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows (i, j) whose bound reaches the threshold, in blocks; of one tile with itself, i < j only."""
    (asks, slack), sign = left.asking(), right.signs()
    for lo in range(0, left.n, block):
        cut = slice(lo, lo + block)
        estimate, wide = cosine_bounds(asks[cut], slack[cut], (left.norm[cut], left.centred[cut]), sign, (right.norm, right.factor, right.centred), left.csq, sigmas)
        i, j = np.nonzero(estimate + wide >= cosine)
        i += lo
        yield (i[i < j], j[i < j]) if same else (i, j)


def sides(t: pa.Table, dim: int) -> tuple[np.ndarray, np.ndarray, Side, Side, bool] | None:
    side = t["side"].to_numpy()
    left, right = np.flatnonzero(side != 2), np.flatnonzero(side != 1)
    if not len(left) or not len(right):
        return None
    same = bool((side == 0).all())
    return left, right, Side(t.take(pa.array(left)), dim), Side(t.take(pa.array(right)), dim), same


def _involved(cosine: float, dim: int, sigmas: float | None):
    """For batches sorted by tile: (tile, vert) of each vector that is in a candidate pair there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_groups(batches, "tile"):
            got = sides(t, dim)
            if got is None:
                continue
            left, right, a, b, same = got
            hit = np.zeros(t.num_rows, bool)
            for i, j in candidates(a, b, same, cosine, sigmas):
                hit[left[i]] = hit[right[j]] = True
            if hit.any():
                yield pa.RecordBatch.from_arrays([c.combine_chunks() for c in t.select(["tile", "vert"]).filter(pa.array(hit)).columns], names=["tile", "vert"])

    return run


def exact_cosines(va: np.ndarray, vb: np.ndarray) -> np.ndarray:
    return np.einsum("ij,ij->i", va, vb) / (np.sqrt(np.einsum("ij,ij->i", va, va)) * np.sqrt(np.einsum("ij,ij->i", vb, vb)))


def _links(cosine: float, dim: int, sigmas: float | None):
    """For batches sorted by tile, with vectors: (a, b, n), b of a forest edge, n links of a."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_groups(batches, "tile"):
            got = sides(t, dim)
            if got is None:
                continue
            left, right, a, b, same = got
            vert, copies = t["vert"].to_numpy(), t["copies"].to_numpy()
            v = scaled(np.frombuffer(b"".join(t["v"].to_pylist()), np.float64).reshape(len(vert), -1))
            links, root = np.zeros(len(vert), np.int64), np.arange(len(vert))
            for i, j in candidates(a, b, same, cosine, sigmas):
                for at in range(0, len(i), 1 << 18):
                    x, y = left[i[at : at + (1 << 18)]], right[j[at : at + (1 << 18)]]
                    hit = exact_cosines(v[x], v[y]) >= cosine
                    x, y = x[hit], y[hit]
                    np.add.at(links, x, copies[y])
                    np.add.at(links, y, copies[x])
                    apart = root[x] != root[y]
                    if apart.any():
                        root = smallest_roots(root[x[apart]], root[y[apart]], len(vert))[root]
            linked = np.flatnonzero(links)
            if len(linked):
                yield pa.RecordBatch.from_arrays([pa.array(vert[linked]), pa.array(vert[root[linked]]), pa.array(links[linked])], names=["a", "b", "n"])

    return run


def _sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of unit vectors by (label, dim), as far as a task's memory of 32 MB goes, from (label, dim, v)."""
    held: dict[tuple[str, int], np.ndarray] = {}
    size = 0

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([k[0] for k in held], pa.string()), pa.array([k[1] for k in held], pa.int32()), pa.array(list(held.values()), pa.list_(pa.float64()))], names=["label", "dim", "s"])

    for b in batches:
        for label, dim, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
            u = unit_rows(np.asarray(v.values, np.float64)[None])[0]
            if (label, dim) in held:
                held[label, dim] += u
            else:
                held[label, dim] = u
                size += 8 * dim
                if size > 1 << 25:
                    yield out()
                    held, size = {}, 0
    if held:
        yield out()


def _codes(dim: int):
    """(vert, label, copies, t, centre, v) to stored codes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turn = rotation(dim)
        for b in batches:
            for lo in range(0, b.num_rows, 4096):
                part = b.slice(lo, 4096)
                flat = lambda c: part.column(c).flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)
                centre, unit = flat(4), unit_rows(flat(5))
                x, sign, norm, factor, centred = codes(unit, centre, turn)
                byte, low, step, slack = rounded(x)
                binary = lambda m: pa.array([r.tobytes() for r in m], pa.binary())
                cols = [binary(np.packbits(sign, axis=1)), binary(byte), pa.array(low), pa.array(step), pa.array(slack), pa.array(norm), pa.array(factor), pa.array(centred), pa.array((centre**2).sum(1))]
                yield pa.RecordBatch.from_arrays([*part.columns[:4], *cols], names=["vert", "label", "copies", "t", *(c.split()[0] for c in CODED.split(", "))])

    return run


def near_duplicates(vectors: DataFrame, cosine: float = 0.93, tile_rows: int = 4096, sigmas: float | None = SIGMAS, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """(id, n_links, component_id, kept) of every row: other vectors of the label at cosine or more, the least id reachable.

    Vectors are compared in double precision and only inside one non-null label.  A vector that is null, empty, zero or holds
    null, infinite or not-a-number components, or a null label, links with nothing and is its own component.  Vectors of
    different dimension aren't compared.  Equal rows link with each other; rows that share an id are one vertex, so their
    components are one.  A null id links and counts for others but names no component unless there is no other (null, and
    kept is then true).  An empty table gives no row.  Other columns aren't looked at.  sigmas None is the exact mode: codes
    leave nothing out.
    """
    spark = vectors.sparkSession
    ws = Workspace(spark, "vectors")
    own = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    fine = F.col("label").isNotNull() & (F.size("v") > 0) & ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("v", lambda x: x != 0)
    own = own.withColumn("k", F.when(F.coalesce(fine, F.lit(False)), F.sha2(F.concat_ws(":", F.col("label"), F.to_json(F.transform("v", lambda x: x + 0.0))), 256)))
    own = ws.save(own, "vectors")
    reps = own.where("k is not null").groupBy("k").agg(F.min("id").alias("rep"), F.count("*").alias("copies"), F.first("label").alias("label"), F.first("v").alias("v"))
    reps = ws.save(reps.withColumn("dim", F.size("v")).withColumn("vert", F.coalesce("rep", F.xxhash64("k"))), "classes")
    sums = reps.select("label", "dim", "v").mapInArrow(_sums, "label string, dim int, s array<double>")
    sums = sums.select("label", "dim", F.posexplode("s").alias("i", "x")).groupBy("label", "dim", "i").agg(F.sum("x").alias("x"))
    sums = sums.groupBy("label", "dim").agg(F.sort_array(F.collect_list(F.struct("i", "x"))).alias("s"))
    groups = reps.groupBy("label", "dim").agg(F.count("*").alias("n")).where("n > 1").join(sums, ["label", "dim"])
    groups = ws.save(groups.select("label", "dim", F.ceil(F.col("n") / tile_rows).cast("int").alias("tiles"), F.transform("s", lambda e: e["x"] / F.col("n")).alias("centre")), "groups")
    units = groups.select("label", "dim", "tiles", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("t"))
    units = units.select("label", "dim", "t", F.explode(F.sequence("t", F.col("tiles") - 1)).alias("u"))
    name = F.xxhash64("label", "dim", "t", "u")
    parts = units.select("label", "dim", "t", name.alias("tile"), F.when(F.col("t") == F.col("u"), 0).otherwise(1).alias("side"))
    parts = ws.save(parts.union(units.where("t < u").select("label", "dim", F.col("u"), name.alias("tile"), F.lit(2))), "tile-parts")
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-parts.count() // 64))

    out = None
    for dim in [r["dim"] for r in groups.select("dim").distinct().collect()]:
        placed = reps.where(F.col("dim") == dim).join(groups.where(F.col("dim") == dim).drop("dim"), "label")
        placed = placed.select("vert", "label", "copies", F.pmod(F.xxhash64("vert", F.lit(3)), F.col("tiles")).cast("int").alias("t"), "centre", "v")
        coded = ws.save(placed.mapInArrow(_codes(dim), f"vert long, label string, copies long, t int, {CODED}"), f"codes-{dim}")
        rows = coded.join(parts.where(F.col("dim") == dim).drop("dim"), ["label", "t"])
        # the side that asks sends no code, the other nothing but codes
        rows = rows.select("tile", "side", "vert", "copies", F.expr("IF(side = 1, null, code)").alias("code"), F.expr("IF(side = 2, null, asks)").alias("asks"), "low", "step", "slack", "norm", "factor", "centred", "csq")
        sort = lambda df: df.repartition(n, "tile").sortWithinPartitions("tile")
        found = ws.save(sort(rows).mapInArrow(_involved(cosine, dim, sigmas), "tile long, vert long"), f"involved-{dim}")
        packed = reps.where(F.col("dim") == dim).select("vert", "v").join(found.select("vert").distinct(), "vert", "left_semi").mapInArrow(_pack, "vert long, v binary")
        part = sort(rows.join(found, ["tile", "vert"]).join(packed, "vert")).mapInArrow(_links(cosine, dim, sigmas), "a long, b long, n long")
        out = part if out is None else out.union(part)
    if out is None:
        out = spark.createDataFrame([], "a long, b long, n long")
    links = ws.save(out, "links")
    roots = connected_components(links.where("a <> b").select("a", "b"), ws)
    counts = links.groupBy("a").agg(F.sum("n").alias("n"))
    named = reps.join(counts, reps.vert == counts.a, "left").join(roots, reps.vert == roots.id, "left")
    named = named.select(F.col("k").alias("key"), (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("links"), F.coalesce("root", "vert").alias("root"))
    # a class without id may be its component's least vertex: name components by the least id they hold
    names = named.join(reps.selectExpr("k key", "rep"), "key").groupBy("root").agg(F.min("rep").alias("component"))
    named = ws.save(named.join(names, "root").select("key", "links", "component"), "named")
    done = own.join(named, own.k == named.key, "left")
    component = F.coalesce("component", "id")
    return done.select(F.col("id").alias(id_col), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        v = b.column(1)
        flat = v.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
        d = len(flat) // max(1, b.num_rows)
        offsets = pa.py_buffer((np.arange(b.num_rows + 1) * d * 8).astype(np.int32).tobytes())
        yield pa.RecordBatch.from_arrays([b.column(0), pa.BinaryArray.from_buffers(pa.binary(), b.num_rows, [None, offsets, pa.py_buffer(flat.tobytes())])], names=["vert", "v"])
