"""Training-order materialisation: a keyed permutation gives every sequence a global slot, and slot ranges become shards."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, mix64
from .tokens import held, tokenizer_path

_TIKTOKEN: dict[str, object] = {}


def feistel(index: np.ndarray, n: int, seed: int, rounds: int = 6) -> np.ndarray:
    """A permutation of 0..n-1: a balanced Feistel network over the next even number of bits, walked until it is below n."""
    half = max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)
    mask, shift = np.uint64((1 << half) - 1), np.uint64(half)
    keys = [np.uint64(int.from_bytes(hashlib.blake2b(f"{seed}/{r}".encode(), digest_size=8).digest(), "little")) for r in range(rounds)]
    out = np.asarray(index, np.uint64).copy()
    todo = np.arange(len(out))
    while len(todo):
        x = out[todo]
        left, right = x >> shift, x & mask
        for k in keys:
            left, right = right, left ^ (mix64(right ^ k) & mask)
        out[todo] = x = (left << shift) | right
        todo = todo[x >= np.uint64(n)]
    return out.astype(np.int64)


def _encode(tokenizer: str, texts: list[str]) -> list[np.ndarray]:
    if not tokenizer.endswith(".tiktoken"):
        return [np.frombuffer(b, np.uint16) for b in held(tokenizer, 1 << 15, 256).encode_many(texts)]
    if tokenizer not in _TIKTOKEN:
        import base64

        from patternshare import _tokenizer_assets
        import tiktoken

        with open(tokenizer_path(tokenizer), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        if max(ranks.values()) >= 1 << 16:
            raise ValueError(f"ids of {tokenizer} don't fit two bytes")
        _TIKTOKEN[tokenizer] = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})._core_bpe
    encode = _TIKTOKEN[tokenizer].encode_ordinary
    return [np.array(encode(x.encode("utf-8", "replace").decode()), np.uint16) for x in texts]


def training_order(docs: DataFrame, tokenizer: str = "byte_bpe_50k.tiktoken", end_id: int = 50256, seq_len: int = 512, rows_per_shard: int = 1 << 15, seed: int = 7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every sequence at its slot: (slot, shard, shard_row, byte_offset, id, window, n_tokens, tokens), sorted within shards.

    A document's ids and one end_id are cut into sequences of seq_len, the last one shorter; each of them, in the order of the
    input's partitions, gets an index, and the slot is the keyed permutation of the index.  tokens holds little-endian uint16
    without padding; byte_offset is where write_shards puts the row, which pads to the fixed stride.  A null or empty text is
    one sequence of end_id alone; a null id is kept; equal rows are separate sequences; other columns aren't looked at; an
    empty table gives no row.  Ids of all sequences are written once to the shared folder, so that slots don't change when a
    lost executor's work is done again; only a count for each task reaches the driver.  Ids have two bytes, so a vocabulary of
    over 65,536 entries (or such an end_id) is refused.
    """
    _, out, total = _slotted(docs, Workspace(docs.sparkSession, "order"), tokenizer, end_id, seq_len, rows_per_shard, seed, id_col, text_col)
    return out.repartitionById(max(1, -(-total // rows_per_shard)), F.col("shard")).sortWithinPartitions("slot")


def _slotted(docs: DataFrame, ws: Workspace, tokenizer: str, end_id: int, seq_len: int, rows_per_shard: int, seed: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, int]:
    """The written table of sequences, its rows with slots (not yet sorted), and how many there are."""

    if not 0 <= end_id < 1 << 16:
        raise ValueError("end_id doesn't fit two bytes")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, n = TaskContext.get().partitionId(), 0
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                rows = b.slice(lo, 256)
                ids = _encode(tokenizer, [x or "" for x in rows.column(1).to_pylist()])
                per = np.array([len(x) // seq_len + 1 for x in ids])
                row = np.repeat(np.arange(len(ids)), per)
                window = np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)
                flat = np.concatenate([y for x in ids for y in (x, [end_id])]).astype(np.uint16)
                size = np.array([len(x) + 1 for x in ids])
                begin = np.repeat(np.cumsum(size) - size, per) + window * seq_len
                end = np.minimum(begin + seq_len, np.repeat(np.cumsum(size), per))
                offsets = pa.py_buffer(np.append(begin * 2, end[-1:] * 2).astype(np.int32).tobytes())
                tokens = pa.BinaryArray.from_buffers(pa.binary(), len(row), [None, offsets, pa.py_buffer(flat.tobytes())])
                keep = end > begin  # ids of a multiple of seq_len fill their sequences; end_id then begins another
                batch = pa.RecordBatch.from_arrays([pa.array(np.full(len(row), part, np.int32)), rows.column(0).take(pa.array(row)), pa.array(window.astype(np.int32)), pa.array((end - begin).astype(np.int32)), tokens], names=["part", "id", "window", "n_tokens", "tokens"])
                batch = batch if keep.all() else batch.filter(pa.array(keep))
                at = np.arange(n, n + batch.num_rows)
                n += batch.num_rows
                yield batch.append_column("nth", pa.array(at))

    kind = docs.schema[id_col].dataType.simpleString()
    sequences = ws.save(docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"part int, id {kind}, window int, n_tokens int, tokens binary, nth long"), "sequences")
    counts = {r["part"]: r["n"] for r in sequences.groupBy("part").agg(F.count("*").alias("n")).collect()}
    starts = np.zeros(max(counts, default=0) + 1, np.int64)
    total = 0
    for p in sorted(counts):
        starts[p] = total
        total += counts[p]

    slot = _slot_udf(starts, total, seed)
    out = sequences.withColumn("slot", slot("part", "nth"))
    out = out.withColumn("shard", (F.col("slot") / F.lit(rows_per_shard)).cast("int"))
    return sequences, out.select("slot", "shard", (F.col("slot") % rows_per_shard).cast("int").alias("shard_row"), (F.col("slot") % rows_per_shard * (2 * seq_len)).alias("byte_offset"), F.col("id").alias(id_col), "window", "n_tokens", "tokens"), total


def _slot_udf(starts: np.ndarray, total: int, seed: int):
    import pandas as pd

    def slot(part: pd.Series, nth: pd.Series) -> pd.Series:
        return pd.Series(feistel(starts[part.to_numpy()] + nth.to_numpy(), total, seed))

    slot.__annotations__ = {"part": pd.Series, "nth": pd.Series, "return": pd.Series}
    return F.pandas_udf(slot, "long")


CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written_order(docs: DataFrame, tokenizer: str = "byte_bpe_50k.tiktoken", end_id: int = 50256, seq_len: int = 512, rows_per_shard: int = 1 << 15, seed: int = 7, id_col: str = "doc_id", text_col: str = "text", waves: int = 4) -> DataFrame:
    """training_order's rows with the path of the shard file that holds each; tokens are read from that file.

    All shards are written under the shared folder before this returns, padded by end_id.  They are written in waves of
    neighbouring shards, and a wave's shuffle files go before the next begins, so that the disk holds the table of sequences,
    the files and one wave; the table goes when the last wave is written.  The files and an index without tokens stay.
    """
    spark = docs.sparkSession
    ws = Workspace(spark, "shards")
    uri = ws.path("files")
    sequences, out, total = _slotted(docs, ws, tokenizer, end_id, seq_len, rows_per_shard, seed, id_col, text_col)
    shards = max(1, -(-total // rows_per_shard))
    per = -(-shards // waves)
    columns = [c for c in out.columns if c != "tokens"]
    kinds = ", ".join(f"`{c}` {out.schema[c].dataType.simpleString()}" for c in columns)
    before, index = spark.conf.get(CLEAN, None), None
    spark.conf.set(CLEAN, "true")
    try:
        for lo in range(0, shards, per):
            n = min(per, shards - lo)
            wave = out.where((F.col("slot") >= lo * rows_per_shard) & (F.col("slot") < (lo + n) * rows_per_shard))
            wave = wave.repartitionById(n, F.col("shard") - lo).sortWithinPartitions("slot")
            part = ws.save(wave.mapInArrow(_shard_writer(uri, seq_len, end_id, True), kinds), "index")
            index = part if index is None else index.unionByName(part)
    finally:
        spark.conf.unset(CLEAN) if before is None else spark.conf.set(CLEAN, before)
    ws.drop(sequences)
    return index.mapInArrow(_shard_reader(uri, seq_len), f"{kinds}, tokens binary, path string")


def _shard_reader(uri: str, seq_len: int):
    """Adds tokens, without padding, and path to rows of the index: one seek and one read for each run of neighbouring rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            shard, row, n = (b.column(b.schema.get_field_index(c)).to_numpy() for c in ("shard", "shard_row", "n_tokens"))
            cuts = [0, *(np.flatnonzero((shard[1:] != shard[:-1]) | (row[1:] != row[:-1] + 1)) + 1).tolist(), len(row)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if lo == hi:
                    continue
                ids = read_rows(uri, int(shard[lo]), int(row[lo]), hi - lo, seq_len)
                flat = ids[np.arange(seq_len) < n[lo:hi, None]]
                offsets = np.append(0, np.cumsum(n[lo:hi].astype(np.int64) * 2)).astype(np.int32)
                tokens = pa.BinaryArray.from_buffers(pa.binary(), hi - lo, [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(flat.tobytes())])
                path = pa.array([f"{uri}/shard-{shard[lo]:06d}.bin"] * (hi - lo))
                yield b.slice(lo, hi - lo).append_column("tokens", tokens).append_column("path", path)

    return run


def write_shards(ordered: DataFrame, uri: str, seq_len: int = 512, pad_id: int = 50256) -> DataFrame:
    """Writes shard-%06d.bin under uri (any file system pyarrow opens) and returns (shard, path, n_rows, n_bytes, sha256).

    Row r of a shard is at byte r * 2 * seq_len, so a reader resumes at any slot with one seek.  A task writes under a name of
    its own and renames at the end, so a task that runs again replaces the same file with the same bytes.
    """

    return ordered.select("shard", "tokens").mapInArrow(_shard_writer(uri, seq_len, pad_id), "shard int, path string, n_rows long, n_bytes long, sha256 string")


def _shard_writer(uri: str, seq_len: int, pad_id: int, index: bool = False):
    """Writes the shards of one task's rows; with index, what comes out is the rows without tokens in place of the shards."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(uri)
        store.create_dir(root, recursive=True)
        out, now, n, sha, done = None, None, 0, None, []
        attempt = TaskContext.get().taskAttemptId()

        def close() -> None:
            out.close()
            store.move(f"{root}/.{now}-{attempt}", f"{root}/shard-{now:06d}.bin")
            done.append((now, f"{root}/shard-{now:06d}.bin", n, n * 2 * seq_len, sha.hexdigest()))

        for b in batches:
            for shard, tokens in zip(*(b.column(b.schema.get_field_index(c)).to_pylist() for c in ("shard", "tokens")), strict=True):
                if shard != now:
                    if out:
                        close()
                    out, now, n, sha = store.open_output_stream(f"{root}/.{shard}-{attempt}"), shard, 0, hashlib.sha256()
                row = tokens + np.full(seq_len - len(tokens) // 2, pad_id, np.uint16).tobytes()
                out.write(row)
                sha.update(row)
                n += 1
            if index:
                names = [c for c in b.schema.names if c != "tokens"]
                yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)) for c in names], names=names)
        if out:
            close()
        if index:
            return
        yield pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], t) for i, t in enumerate((pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.string()))], names=["shard", "path", "n_rows", "n_bytes", "sha256"])

    return run


def read_rows(uri: str, shard: int, first: int, n: int, seq_len: int = 512) -> np.ndarray:
    """n rows of a shard from row first on, by one seek and one sequential read."""
    from pyarrow import fs

    store, root = fs.FileSystem.from_uri(uri)
    with store.open_input_file(f"{root}/shard-{shard:06d}.bin") as f:
        f.seek(first * 2 * seq_len)
        return np.frombuffer(f.read(n * 2 * seq_len), np.uint16).reshape(-1, seq_len)
