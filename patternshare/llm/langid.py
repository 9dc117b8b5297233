"""Language identification by prediction by partial matching over bytes.

Each language has a context tree of bytes up to order 3 with frozen counts.  A byte's probability comes from the longest
context that the tree holds; a byte not seen there costs an escape (distinct / (total + distinct)) and goes on to the next
shorter context, without the bytes seen in longer ones, and at last to the uniform law over the bytes left.  With frozen
counts a byte's cost depends on the three bytes before it only, so costs are tabulated once for every (context, byte) and a
text's exact code length is a sum of look-ups.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_buffers

ORDER = 3
PAD, NOVEL = 0, 1  # codes of the text's start (in contexts only) and of bytes that no training text has


class Model:
    """Languages, the codes of bytes, the node of each three-code context, and bits[language][node * codes + code]."""

    def __init__(self, samples: dict[str, list[bytes]], max_contexts: int = 16_000, table_bytes: int = 1 << 27):
        self.langs = sorted(samples)
        seen = np.unique(np.frombuffer(b"".join(x for v in samples.values() for x in v) or b"\0", np.uint8))
        self.code = np.full(256, NOVEL, np.int32)
        self.code[seen] = np.arange(2, 2 + len(seen))
        a = self.a = len(seen) + 2
        max_contexts = min(max_contexts, max(a, table_bytes // (4 * a * max(1, len(self.langs)))))  # the model is broadcast
        stats = {lang: self._count(v) for lang, v in samples.items()}
        totals = [self._totals(stats, k) for k in range(ORDER + 1)]
        nodes: list[tuple[int, np.ndarray]] = [(0, np.zeros(1, np.int64))]  # order, contexts
        left = max_contexts
        for k in range(1, ORDER + 1):
            ctx, n = totals[k]
            best = np.sort(ctx[np.argsort(-n, kind="stable")[:left]])
            left -= len(best)
            nodes.append((k, best))
        self.node = np.zeros(a**ORDER, np.int32)
        cube = self.node.reshape(a, a, a)
        at, chains = 1, [np.zeros((1, ORDER + 1), np.int64)]
        orders = [0]
        for k, ctx in nodes[1:]:
            ids = np.arange(at, at + len(ctx), dtype=np.int32)
            at += len(ctx)
            if k == 1:
                cube[:, :, ctx] = ids
            elif k == 2:
                cube[:, ctx // a, ctx % a] = ids
            else:
                cube[ctx // a**2, ctx // a % a, ctx % a] = ids
            chains.append(np.stack([ctx % a**j if j <= k else np.zeros_like(ctx) for j in range(ORDER + 1)], 1))
            orders += [k] * len(ctx)
        chain, order = np.concatenate(chains), np.array(orders)
        self.bits = [self._bits(stats[lang], chain, order) for lang in self.langs]

    def _count(self, texts: list[bytes]) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each order, (context * codes + code) and how often it occurs."""
        codes = np.concatenate([np.append(np.full(ORDER, PAD), self.code[np.frombuffer(x, np.uint8)]) for x in texts] or [np.zeros(0)]).astype(np.int64)
        body = np.flatnonzero(codes != PAD)
        out, ctx = [], np.zeros(len(body), np.int64)
        for k in range(ORDER + 1):
            if k:
                ctx = ctx + codes[body - k] * self.a ** (k - 1)
            out.append(np.unique(ctx * self.a + codes[body], return_counts=True))
        return out

    def _totals(self, stats: dict, k: int) -> tuple[np.ndarray, np.ndarray]:
        keys = np.concatenate([s[k][0] // self.a for s in stats.values()] or [np.zeros(0, np.int64)])
        n = np.concatenate([s[k][1] for s in stats.values()] or [np.zeros(0, np.int64)])
        ctx, where = np.unique(keys, return_inverse=True)
        return ctx, np.bincount(where, n, len(ctx)) if len(ctx) else n

    def _bits(self, stats: list, chain: np.ndarray, order: np.ndarray, rows: int = 4096) -> np.ndarray:
        out = np.empty((len(chain), self.a), np.float32)
        for lo in range(0, len(chain), rows):
            c, o = chain[lo : lo + rows], order[lo : lo + rows]
            p, mass, gone = np.zeros((len(c), self.a)), np.ones(len(c)), np.zeros((len(c), self.a), bool)
            for k in range(ORDER, -1, -1):
                keys, n = stats[k]
                wanted = c[:, k : k + 1] * self.a + np.arange(self.a)
                at = np.minimum(np.searchsorted(keys, wanted), max(0, len(keys) - 1))
                count = np.where(keys[at] == wanted, n[at], 0) if len(keys) else np.zeros_like(wanted)
                count = np.where(gone | (o < k)[:, None], 0, count)
                total, kinds = count.sum(1), (count > 0).sum(1)
                share = np.where(total > 0, mass / np.maximum(total + kinds, 1), 0)
                p += share[:, None] * count
                mass = np.where(total > 0, share * kinds, mass)
                gone |= count > 0
            rest = np.maximum(256 - gone.sum(1), 1)
            out[lo : lo + rows] = -np.log2(np.where(gone, p, (mass / rest)[:, None]) + 1e-300)
        return out.reshape(-1)

    def code_lengths(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Bits of each text data[starts[i]:ends[i]] (adjacent, in order) under each language."""
        out = np.zeros((len(starts), len(self.langs)))
        full = np.flatnonzero(starts < ends)
        if not len(full) or not self.langs:
            return out
        s0 = self.code[data]
        s, e = starts[full], ends[full]
        index = np.zeros(len(s0), np.int32)
        for k in range(1, ORDER + 1):
            back = np.full(len(s0), PAD, np.int32)
            back[k:] = s0[:-k] if k else s0
            for j in range(k):
                at = s + j
                back[at[at < e]] = PAD
            index += back * np.int32(self.a ** (k - 1))
        flat = self.node[index] * np.int32(self.a) + s0
        # bytes between texts (of nulls) belong to none: sum from each start to the next and leave out the rest
        cuts = np.stack([s, e], 1).reshape(-1)
        cuts = cuts[:-1] if cuts[-1] >= len(flat) else cuts
        for i, bits in enumerate(self.bits):
            out[full, i] = np.add.reduceat(bits[flat], cuts, dtype=np.float64)[::2]
        return out


def held_out_column(id_col: str = "doc_id"):
    """The remainder of crc32 of the id as text by 4 is 2; a null id is neither held out nor learned from."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame, sample_bytes: int = 400_000, max_langs: int = 256, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """Learns from a bounded sample of labelled texts: of each language about sample_bytes of UTF-8, drawn by a hash of id and
    text from the documents that aren't held out; texts over an eighth of that aren't drawn, repeated rows count once.  Of more
    than max_langs languages, those with most text are learned.  Only the sample reaches the driver."""
    own = docs.select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text"), F.col(id_col).alias("id"))
    own = own.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.octet_length("text") <= sample_bytes // 8) & (F.crc32(F.col("id").cast("string")) % 4 != 2))
    sizes = {r["lang"]: r["n"] for r in own.groupBy("lang").agg(F.sum(F.octet_length("text")).alias("n")).orderBy(F.desc("n"), "lang").limit(max_langs).collect() if r["n"]}
    if not sizes:
        return Model({})
    rate = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, sample_bytes / n))])
    drawn = (F.xxhash64("id", "text") % 1_000_003 + 1_000_003) % 1_000_003 < F.element_at(rate, F.col("lang")) * 1_000_003
    samples: dict[str, list[bytes]] = {k: [] for k in sizes}
    for r in own.where(drawn).select("lang", "text").distinct().collect():
        samples[r["lang"]].append(r["text"].encode())
    return Model({k: sorted(v) for k, v in samples.items() if v})


def detect(docs: DataFrame, model: Model, text_col: str = "text", as_col: str = "found") -> DataFrame:
    """docs with a struct column as_col(lang_pred, score, bits): the language of least code length for the whole text.

    score is the share of 2^-bits that the best language has among all; bits is the best code length per byte.  A text that
    is null, empty or without letter is und with score 0; so is everything if no language was learned.  Ties go to the first
    language by name.  Nothing but the text is looked at.  Columns of docs are kept; one that is called as_col is replaced.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(text: pa.Array) -> pa.Array:
        m = shared.value
        names = np.array([*m.langs, "und"], dtype=object)
        lang, share, per = [], [], []
        for _, data, starts, ends in text_buffers(text):
            bits = m.code_lengths(data, starts, ends)
            if not m.langs:
                bits = np.zeros((len(starts), 1))
            best = bits.argmin(1)
            least = bits.min(1)
            none = (starts >= ends) | (not m.langs)
            share.append(np.where(none, 0.0, 1 / np.exp2(np.maximum(least[:, None] - bits, -1000)).sum(1)))
            per.append(least / np.maximum(ends - starts, 1))
            lang += names[np.where(none, len(m.langs), best)].tolist()
        flat = lambda x: np.concatenate(x) if x else np.zeros(0)
        return pa.StructArray.from_arrays([pa.array(lang, pa.string()), pa.array(flat(share)), pa.array(flat(per))], names=["lang_pred", "score", "bits"])

    scored = F.arrow_udf(score, "lang_pred string, score double, bits double")
    letters = F.coalesce(F.col(text_col).cast("string").rlike(r"\p{L}"), F.lit(False))
    return docs.withColumn(as_col, scored(F.when(letters, F.col(text_col).cast("string")).otherwise(F.lit(""))))
