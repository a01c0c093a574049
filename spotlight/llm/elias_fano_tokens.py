"""Token files whose document boundaries are Elias-Fano encoded.

A shard holds a header, the documents' ids in ascending order, the low bits of the document
boundaries packed at a fixed width, their high parts as a unary bit vector, and the token ids
concatenated (16 bits each where the vocabulary allows, else 32). select(i) finds the i-th set
bit of the high part through stored counts per 512-bit superblock, so boundaries need about
2 + log2(tokens / documents) bits each and no table of 64-bit offsets. Shards are the rows of a
Parquet table in the shared folder (one binary column each), which any executor can read again.
"""

from __future__ import annotations

import struct

import numpy as np
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import scratch, tidied
from .tokenising import LARGE_CACHE, encoder, slices

MAGIC = b"EFTK"
HEAD = struct.Struct("<4sIIQQQQQ")  # magic, bytes an id, low bits, documents, tokens, bytes of the low part, the high part and the superblock counts
SHARD_TOKENS = 1_000_000
SUPER = 512
MOST_LOOKUP = 100_000


class Boundaries:
    """Non-decreasing offsets, Elias-Fano encoded, with the set bits before each superblock of the high part.

    select(i) and span(i, j) go to the superblock by those counts and decode no more than they return.
    """

    def __init__(self, low_bits: int, count: int, low: bytes, high: bytes, ranks: bytes):
        self.width, self.count, self.low, self.high = low_bits, count, low, high
        self.ranks = np.frombuffer(ranks, "<u4")

    @classmethod
    def of(cls, values: np.ndarray, universe: int) -> "Boundaries":
        n = max(1, len(values))
        width = max(0, int(universe // n).bit_length() - 1)
        values = values.astype(np.uint64)
        bits = ((values[:, None] >> np.arange(width, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8) if width else np.zeros((len(values), 0), np.uint8)
        low = np.packbits(bits.ravel(), bitorder="little").tobytes()
        at = (values >> np.uint64(width)).astype(np.int64) + np.arange(len(values))
        unary = np.zeros(int(at[-1]) + 1 if len(at) else 0, np.uint8)
        unary[at] = 1
        high = np.packbits(unary, bitorder="little")
        ones = np.bitwise_count(high).astype(np.int64)
        ahead = np.cumsum(np.add.reduceat(ones, np.arange(0, len(ones), SUPER // 8)))[:-1] if len(ones) else np.zeros(0, np.int64)
        return cls(width, len(values), low, high.tobytes(), np.r_[0, ahead].astype("<u4").tobytes())

    def span(self, i: int, j: int) -> np.ndarray:
        """Offsets i to j, the end excluded."""
        if i >= j:
            return np.zeros(0, np.int64)
        first, last = (int(np.searchsorted(self.ranks, x, side="right")) - 1 for x in (i, j - 1))
        part = np.frombuffer(self.high, np.uint8)[first * SUPER // 8 : (last + 1) * SUPER // 8]
        set_bits = np.flatnonzero(np.unpackbits(part, bitorder="little")) + first * SUPER
        ahead = int(self.ranks[first])
        high = (set_bits[i - ahead : j - ahead] - np.arange(i, j)).astype(np.int64) << self.width
        if not self.width:
            return high
        a, b = i * self.width, j * self.width
        bits = np.unpackbits(np.frombuffer(self.low, np.uint8)[a // 8 : -(-b // 8)], bitorder="little")[a % 8 :][: b - a]
        return high | (bits.reshape(j - i, self.width).astype(np.int64) << np.arange(self.width)).sum(1)

    def select(self, i: int) -> int:
        """The i-th offset."""
        return int(self.span(i, i + 1)[0])


def to_shard(names: list, ids: list[bytes], narrow: bool) -> bytes:
    """One shard of documents given in order; ids as little-endian 32-bit bytes each."""
    ends = np.cumsum([0, *[len(x) // 4 for x in ids]])
    bounds = Boundaries.of(ends, int(ends[-1]))
    flat = np.frombuffer(b"".join(ids), "<u4")
    known = np.array([x is not None for x in names], np.uint8)
    keys = np.array([0 if x is None else x for x in names], "<i8")
    ranks = bounds.ranks.tobytes()
    head = HEAD.pack(MAGIC, 2 if narrow else 4, bounds.width, len(names), int(ends[-1]), len(bounds.low), len(bounds.high), len(ranks))
    return b"".join([head, known.tobytes(), keys.tobytes(), bounds.low, bounds.high, ranks, flat.astype("<u2" if narrow else "<u4").tobytes()])


class Shard:
    """A shard's bytes with views of its parts: names, bounds (n + 1 offsets) and ids, which stay packed until asked for."""

    def __init__(self, raw: bytes):
        magic, wide, width, n, tokens, *sizes = HEAD.unpack_from(raw)
        if magic != MAGIC:
            raise ValueError("not a token shard")
        at = HEAD.size
        self.known = np.frombuffer(raw, np.uint8, n, at).astype(bool)
        self.keys = np.frombuffer(raw, "<i8", n, at + n)
        at += 9 * n
        parts = []
        for size in sizes:
            parts.append(raw[at : at + size])
            at += size
        self.bounds = Boundaries(width, n + 1, *parts)
        self.packed = np.frombuffer(raw, "<u2" if wide == 2 else "<u4", tokens, at)

    def __len__(self) -> int:
        return len(self.keys)

    def ids(self, start: int, end: int) -> np.ndarray:
        return self.packed[start:end].astype("<u4")

    def document(self, i: int) -> np.ndarray:
        """Ids of the i-th document, by two selects."""
        return self.ids(self.bounds.select(i), self.bounds.select(i + 1))

    def find(self, name: int) -> list[int]:
        """Places of the documents of this id; ids are sorted after those that are null."""
        first = int(np.count_nonzero(~self.known))
        lo, hi = (first + int(np.searchsorted(self.keys[first:], name, side=s)) for s in ("left", "right"))
        return list(range(lo, hi))


def write(docs: DataFrame, path: str, out: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 1) -> None:
    """Write shards of at most about SHARD_TOKENS ids in ascending document order to the table at out.

    Null ids come first; rows that repeat an id follow one another, ordered by a hash of their text; a null text
    counts as empty. A document longer than a shard makes a shard of its own. No rows: an empty table.
    """

    def run(batches):
        import pyarrow as pa

        enc, part, seq, before = encoder(path, LARGE_CACHE), TaskContext.get().partitionId(), 0, 0
        narrow = len(enc.edge) <= 65536
        names, ids, held = [], [], 0

        def flush():
            nonlocal seq, before
            known = [x for x in names if x is not None]
            row = pa.RecordBatch.from_arrays(
                [*[pa.array([x], pa.int64()) for x in (part, seq, len(names), held, before, min(known, default=None), max(known, default=None))], pa.array([to_shard(names, ids, narrow)], pa.binary())],
                names=["part", "seq", "n_docs", "n_tokens", "inside", "low", "high", "shard"],
            )
            seq += 1
            before += held
            names.clear()
            ids.clear()
            return row

        for batch in batches:
            for keys, texts in slices(batch):
                flat, ends = enc.ended(texts, end_id)
                raw, at = flat.tobytes(), (4 * ends).tolist()
                for k, i, j in zip(keys.to_pylist(), at, at[1:]):
                    names.append(k)
                    ids.append(raw[i:j])
                    held += (j - i) // 4
                    if held >= SHARD_TOKENS:
                        yield flush()
                        held = 0
        if names:
            yield flush()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    order = rows.withColumn("tie", F.xxhash64("text")).repartitionByRange(F.col("doc_id").asc_nulls_first(), "tie").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "tie")
    order.select("doc_id", "text").mapInArrow(tidied(run), "part long, seq long, n_docs long, n_tokens long, inside long, low long, high long, shard binary").write.mode("overwrite").parquet(out)


def read(spark, out: str) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids (bytes, little-endian 32 bits) of every document in the shards."""
    shards = spark.read.parquet(out)
    parts = shards.groupBy("part").agg(F.sum("n_tokens").alias("n")).withColumn("ahead", F.sum("n").over(Window.orderBy("part")) - F.col("n"))

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for part, before, raw in zip(*[batch.column(k).to_pylist() for k in range(3)]):
                shard = Shard(raw)
                for k in range(0, len(shard), 4096):
                    m = min(k + 4096, len(shard))
                    at = shard.bounds.span(k, m + 1)
                    flat, ends = shard.ids(at[0], at[-1]).tobytes(), (4 * (at - at[0])).tolist()
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(np.full(m - k, part)),
                            pa.array(shard.keys[k:m], pa.int64(), mask=~shard.known[k:m]),
                            pa.array(before + at[:-1]),
                            pa.array(np.diff(at)),
                            pa.array([flat[i:j] for i, j in zip(ends, ends[1:])], pa.binary()),
                        ],
                        names=["part", "doc_id", "inside", "n_tokens", "ids"],
                    )

    docs = shards.select("part", "inside", "shard").mapInArrow(tidied(run), "part long, doc_id long, inside long, n_tokens long, ids binary")
    # one row for each task that wrote, a number that the session's shuffle partitions bound
    return docs.join(F.broadcast(parts.select("part", "ahead")), "part").select("doc_id", (F.col("ahead") + F.col("inside")).alias("start"), "n_tokens", "ids")


def lookup(spark, out: str, names: DataFrame) -> DataFrame:
    """doc_id and ids of the documents whose ids the first column of names has, each by selects in its shard.

    Shards tell their least and greatest id, so only those that may hold a wanted id are opened. names is broadcast and
    must be small (at most MOST_LOOKUP rows; more are an error: read the table and join).
    """
    wanted = names.select(F.col(names.columns[0]).cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    if len(some := wanted.limit(MOST_LOOKUP + 1).collect()) > MOST_LOOKUP:
        raise ValueError(f"more than {MOST_LOOKUP} ids: use read and a join")
    ids = np.sort(np.array([r[0] for r in some], np.int64))

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for low, high, raw in zip(*[batch.column(k) for k in range(3)]):
                near = ids[np.searchsorted(ids, low.as_py()) : np.searchsorted(ids, high.as_py(), side="right")] if low.is_valid else ids[:0]
                if len(near):
                    shard = Shard(raw.as_py())
                    found = [(int(x), shard.document(k).tobytes()) for x in near for k in shard.find(x)]
                    yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([x for _, x in found], pa.binary())], names=["doc_id", "ids"])

    return spark.read.parquet(out).select("low", "high", "shard").mapInArrow(tidied(run), "doc_id long, ids binary")


def through_files(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write the shards to a fresh table in the shared folder and read them back."""
    out = scratch(docs.sparkSession, "token-shards")
    write(docs, path, out, id_col, text_col)
    return read(docs.sparkSession, out)
