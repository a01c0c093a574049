"""Cost-balanced packing of token ids into fixed sequences.

A sequence's estimated cost is linear in its tokens plus quadratic in each piece's length
(attention inside a piece). Pieces are assigned in descending length to the lowest-cost
sequence that still has room; a piece that fits nowhere is cut. Whole sequences are cut off
long documents first. Work is done in blocks of about BLOCK_TOKENS inside each input
partition, so no shuffle is needed, memory is bounded and a retried task gives the same
rows; at most one sequence per block is left partly filled.
"""

from __future__ import annotations

import numpy as np
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidied
from .tokenising import LARGE_CACHE, LARGE_SLICE, encoder, slices

SEQUENCE = 2048
BLOCK_TOKENS = 2_097_152
LINEAR, QUADRATIC = 1.0, 1.0 / 2048
END_ID = 1


def assign(lengths: list[int], size: int = SEQUENCE, linear: float = LINEAR, quadratic: float = QUADRATIC):
    """Pieces (document index, start, length, sequence, offset) of documents with these lengths.

    Sequences number ceil(total / size); empty documents get no piece. Ties go to the
    earlier document and the lower sequence.
    """
    total = sum(lengths)
    n = -(-total // size)
    out: list[tuple[int, int, int, int, int]] = []
    full, rest = 0, []
    for d, length in enumerate(lengths):
        whole = length // size
        for k in range(whole):
            out.append((d, k * size, size, full, 0))
            full += 1
        if length % size:
            rest.append((length % size, d, whole * size))
    m = n - full
    if not m:
        return out, n
    cost, room = np.zeros(m), np.full(m, size)
    rest.sort(key=lambda x: (-x[0], x[1]))
    for length, d, start in rest:
        while length:
            fits = room >= length
            if fits.any():
                s, take = int(np.where(fits, cost, np.inf).argmin()), length
            else:
                s = int(room.argmax())
                take = int(room[s])
            out.append((d, start, take, full + s, size - int(room[s])))
            cost[s] += linear * take + quadratic * take * take
            room[s] -= take
            start, length = start + take, length - take
    return out, n


def pack(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", size: int = SEQUENCE, end_id: int = END_ID, cache: int = LARGE_CACHE, slice_bytes: int = LARGE_SLICE) -> DataFrame:
    """One row per piece: doc_id, start, length, ids (bytes, little-endian 32 bits), doc_tokens, sequence_id, offset, row.

    path: a tokenizers file; cache: pieces of text that a Python worker keeps encoded; slice_bytes: text encoded at once. A null text counts as empty (its end id alone is packed), a null or repeated
    doc_id is kept as it is (row tells rows of one document apart), other columns are ignored, an empty
    table gives no rows. sequence_id is unique: partition number times 2**33 plus a count.
    """
    schema = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long, row long"

    def run(batches):
        import pyarrow as pa

        enc = encoder(path, cache)
        base = TaskContext.get().partitionId() << 33
        ids: list[tuple] = []
        held = sequences = rows = 0

        def flush():
            nonlocal sequences, rows
            pieces, n = assign([len(x[1]) // 4 for x in ids], size)
            for k in range(0, len(pieces), 1024):
                part = pieces[k : k + 1024]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([ids[d][0] for d, *_ in part], pa.int64()),
                        pa.array([s for _, s, *_ in part], pa.int64()),
                        pa.array([n for _, _, n, *_ in part], pa.int64()),
                        pa.array([ids[d][1][4 * s : 4 * (s + n)] for d, s, n, *_ in part], pa.binary()),
                        pa.array([len(ids[d][1]) // 4 for d, *_ in part], pa.int64()),
                        pa.array([base + sequences + q for *_, q, _ in part], pa.int64()),
                        pa.array([o for *_, o in part], pa.int64()),
                        pa.array([base + rows + d for d, *_ in part], pa.int64()),
                    ],
                    names=["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset", "row"],
                )
            sequences += n
            rows += len(ids)
            ids.clear()

        for batch in batches:
            for names, texts in slices(batch, slice_bytes):
                flat, ends = enc.ended(texts, end_id)
                raw, at = flat.tobytes(), (4 * ends).tolist()
                ids += zip(names.to_pylist(), [raw[i:j] for i, j in zip(at, at[1:])])
                held += len(flat)
                if held >= BLOCK_TOKENS:
                    yield from flush()
                    held = 0
        if ids:
            yield from flush()

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(tidied(run), schema)
