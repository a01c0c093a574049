"""Positions that minimise the expected cost of a workload, by dynamic programming."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import shared
from ..functions import aggs
from . import costmodel
from .scores import MOST_BROADCAST

MOST_TASKS, MOST_COARSE = 256, 2_000_000  # parts of the candidates; sums of parts by candidate that reach the driver
QUERY = ["query_id", "k", "prob"]


def counted(ranks: DataFrame, params="calls") -> DataFrame:
    """(query_id, k, prob, rank, n, c): regions of each query by rank, and their cost; a query has no more rows than ranks, nor than regions. All that the program needs of a workload."""
    return ranks.groupBy(*QUERY, "rank").agg(F.count("*").alias("n"), F.sum(costmodel.region_cost(params)).alias("c"))


def candidates_of(ranks: DataFrame) -> list[int]:
    """candidates of a workload's ranks as they are."""
    return candidates(counted(ranks))


def candidates(counts: DataFrame) -> list[int]:
    """Positions among which an optimal vector lies, whatever the number of objects: just behind a query's k-th rank, or at it.

    A position settles the queries whose k-th rank is before it. Moved down to just behind the last such rank it settles
    the same ones and leaves no more regions, so others than these settle nothing better; they can only serve the next
    position by being adjacent to it, which the k-th rank itself does. At most two for each query of the workload.
    """
    upto = F.sum("n").over(Window.partitionBy(*QUERY).orderBy("rank"))
    rows = counts.withColumn("upto", upto).where("upto >= k").groupBy(*QUERY).agg(F.min("rank").alias("kth")).select("kth").distinct().collect()
    return sorted({p for r in rows for p in (r["kth"], r["kth"] + 1)})


class Gains:
    """What the program needs of a workload: per query its probability, k, full cost, cost and count by candidate position."""

    def __init__(self, candidates, prob, k, full, count, before, right_at):
        self.candidates, self.prob, self.k, self.full = list(candidates), prob, k, full
        self.count, self.before, self.right_at = count, before, right_at

    @classmethod
    def of(cls, ranks: DataFrame, candidates: list[int], params="calls") -> "Gains":
        """Of a workload's ranks as they are."""
        return cls.of_counts(counted(ranks, params), candidates)

    @classmethod
    def of_counts(cls, counts: DataFrame, candidates: list[int]) -> "Gains":
        """Grouped in Spark: at most queries times candidates numbers reach the driver."""
        cand = np.array(candidates)
        ladder = F.array(*[F.lit(int(c)).cast("long") for c in candidates]) if candidates else F.array().cast("array<bigint>")
        slotted = counts.withColumn("slot", aggs.below(ladder, F.col("rank"), len(candidates)))
        hit = F.coalesce(F.try_element_at(ladder, F.col("slot") + 1) == F.col("rank"), F.lit(False))
        rows = slotted.groupBy("query_id", "k", "prob", "slot", hit.alias("hit")).agg(F.sum("n").alias("n"), F.sum("c").alias("c")).collect()
        ids = sorted({(r["query_id"], r["k"], r["prob"]) for r in rows})
        place = {q: i for i, q in enumerate(ids)}
        count, spent, right = (np.zeros((len(ids), len(cand) + 1)) for _ in range(3))
        for r in rows:
            q = place[r["query_id"], r["k"], r["prob"]]
            # slot s: candidates below the rank; the region is ranked before candidates s.. (s+1.. when it hits candidate s)
            at = r["slot"] + bool(r["hit"])
            count[q, at] += r["n"]
            spent[q, at] += r["c"]
            if r["hit"]:
                right[q, r["slot"]] += r["c"]
        full = spent.sum(1)
        return cls(candidates, np.array([q[2] for q in ids]), np.array([q[1] for q in ids]), full, count.cumsum(1)[:, :-1], spent.cumsum(1)[:, :-1], right[:, :-1])

    def matrix(self, mode: str) -> np.ndarray:
        """gain[l, i]: saving of adding candidate i after last position l (l = 0: none yet), for queries not settled before."""
        m, cand = len(self.candidates), np.array(self.candidates)
        settled = (self.count >= self.k[:, None]).astype(float)
        here = self.prob[:, None] * settled
        save = here * (self.full[:, None] - self.before)
        exact = save - here * self.right_at if mode == "exact" else save
        open_ = np.vstack([np.ones((1, len(self.full))), 1 - settled.T])  # not settled by the last position
        out = open_ @ exact
        follows = np.r_[0, cand][:, None] == cand[None, :] - 1
        out = np.where(follows, open_ @ save, out)
        out[np.tril(np.ones((m + 1, m), bool), -1)] = -np.inf  # positions rise
        return out

    def cost(self, chosen: list[int], mode: str = "exact") -> float:
        """Expected cost of candidate indexes, rising."""
        spent, open_ = self.full.copy(), np.ones(len(self.full), bool)
        last = 0
        for i in chosen:
            hit = open_ & (self.count[:, i] >= self.k)
            extra = self.right_at[:, i] if mode == "exact" and last < self.candidates[i] - 1 else 0.0
            spent = np.where(hit, self.before[:, i] + extra, spent)
            open_ &= ~hit
            last = self.candidates[i]
        return float((self.prob * spent).sum())


def program(gains: Gains, m: int, mode: str = "exact") -> tuple[list[int], float]:
    """Positions, at most m, of least expected cost; the cost is by the model."""
    if not gains.candidates or m < 1:
        return [], gains.cost([], mode)
    g = gains.matrix(mode)
    size = len(gains.candidates)
    best, back = g[0].copy(), []
    top = (max(0.0, best.max()), 0, int(best.argmax()))
    for j in range(1, m):
        table = best[:, None] + g[1:, :]
        table[np.tril_indices(size)] = -np.inf
        back.append(table.argmax(0))
        best = table.max(0)
        if best.max() > top[0] + 1e-12:
            top = (best.max(), j, int(best.argmax()))
    if top[0] <= 0:
        return [], gains.cost([], mode)
    j, i = top[1], top[2]
    chosen = [i]
    while j:
        i = int(back[j - 1][i])
        chosen.append(i)
        j -= 1
    chosen = chosen[::-1]
    return [gains.candidates[i] for i in chosen], gains.cost(chosen, mode)


def spread_program(ranks: DataFrame, kths: DataFrame, m: int, mode: str = "exact") -> tuple[list[int], float]:
    """As program, for workloads of any number of queries: no matrix by query is made, and none by two candidates reaches the driver.

    ranks: (query_id, prob, rank, c), c what a region costs; kths: (query_id, kth) as of costmodel.kth_ranks. A query is settled by the first candidate behind its k-th
    rank, so all queries with the same k-th rank are one, and what is left of their regions at a candidate is a running sum over candidates. A task
    takes some candidates, one by one, against all last positions before each; the driver gets a few numbers for each candidate.
    """
    found = sorted(r["kth"] for r in kths.where("kth is not null").select("kth").distinct().collect())
    cand = np.unique([p for r in found for p in (r, r + 1)]).astype(np.int64)
    size = len(cand)
    total = float(ranks.agg(F.sum(F.col("prob") * F.col("c"))).first()[0] or 0.0)
    if not size or m < 1:
        return [], total
    chunks = max(1, min(size, MOST_TASKS, MOST_COARSE // size))
    width = -(-size // chunks)

    def slots(batches):
        import pyarrow as pa

        def flush():
            kth, rank, w = (np.concatenate(x) for x in zip(*held))
            own, at = cand.searchsorted(kth, side="right"), cand.searchsorted(rank, side="right")
            hit = (at > 0) & (cand[at - 1] == rank)
            out = []
            for a, i, x in ((own, at, w), (own[hit], at[hit] - 1, w[hit])):
                keys, place = np.unique(a * (size + 1) + i, return_inverse=True)
                out.append((keys, np.bincount(place, x, minlength=len(keys))))
            keys, sums = np.concatenate([k for k, _ in out]), [np.r_[x, np.zeros(len(out[1 - j][0]))] if not j else np.r_[np.zeros(len(out[0][0])), x] for j, (_, x) in enumerate(out)]
            a, i = np.divmod(keys, size + 1)
            return pa.RecordBatch.from_arrays([pa.array(x) for x in (np.minimum(i // width, chunks - 1), a, i, *sums)], names=["chunk", "a", "i", "w", "r"])

        held, rows = [], 0
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(3)])
            rows += batch.num_rows
            if rows >= 1 << 20:
                yield flush()
                held, rows = [], 0
        if rows:
            yield flush()

    small = kths.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST
    known = kths.where("kth is not null").select("query_id", F.col("kth").cast("long").alias("kth"))
    met = ranks.join(F.broadcast(known) if small else known, "query_id").select("kth", F.col("rank").cast("long").alias("rank"), (F.col("prob") * F.col("c")).alias("w"))
    sums = met.mapInArrow(slots, "chunk long, a long, i long, w double, r double").groupBy("chunk", "a", "i").agg(F.sum("w").alias("w"), F.sum("r").alias("r"))
    sums = shared.written(sums, "gains")
    coarse = sums.groupBy("chunk", "a").agg(F.sum("w").alias("w")).toArrow()
    before = np.zeros((chunks + 1, size))
    before[coarse["chunk"].to_numpy() + 1, coarse["a"].to_numpy()] = coarse["w"].to_numpy()
    before = before.cumsum(0)
    full = before[-1]

    def layer(prev):
        def run(key, table):
            import pyarrow as pa

            g = key[0].as_py()
            order = np.argsort(i_ := table["i"].to_numpy(), kind="stable")
            at, own, w, r = (x[order] for x in (i_, *(table[c].to_numpy() for c in ("a", "w", "r"))))
            lo, hi = g * width, min(size, (g + 1) * width)
            ends, left = at.searchsorted(np.arange(lo, hi + 1)), full - before[g]
            best, back = np.full(hi - lo, -np.inf), np.full(hi - lo, -1)
            for k, i in enumerate(range(lo, hi)):
                some = slice(ends[k], ends[k + 1])
                np.subtract.at(left, own[some], w[some])
                saved = left[: i + 1].copy()
                if mode == "exact":
                    np.subtract.at(saved, own[some][mine := own[some] <= i], r[some][mine])
                upto = saved.cumsum()
                if prev is None:
                    best[k] = left[: i + 1].sum() if cand[i] == 1 else upto[i]
                elif i:
                    value = prev[:i] + (upto[i] - upto[:i])
                    if cand[i - 1] == cand[i] - 1:
                        value[i - 1] = prev[i - 1] + left[i]
                    back[k] = int(value.argmax())
                    best[k] = value[back[k]]
            return pa.table([pa.array(np.arange(lo, hi)), pa.array(best), pa.array(back)], names=["i", "best", "back"])

        # a chunk without sums has its candidates all the same
        every = sums.unionByName(sums.sparkSession.createDataFrame([(g, 0, g * width, 0.0, 0.0) for g in range(-(-size // width))], sums.schema))
        got = every.groupBy("chunk").applyInArrow(run, "i long, best double, back long").toArrow()
        order = np.argsort(got["i"].to_numpy())
        return got["best"].to_numpy()[order], got["back"].to_numpy()[order]

    best, _ = layer(None)
    top, backs = (max(0.0, best.max()), 0, int(best.argmax())), []
    for j in range(1, m):
        best, back = layer(best)
        backs.append(back)
        if best.max() > top[0] + 1e-12:
            top = (best.max(), j, int(best.argmax()))
    if top[0] <= 0:
        return [], total
    chosen = [top[2]]
    for back in reversed(backs[: top[1]]):
        chosen.append(int(back[chosen[-1]]))
    return [int(cand[i]) for i in reversed(chosen)], total - float(top[0])


def brute_force(gains: Gains, m: int, mode: str = "exact") -> tuple[list[int], float]:
    """The same by trying every vector; for tests."""
    best = ([], gains.cost([], mode))
    for size in range(1, m + 1):
        for c in combinations(range(len(gains.candidates)), size):
            if (x := gains.cost(list(c), mode)) < best[1] - 1e-12:
                best = ([gains.candidates[i] for i in c], x)
    return best


def optimal_positions(ranks: DataFrame, m: int, n: int, params="calls", mode: str = "exact", step: int | None = None, fill: bool = True) -> tuple[list[int], float]:
    """(positions, expected cost). step: consider every step-th position only (else all, by candidates_of). fill: unused positions continue the last one geometrically, so that m is honoured for larger k."""
    counts = shared.written(counted(ranks, params), "ranks")
    gains = Gains.of_counts(counts, list(range(2, n + 1, step)) if step else candidates(counts))
    positions, cost = program(gains, m, mode)
    return filled(positions, m, n) if fill else positions, cost


def filled(positions: list[int], m: int, n: int) -> list[int]:
    """Positions with those that an optimal vector left unused, continuing the last one geometrically up to n, so that m is honoured for larger k."""
    out = sorted(positions)
    if len(out) < min(m, n):
        spare = [p for p in (int(round(x)) for x in np.geomspace(max(out[-1] if out else 1, 1), n, m + 2)) if p not in out]
        for p in dict.fromkeys(spare):
            if len(out) < m:
                out = sorted({*out, p})
    return out


def refine(ranks: DataFrame, positions: list[int], weight: str, n: int, rounds: int = 1, tries=(-2, -1, 1, 2)) -> list[int]:
    """Coordinate search around positions for a weighted workload, whose pruning the program does not model; heuristic.

    Each trial's cost simulates weighted pruning over the workload's ranks in one aggregate.
    """
    best = (weighted_cost(ranks, positions, weight), list(positions))
    for _ in range(rounds):
        for i in range(len(positions)):
            for d in tries:
                trial = sorted({*best[1][:i], max(1, min(n, best[1][i] + d)), *best[1][i + 1 :]})
                if len(trial) == len(best[1]) and (c := weighted_cost(ranks, trial, weight)) < best[0]:
                    best = (c, trial)
    return best[1]


def weighted_cost(ranks: DataFrame, positions: list[int], weight: str) -> float:
    """Expected number of survivors under weighted bounds from the ranks themselves."""
    from .query import weighted

    at = F.array(*[F.lit(p).cast("long") for p in positions])
    usable = F.filter(at, lambda p: p <= F.col("n_objects"))
    below = F.filter(usable, lambda p: p < F.col("rank"))
    best = F.coalesce(F.array_max(below), F.lit(0)) + 1
    over = F.array_min(F.filter(usable, lambda p: p >= F.col("rank")))
    worst = F.least(F.coalesce(F.when(over == F.col("rank"), over).otherwise(over - 1), F.col("n_objects")), F.col("n_objects"))
    rows = ranks.select("query_id", "k", "prob", "n_objects", "n_tuples", best.alias("b"), worst.alias("w"))
    rows = rows.withColumn("wb", weighted(F.col("b"), weight)).withColumn("ww", weighted(F.col("w"), weight))
    kth = rows.withColumn("rn", F.row_number().over(Window.partitionBy("query_id").orderBy("ww"))).where("rn = k").select("query_id", F.col("ww").alias("limit"))
    left = rows.join(kth, "query_id", "left").where("limit is null or wb <= limit")
    return float(left.groupBy("query_id", "prob").count().agg(F.sum(F.col("prob") * F.col("count"))).first()[0] or 0.0)
