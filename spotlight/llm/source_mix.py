"""Mixing sources to target weights, with DataFrame functions only.

Words of each source form fixed-length blocks in a fixed document order. Every output shard draws its slots' sources
from a multinomial: the whole parts of its expected counts are kept and the remaining slots are drawn (residual
resampling), so a source's total stays near its target. A slot's number within its source gives an epoch and, through
the source's pseudorandom permutation (swap-or-not rounds) of that epoch, a block index; slots and blocks join by index.
Running sums go over about sqrt(rows) buckets per source and within buckets, so no task holds a whole source.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5.0, 2.0, 1.0)
MOST_EPOCHS = 3
BLOCK_WORDS = 64
SHARD_SLOTS = 1024
ROUNDS = 24


def targets(sizes: DataFrame, weights=WEIGHTS, most: float = MOST_EPOCHS) -> DataFrame:
    """source, source_size -> also s (index by code point, null last), weight, target.

    Targets share the total by weight; one that would exceed most times its source stops there, and the excess is
    reshared by weight. In order of size over weight the stopped sources come first, so running sums give the level.
    The window has one row per source.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("s") % len(weights)).cast("int") + 1)
    rows = sizes.withColumn("s", (F.row_number().over(order) - 1).cast("long")).withColumn("weight", weight)
    ahead = Window.orderBy(F.col("source_size") / F.col("weight"), "s").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum("source_size").over(every) - most * F.coalesce(F.sum("source_size").over(ahead), F.lit(0))
    level = left / (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(ahead), F.lit(0.0)))
    rows = rows.withColumn("level", level).withColumn("stopped", F.col("level") * F.col("weight") > most * F.col("source_size"))
    first = F.min_by(F.when(~F.col("stopped"), F.col("level")), F.when(~F.col("stopped"), F.col("source_size") / F.col("weight"))).over(every)
    target = F.when(F.col("stopped"), (most * F.col("source_size")).cast("double")).otherwise(first * F.col("weight"))
    return rows.withColumn("target", target.cast("double")).drop("level", "stopped")


def permuted(x, n, *key, rounds: int = ROUNDS):
    """Place of x in a pseudorandom permutation of 0..n-1 chosen by the key columns: swap-or-not rounds."""

    def one(at, r):
        pivot = F.pmod(F.xxhash64(F.lit("pivot"), r, *key), n)
        other = F.pmod(pivot - at, n)
        coin = F.pmod(F.xxhash64(F.lit("coin"), r, F.greatest(at, other), *key), F.lit(2)) == 1
        return F.when(coin, other).otherwise(at)

    return F.aggregate(F.sequence(F.lit(0), F.lit(rounds - 1)), x.cast("long"), one)


def row_tie():
    """A hash of a row's text and source; rows that share it and their id are alike."""
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")), F.coalesce(F.col("source").cast("string"), F.lit("\0")))


class Mix:
    """positions: doc_id, tie, twin, size, s, source_size, target, start of each row; slots: shard, s, slot, epoch, block; parts: a row for each document and block with its words and times taken."""

    def __init__(self, docs: DataFrame, seed: int = 17, block_words: int = BLOCK_WORDS, shard_slots: int = SHARD_SLOTS):
        text = F.coalesce(F.col("text").cast("string"), F.lit(""))
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.regexp_count(text, F.lit(WORD)).cast("long").alias("size"), row_tie().alias("tie"))
        rows = cut(rows)
        n_rows = rows.count()
        sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
        self.sources = cut(targets(sizes).withColumn("n_blocks", F.ceil(F.col("source_size") / block_words).cast("long")))
        buckets = max(1, math.isqrt(n_rows))
        named = self.sources.select(F.col("source").alias("own"), "s", "source_size", "target")
        rows = rows.join(named, F.col("source").eqNullSafe(F.col("own"))).drop("own")
        rows = rows.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "tie"), F.lit(buckets)))
        heads = rows.groupBy("s", "bucket").agg(F.sum("size").alias("n"))
        heads = heads.withColumn("ahead", F.sum("n").over(Window.partitionBy("s").orderBy("bucket")) - F.col("n")).drop("n")
        inside = Window.partitionBy("s", "bucket").orderBy(F.col("doc_id").asc_nulls_first(), "tie", "size")
        rows = rows.withColumn("inside", F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"))
        rows = rows.withColumn("twin", F.row_number().over(Window.partitionBy("s", "bucket", "doc_id", "tie").orderBy("inside")))
        self.positions = cut(rows.join(heads, ["s", "bucket"]).select("doc_id", "tie", "twin", "size", "s", "source_size", "target", (F.col("ahead") + F.col("inside")).alias("start")))
        self.slots = self._slots(seed, shard_slots)
        b = F.lit(block_words)
        first, last = F.floor(F.col("start") / b), F.floor((F.col("start") + F.col("size") - 1) / b)
        parts = self.positions.where("size > 0").select("*", F.explode(F.sequence(first.cast("long"), last.cast("long"))).alias("block"))
        lo = F.greatest(F.col("start"), F.col("block") * b)
        hi = F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * b)
        parts = parts.withColumn("from_word", lo - F.col("start")).withColumn("words", hi - lo)
        times = self.slots.groupBy("s", "block").agg(F.count("*").alias("times"))
        self.parts = parts.join(times, ["s", "block"]).select("doc_id", "tie", "twin", "s", "start", "block", "from_word", "words", "times")

    def _slots(self, seed: int, per_shard: int) -> DataFrame:
        due = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size") * F.col("n_blocks")).otherwise(0.0)
        sources = self.sources.withColumn("due", due)
        total = sources.agg(F.sum("due")).first()[0] or 0.0
        n_slots = round(total)
        shards = -(-n_slots // per_shard)
        if not shards:
            return sources.where("false").select(F.lit(0).cast("long").alias("shard"), "s", F.lit(0).cast("long").alias("slot"), F.lit(0).cast("long").alias("epoch"), F.lit(0).cast("long").alias("block"))
        rows = sources.where("due > 0").select("s", "n_blocks", "due", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))).alias("shard"))
        filled = F.least(F.lit(per_shard).cast("long"), F.lit(n_slots).cast("long") - F.col("shard") * per_shard)
        due_here = filled * F.col("due") / F.lit(float(total))
        rows = rows.withColumn("filled", filled).withColumn("base", F.floor(due_here).cast("long")).withColumn("part", due_here - F.floor(due_here))
        shard, run = Window.partitionBy("shard"), Window.partitionBy("shard").orderBy("s").rowsBetween(Window.unboundedPreceding, 0)
        rows = rows.withColumn("open", F.col("filled") - F.sum("base").over(shard)).withColumn("to", F.sum("part").over(run)).withColumn("all", F.sum("part").over(shard))
        draw = lambda i: (F.pmod(F.xxhash64(F.lit(seed), F.col("shard"), i), F.lit(1 << 52)).cast("double") / float(1 << 52)) * F.col("all")
        mine = lambda i: (draw(i) >= F.col("to") - F.col("part")) & (draw(i) < F.col("to"))
        extra = F.when(F.col("open") > 0, F.size(F.filter(F.sequence(F.lit(1).cast("long"), F.greatest(F.col("open"), F.lit(1).cast("long"))), mine))).otherwise(0)
        rows = rows.withColumn("n", F.col("base") + extra).withColumn("span", F.floor(F.col("shard") / 1024))
        spans = rows.groupBy("s", "span").agg(F.sum("n").alias("m"))
        spans = spans.withColumn("ahead", F.sum("m").over(Window.partitionBy("s").orderBy("span")) - F.col("m")).drop("m")
        rows = rows.withColumn("inside", F.sum("n").over(Window.partitionBy("s", "span").orderBy("shard").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n"))
        rows = rows.join(spans, ["s", "span"]).where("n > 0").withColumn("from", F.col("ahead") + F.col("inside"))
        # a set number of partitions: the permutation is far dearer than these rows' bytes tell adaptive execution
        rows = rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), "s", "shard")
        slots = rows.select("shard", "s", "n_blocks", F.explode(F.sequence(F.col("from"), F.col("from") + F.col("n") - 1)).alias("slot"))
        slots = slots.where(F.col("slot") < MOST_EPOCHS * F.col("n_blocks")).withColumn("epoch", F.floor(F.col("slot") / F.col("n_blocks")).cast("long"))
        block = permuted(F.pmod(F.col("slot"), F.col("n_blocks")), F.col("n_blocks"), F.lit(seed), F.col("s"), F.col("epoch"))
        return slots.select("shard", "s", "slot", "epoch", block.alias("block"))

    def documents(self) -> DataFrame:
        """doc_id, size, source_size, target, taken of every row."""
        taken = self.parts.groupBy("s", "start").agg(F.sum(F.col("words") * F.col("times")).alias("taken"))
        some = self.positions.where("size > 0").join(taken, ["s", "start"], "left")
        out = some.select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
        none = self.positions.where("size = 0").select("doc_id", "size", "source_size", "target", F.lit(0).cast("long").alias("taken"))
        return out.union(none)

    def texts(self, docs: DataFrame) -> DataFrame:
        """docs as mixed: for each epoch a row of each document's words that the mix takes in it, columns as they were.

        A document taken whole keeps its text; else the taken words keep the white space before them.
        """
        cols = docs.columns
        takes = self.parts.groupBy("doc_id", "tie", "twin").agg(F.sort_array(F.collect_list(F.struct("from_word", "words", "times"))).alias("takes"), F.sum("words").alias("covered"))
        own = Window.partitionBy("doc_id", "tie").orderBy(F.lit(0))
        rows = docs.withColumn("tie", row_tie()).withColumn("twin", F.row_number().over(own))
        rows = rows.withColumn("n_words", F.regexp_count(F.col("text"), F.lit(WORD)).cast("long"))
        takes = takes.select(F.col("doc_id").alias("mix_id"), F.col("tie").alias("mix_tie"), F.col("twin").alias("mix_twin"), "takes")
        rows = rows.join(takes, F.col("doc_id").eqNullSafe(F.col("mix_id")) & (F.col("tie") == F.col("mix_tie")) & (F.col("twin") == F.col("mix_twin")))
        rows = rows.withColumn("epoch", F.explode(F.array(*[F.lit(e) for e in range(MOST_EPOCHS)])))
        rows = rows.withColumn("now", F.filter("takes", lambda t: t["times"] > F.col("epoch"))).where(F.size("now") > 0)
        pieces = F.regexp_extract_all(F.col("text"), F.lit(r"[\x20\x09-\x0D]*" + WORD), F.lit(0))
        words = F.aggregate("now", F.lit(0).cast("long"), lambda n, t: n + t["words"])
        # bound by a transform of one element, so that the text is cut once and not for every block
        cut_once = F.transform(F.array(pieces), lambda p: F.array_join(F.flatten(F.transform("now", lambda t: F.slice(p, (t["from_word"] + 1).cast("int"), t["words"].cast("int")))), ""))
        some = F.ltrim(F.element_at(cut_once, 1))
        text = F.when(words == F.col("n_words"), F.col("text")).otherwise(some)
        rows = rows.withColumn("text", text)
        if "n_chars" in cols:
            rows = rows.withColumn("n_chars", F.length("text").cast("long"))
        return rows.select(*cols)


def mix(docs: DataFrame, seed: int = 17) -> Mix:
    """Mix docs (doc_id, text, source).

    Null text counts as no words, a null source is a source of its own; null and repeated ids are rows of their own;
    other columns are ignored; an empty table mixes to an empty one. A document is taken at most MOST_EPOCHS times.
    """
    return Mix(docs, seed)
