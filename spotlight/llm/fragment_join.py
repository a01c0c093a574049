"""Exact n-gram Jaccard join by vertical partitioning.

The global n-gram order is that of a 64-bit hash. A document's sorted set is cut into fragments of that order.

1. Share in common: every batch ships each of its n-grams once to the n-gram's range; a range tells which n-grams occur
   in other batches too. A document of which fewer than the threshold's share occur elsewhere can link with nothing.
2. Equal sets form classes, kept once. Of a linked pair at most d n-grams differ, so of more than d fragments one
   is equal in both (PartEnum's pigeonhole over size classes); documents that share a fragment form families. A document
   with too many empty fragments adds the plain prefix of its order as keys, so nothing is missed.
3. In large families the members that link with one of few pivots are connected by that and not compared with one another.
   Families are cut into blocks by size class; for every other pair of blocks and every fragment a task counts partial overlaps
   as one sparse matrix product, and partial counts are summed per pair. Only links' spanning edges leave a task.

No step makes a row per pair. What grows with the square of a group are the block pairs of those of a family's members that no
pivot connects.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, cut, give_back, kept_while_used, local_roots, release, tidied

FRAGMENTS = 4
BLOCK = 128
PIVOTS = 2  # rounds of pivots in large families
SALTS = 16
RANGE_GRAMS = 1_000_000
CACHE_WORDS = 100_000
NO_ID = -(2**63)
_words: dict[bytes, int] = {}


def drop_words() -> None:
    global _words  # a new table, as a call at work may hold the old one
    _words = {}


def gram_hashes(raws: list[bytes], n: int) -> tuple[np.ndarray, np.ndarray]:
    """(document index, hash) of each document's distinct n-grams, sorted by both. Words: A-Z lowered, ASCII white space parts them."""
    import xxhash

    kept_while_used(drop_words)
    known = _words
    if len(known) > CACHE_WORDS:
        known.clear()
    split = [r.lower().split() for r in raws]
    want = set()
    for w in split:
        want.update(w)
    for w in want:
        if w not in known:
            known[w] = xxhash.xxh3_64_intdigest(w)
    counts = np.array([len(w) for w in split], np.int64)
    flat = np.fromiter((known[w] for words in split for w in words), np.uint64, int(counts.sum()))
    own = np.repeat(np.arange(len(raws)), counts)
    left = np.repeat(np.cumsum(counts), counts) - np.arange(len(flat))  # words from here to the document's end
    begin = np.repeat(np.r_[0, np.cumsum(counts)[:-1]], counts) == np.arange(len(flat)) if len(flat) else np.zeros(0, bool)
    take = left >= n
    mix = np.zeros(len(flat), np.uint64)
    short = begin & (left < n)
    with np.errstate(over="ignore"):
        for k in range(n):
            part = np.zeros(len(flat), np.uint64)
            part[: len(flat) - k] = flat[k:]
            inside = left > k
            step = (mix ^ (mix >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + part * np.uint64(0x9E3779B97F4A7C15) + np.uint64(k + 1)
            mix = np.where(inside, step, mix)
        mix = (mix ^ (mix >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
        mix ^= mix >> np.uint64(30)
        mix[short] ^= np.uint64(0x5851F42D4C957F2D)
    keep = take | short
    own, mix = own[keep], mix[keep]
    order = np.lexsort((mix, own))
    own, mix = own[order], mix[order]
    if len(own):
        new = np.r_[True, (own[1:] != own[:-1]) | (mix[1:] != mix[:-1])]
        own, mix = own[new], mix[new]
    return own, mix


def least_shared(n: np.ndarray, percent: int) -> np.ndarray:
    """Fewest common n-grams of a linked pair in which one set has n."""
    return -(-percent * n // 100)


def differing(total: int, percent: int) -> int:
    """Most n-grams that differ in a linked pair whose sizes sum to total."""
    return total * (100 - percent) // (100 + percent)


def size_classes(most: int, percent: int) -> np.ndarray:
    """First sizes of classes such that linked sizes are in the same or in adjacent classes."""
    out = [1]
    while out[-1] <= most:
        out.append(out[-1] * 100 // percent + 1)
    return np.array(out)


def sums_by_document(own: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(n, np.uint64)
    if len(own):
        at = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
        out[own[at]] = np.add.reduceat(values, at)
    return out


def prints(own: np.ndarray, grams: np.ndarray, n: int) -> np.ndarray:
    """A 64-bit print of each document's set."""
    return (sums_by_document(own, mixed(grams, 1), n) ^ mixed(sums_by_document(own, mixed(grams, 2), n), 3)).view(np.int64)


def row_prints(docs: np.ndarray, fps: np.ndarray) -> np.ndarray:
    """A 64-bit print of each document id and set."""
    return mixed(mixed(docs.view(np.uint64), 5) ^ fps.view(np.uint64), 6)


def mixed(x: np.ndarray, salt: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ np.uint64(salt)) * np.uint64(0xD6E8FEB86659FD93)
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xC4CEB9FE1A85EC53)
        return x ^ (x >> np.uint64(29))


def text_slices(column, most: int = 3_000_000, rows: int = 4096):
    """(first row, byte texts) of parts of a binary column, each of bounded size."""
    part, size, first = [], 0, 0
    for k, cell in enumerate(column):
        raw = cell.as_py() or b""
        if part and (size + len(raw) > most or len(part) >= rows):
            yield first, part
            part, size, first = [], 0, k
        part.append(raw)
        size += len(raw)
    if part:
        yield first, part


def slice_print(rids: np.ndarray) -> int:
    """A 64-bit number that stands for a slice of rows, from their prints in order."""
    with np.errstate(over="ignore"):
        return int(mixed(mixed(rids + np.arange(len(rids), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15), 8).sum(keepdims=True), 9).view(np.int64)[0])


def narrow(x: np.ndarray) -> bytes:
    """Counts as bytes, in the narrowest unsigned type that holds them all."""
    return x.astype("<u1" if x.max(initial=0) < 1 << 8 else "<u2" if x.max() < 1 << 16 else "<u4").tobytes()


def sent_grams(rows: DataFrame, n: int, ranges: int) -> DataFrame:
    """What shared_share sends: the n-grams of each slice of rows by range, and the slice's rows themselves to a bucket, as -1 - bucket."""

    def ship(batches):
        import pyarrow as pa

        names = ["range", "slice", "parts", "doc_ids", "fps", "sizes", "shared", "grams", "flags", "owner"]
        for batch in batches:
            ids = batch.column(0).to_pylist()
            for first, raws in text_slices(batch.column(1)):
                m = len(raws)
                own, grams = gram_hashes(raws, n)
                sizes = np.bincount(own, minlength=m)
                fps = prints(own, grams, m)
                docs = np.array([NO_ID if x is None else x for x in ids[first : first + m]], np.int64)
                name = slice_print(row_prints(docs, fps))
                order = np.argsort(grams, kind="stable")
                g, o = grams[order], own[order]
                start = np.flatnonzero(np.r_[True, g[1:] != g[:-1]]) if len(g) else np.zeros(0, np.int64)
                many = np.diff(np.r_[start, len(g)])
                shared = np.bincount(o[np.repeat(many > 1, many)], minlength=m)
                g, flag, o = g[start], (many > 1).astype(np.uint8), o[start]
                part = ((g >> np.uint64(32)) * np.uint64(ranges) >> np.uint64(32)).astype(np.int64)
                ends = np.r_[0, np.cumsum(np.bincount(part, minlength=ranges))]
                full = np.flatnonzero(np.diff(ends))
                out = [[x] for x in (-1 - name % ranges, name, len(full), docs.tobytes(), fps.tobytes(), sizes.astype("<i8").tobytes(), shared.astype("<i8").tobytes(), None, None, None)]
                for r in full:
                    a, b = ends[r], ends[r + 1]
                    for col, v in zip(out, (int(r), name, None, None, None, None, None, (g[a:b] & np.uint64(0xFFFFFFFF)).astype("<u4").tobytes(), np.packbits(flag[a:b]).tobytes(), o[a:b].astype("<u2").tobytes())):
                        col.append(v)
                yield pa.RecordBatch.from_arrays([*[pa.array(x, pa.int64()) for x in out[:3]], *[pa.array(x, pa.binary()) for x in out[3:]]], names=names)
    return rows.mapInArrow(tidied(ship), "range long, slice long, parts long, doc_ids binary, fps binary, sizes binary, shared binary, grams binary, flags binary, owner binary")


def shared_share(rows: DataFrame, n: int, ranges: int) -> DataFrame:
    """doc_id, fp, size, shared, copies by document and set: shared is an upper bound on its n-grams that occur in other rows.

    A slice of rows ships 32 bits of each distinct n-gram to the n-gram's range (a range holds few enough for chance matches
    to be rare; one only raises the bound), with the number within the slice of the row that holds it. A range answers each
    slice with counts by these numbers, which meet the slice's rows by its print. So what is sent for an n-gram or a count
    does not depend on how many ranges there are.
    """

    whole = "bucket long, slice long, parts long, doc_ids binary, fps binary, sizes binary, shared binary, rows binary, counts binary"

    def judge(key, table):
        import pyarrow as pa

        names = [x.split()[0] for x in whole.split(", ")]
        none = pa.nulls(table.num_rows, pa.binary())
        if key[0].as_py() < 0:
            return pa.table([pa.array([-1 - key[0].as_py()] * table.num_rows, pa.int64()), *[table[x] for x in names[1:3]], *[table[x].cast(pa.binary()) for x in names[3:7]], none, none], names=names)
        grams, flags, owner, ends = [], [], [], [0]
        for k in range(table.num_rows):
            grams.append(np.frombuffer(table["grams"][k].as_py(), "<u4"))
            flags.append(np.unpackbits(np.frombuffer(table["flags"][k].as_py(), np.uint8), count=len(grams[-1])).astype(bool))
            owner.append(np.frombuffer(table["owner"][k].as_py(), "<u2").astype(np.int32) + np.int32(ends[-1]))
            ends.append(int(owner[-1].max()) + 1)
        g, f, own = map(np.concatenate, (grams, flags, owner))
        del grams, flags, owner
        order = np.argsort(g, kind="stable")
        g = g[order]
        start = np.flatnonzero(np.r_[True, g[1:] != g[:-1]])
        many = np.diff(np.r_[start, len(g)])
        common = np.empty(len(g), bool)
        common[order] = np.repeat((many > 1) | np.logical_or.reduceat(f[order], start), many)
        count = np.bincount(own[common & ~f], minlength=ends[-1])
        some = [np.flatnonzero(count[a:b]) for a, b in zip(ends, ends[1:])]
        slices = table["slice"].to_pylist()
        give_back(1.0)
        told = pa.array([x.astype("<u2").tobytes() for x in some], pa.binary()), pa.array([narrow(count[a + x]) for a, x in zip(ends, some)], pa.binary())
        return pa.table([pa.array([x % ranges for x in slices], pa.int64()), pa.array(slices, pa.int64()), pa.nulls(len(slices), pa.int64()), none, none, none, none, *told], names=names)

    def total(key, table):
        import pyarrow as pa

        sums, due = {}, {}
        own = [k for k in range(table.num_rows) if table["doc_ids"][k].is_valid]
        slices, parts = table["slice"].to_pylist(), table["parts"].to_pylist()
        held = {c: [np.frombuffer(table[c][k].as_py(), "<i8") for k in own] for c in ("doc_ids", "fps", "sizes", "shared")}
        for k, mine in zip(own, held["doc_ids"]):
            sums[slices[k]] = np.zeros(len(mine), np.int64)
            due[slices[k]] = due.get(slices[k], 0) + parts[k]
        for k in range(table.num_rows):
            if parts[k] is None:
                at, raw = np.frombuffer(table["rows"][k].as_py(), "<u2"), table["counts"][k].as_py()
                due[slices[k]] = due.get(slices[k], 0) - 1
                if due[slices[k]] >= 0 and len(at):
                    sums[slices[k]][at] += np.frombuffer(raw, f"<u{len(raw) // len(at)}")
        if any(due.values()):
            raise RuntimeError("rows came in another order when a task was repeated")
        shared = [s + sums[slices[k]] for k, s in zip(own, held["shared"])]
        docs, fps, sizes, shared = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (held["doc_ids"], held["fps"], held["sizes"], shared))
        return pa.table([pa.array(docs, pa.int64(), mask=docs == NO_ID), pa.array(fps), pa.array(sizes), pa.array(shared)], names=["doc_id", "fp", "size", "shared"])

    sent = sent_grams(rows, n, ranges)
    told = sent.groupBy("range").applyInArrow(judge, whole)
    each = told.groupBy("bucket").applyInArrow(total, "doc_id long, fp long, size long, shared long")
    return each.groupBy("doc_id", "fp", "size").agg(F.sum("shared").alias("shared"), F.count("*").alias("copies"))


def fragment_keys(sets: DataFrame, percent: int) -> DataFrame:
    """(key, node) of each set: its fragments' contents for its own and the next size class."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            nodes = batch.column(0).to_pylist()
            for node, raw in zip(nodes, batch.column(1)):
                grams = np.frombuffer(raw.as_py(), "<u8")
                n = len(grams)
                first = size_classes(n, percent)
                c = int(np.searchsorted(first, n, side="right")) - 1
                keys = []
                for k in (c, c + 1):
                    d = differing(2 * (int(first[k]) * 100 // percent), percent)
                    pieces = d + d // 10 + 2
                    frag = (mixed(grams, 7) >> np.uint64(33)) % np.uint64(pieces)
                    order = np.argsort(frag, kind="stable")
                    f = frag[order]
                    at = np.flatnonzero(np.r_[True, f[1:] != f[:-1]])
                    with np.errstate(over="ignore"):
                        keys.append(mixed(np.add.reduceat(mixed(grams[order], 11), at) + f[at] * np.uint64(0x9E3779B97F4A7C15) + np.uint64(k), 13))
                    if len(at) <= d:  # too few fragments hold anything for the pigeonhole: the plain prefix as well
                        keys.append(mixed(grams[: n - int(least_shared(np.int64(n), percent)) + 1], 17 + k))
                flat = np.concatenate(keys).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(flat), pa.array(np.full(len(flat), node, np.int64))], names=["key", "node"])

    return sets.select("node", "grams").mapInArrow(tidied(run), "key long, node long")


def links_of_blocks(rows: DataFrame, percent: int) -> DataFrame:
    """Spanning edges (a, b) of the links among block pairs; rows: pair, side, node, mark, fragment, n, grams."""

    def partial(key, table):
        import pyarrow as pa

        sides, nodes, sizes, marks = (np.array(table[c]) for c in ("side", "node", "n", "mark"))
        order = np.lexsort((marks, sides))
        grams = [np.frombuffer(table["grams"][int(k)].as_py(), "<u8") for k in order]
        own = np.repeat(np.arange(len(order)), [len(g) for g in grams])
        _, at = np.unique(np.concatenate(grams) if grams else np.zeros(0, np.uint64), return_inverse=True)
        both = sides.min() != sides.max()
        _, one, two = key[0].as_py().split(":")
        if not both and one != two:  # nobody fell into the other block
            return pa.table({k: pa.array([], t) for k, t in (("pair", pa.string()), ("whole", pa.bool_()), ("cut", pa.int64()), ("nodes", pa.binary()), ("sizes", pa.binary()), ("counts", pa.binary()))})
        cutoff = int((sides[order] == sides[order][0]).sum())
        left = np.zeros((len(order), len(order)), np.float32) if not both else np.zeros((cutoff, len(order) - cutoff), np.float32)
        for lo in range(0, int(at.max(initial=-1)) + 1, 4096):
            some = (at >= lo) & (at < lo + 4096)
            dense = np.zeros((len(order), 4096), np.float32)
            dense[own[some], at[some] - lo] = 1
            left += dense @ dense.T if not both else dense[:cutoff] @ dense[cutoff:].T
        return pa.table({"pair": pa.array([key[0].as_py()]), "whole": pa.array([not both]), "cut": pa.array([cutoff], pa.int64()), "nodes": pa.array([nodes[order].astype("<i8").tobytes()]), "sizes": pa.array([sizes[order].astype("<i8").tobytes()]), "counts": pa.array([left.astype("<u4").tobytes()])})

    def settle(key, table):
        import pyarrow as pa

        nodes = np.frombuffer(table["nodes"][0].as_py(), "<i8")
        sizes = np.frombuffer(table["sizes"][0].as_py(), "<i8")
        counts = sum(np.frombuffer(table["counts"][k].as_py(), "<u4").astype(np.int64) for k in range(table.num_rows))
        m = len(nodes)
        if table["whole"][0].as_py():
            a, b = np.divmod(np.arange(m * m), m)
        else:
            w = table["cut"][0].as_py()
            a, b = np.divmod(np.arange(len(counts)), m - w)
            b = b + w
        good = 100 * counts >= percent * (sizes[a] + sizes[b] - counts)
        good &= a != b
        root = local_roots(m, a[good], b[good])
        some = np.flatnonzero(root != np.arange(m))
        return pa.table({"a": pa.array(nodes[some], pa.int64()), "b": pa.array(nodes[root[some]], pa.int64())})

    counted = rows.groupBy("pair", "fragment").applyInArrow(partial, "pair string, whole boolean, cut long, nodes binary, sizes binary, counts binary")
    return counted.groupBy("pair").applyInArrow(settle, "a long, b long")


def with_labels(members: DataFrame, percent: int, rounds: int = PIVOTS) -> tuple[DataFrame, DataFrame]:
    """members (family, family_size, node, mark, n, grams, class) with label, and links (a, b).

    In families of more than BLOCK members each round takes the smallest member that has no label yet as pivot. Members that
    link with it get the round's label: they are connected, so they need not be compared with one another, and a large
    group of copies costs comparisons with its pivot and with what is outside. Others have label 0. Pivots are copied
    SALTS times, so no task gets a whole family.
    """
    spark = members.sparkSession
    cols = ["family", "node", "mark", "n", "class", "grams"]
    links = spark.createDataFrame([], "a long, b long")
    out = members.where(F.col("family_size") <= BLOCK).select(*cols, F.lit(0).alias("label"))
    left = members.where(F.col("family_size") > BLOCK).select(*cols)
    if left.isEmpty():
        return out, links

    def linked(batches):
        import pyarrow as pa

        for batch in batches:
            hit = []
            for size, raw, pivot_size, pivot_raw in zip(*[batch.column(k) for k in (3, 5, 7, 8)]):
                a, b = np.frombuffer(raw.as_py(), "<u8"), np.frombuffer(pivot_raw.as_py(), "<u8")
                at = np.searchsorted(b, a)
                common = int(np.count_nonzero(b[np.minimum(at, len(b) - 1)] == a))
                hit.append(100 * common >= percent * (size.as_py() + pivot_size.as_py() - common))
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(7)], pa.array(hit, pa.bool_())], names=[*cols, "pivot", "hit"])

    for label in range(1, rounds + 1):
        least = left.groupBy("family").agg(F.min(F.struct("node", "mark")).alias("least")).select("family", "least.*")
        pivots = left.join(least, ["family", "node", "mark"]).select("family", F.col("node").alias("pivot"), F.col("n").alias("pivot_n"), F.col("grams").alias("pivot_grams"))
        pivots = pivots.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = left.withColumn("salt", F.pmod("mark", F.lit(SALTS)).cast("int")).join(pivots, ["family", "salt"])
        found = cut(met.select(*cols, "pivot", "pivot_n", "pivot_grams").mapInArrow(tidied(linked), "family long, node long, mark long, n long, class int, grams binary, pivot long, hit boolean"))
        release(spark)
        out = out.union(found.where("hit").select(*cols, F.lit(label).alias("label")))
        links = links.union(found.where("hit and node <> pivot").select(F.col("node").alias("a"), F.col("pivot").alias("b")))
        left = found.where("not hit").select(*cols)
    return out.union(left.select(*cols, F.lit(0).alias("label"))), links


def join(docs: DataFrame, n: int = 4, percent: int = 85, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id (under its own name), n_shingles, component_id of every row.

    Two documents link when 100 * common >= percent * union of their distinct n-gram sets; a text of fewer words is one
    n-gram; a text without words (or null) links with nothing. Rows that share an id are one document, whose links are
    pooled; rows with a null id get a null component. Repeated rows are returned as often as they occur, other columns
    ignored; an empty table gives no rows.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text"))
    size = rows.agg(F.sum(F.length("text").cast("long"))).first()[0] or 0
    ranges = max(1, -(-(size // 6) // RANGE_GRAMS))
    known = cut(shared_share(rows, n, max(ranges, int(spark.conf.get("spark.sql.shuffle.partitions", "8")) // 4)))
    release(spark)
    alive = known.where(f"doc_id is not null and size > 0 and 100 * shared >= {percent} * size")
    classes = cut(alive.groupBy("fp", "size").agg(F.min("doc_id").alias("node")))

    def sets(batches):
        import pyarrow as pa

        for batch in batches:
            ids, fps = batch.column(0).to_pylist(), np.array(batch.column(1))
            for first, raws in text_slices(batch.column(2)):
                m = len(raws)
                own, grams = gram_hashes(raws, n)
                got = prints(own, grams, m)
                ends = np.r_[0, np.cumsum(np.bincount(own, minlength=m))]
                some = [k for k in range(m) if got[k] == fps[first + k]]
                yield pa.RecordBatch.from_arrays([pa.array([ids[first + k] for k in some], pa.int64()), pa.array([int(ends[k + 1] - ends[k]) for k in some], pa.int64()), pa.array([grams[ends[k] : ends[k + 1]].astype("<u8").tobytes() for k in some], pa.binary())], names=["node", "n", "grams"])

    # distinct nodes with their sets; two classes of one repeated id are told apart by their prints
    wanted = classes.select(F.col("node").alias("doc_id"), "fp")
    texts = rows.join(wanted, "doc_id").select("doc_id", "fp", "text").mapInArrow(tidied(sets), "node long, n long, grams binary")
    table = cut(texts.withColumn("own", F.xxhash64("node", "grams")).dropDuplicates(["own"]).drop("own"))
    release(spark)
    keys = fragment_keys(table, percent)
    least = keys.groupBy("key").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high").select("key", "low")
    family_links = keys.join(least, "key").where("node <> low").select(F.col("node").alias("a"), F.col("low").alias("b")).distinct()
    family = components(family_links)
    first = F.array(*[F.lit(int(x)) for x in size_classes(1 << 26, percent)])
    family = family.withColumnRenamed("component", "family")
    family = family.join(family.groupBy("family").agg(F.count("*").alias("family_size")), "family")
    members = table.join(family, "node")
    members = members.withColumn("class", F.size(F.filter(first, lambda x: x <= F.col("n"))))
    members = cut(members.withColumn("mark", F.xxhash64("node", "grams")))
    members, pivots = with_labels(members, percent)
    # by family its groups of one size class and label, which are few; members of one label are connected already
    groups = members.groupBy("family", "class", "label").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("blocks"))
    groups = groups.groupBy("family").agg(F.collect_list(F.struct("class", "label", "blocks")).alias("groups"))
    placed = members.join(groups, "family")
    mine = F.element_at(F.filter("groups", lambda g: (g["class"] == F.col("class")) & (g["label"] == F.col("label"))), 1)["blocks"]
    name = lambda *parts: F.concat_ws(".", *[p.cast("string") for p in parts])
    placed = placed.withColumn("own", name(F.col("class"), F.col("label"), F.pmod("mark", mine)))
    near = F.filter("groups", lambda g: (F.abs(g["class"] - F.col("class")) <= 1) & ((g["label"] != F.col("label")) | (g["label"] == 0)))
    blocks = F.flatten(F.transform(near, lambda g: F.transform(F.sequence(F.lit(0).cast("long"), g["blocks"] - 1), lambda j: name(g["class"], g["label"], j))))
    pairs = F.transform(blocks, lambda other: F.struct(F.concat_ws(":", F.col("family").cast("string"), F.least("own", other), F.greatest("own", other)).alias("pair"), F.when(F.col("own") <= other, 0).otherwise(1).alias("side")))
    spread = placed.select("node", "mark", "n", "grams", F.explode(pairs).alias("at")).select("at.pair", "at.side", "node", "mark", "n", "grams")

    def cut_up(batches):
        import pyarrow as pa

        for batch in batches:
            out = [[] for _ in range(7)]
            for pair, side, node, mark, size, raw in zip(*[batch.column(k).to_pylist() for k in range(6)]):
                grams = np.frombuffer(raw, "<u8")
                ends = np.r_[np.searchsorted(grams, np.array([(k << 64) // FRAGMENTS for k in range(FRAGMENTS)], np.uint64)), len(grams)]
                for k in range(FRAGMENTS):
                    for col, v in zip(out, (pair, side, node, mark, k, size, raw[8 * int(ends[k]) : 8 * int(ends[k + 1])])):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, (pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()))], names=["pair", "side", "node", "mark", "fragment", "n", "grams"])

    pieces = spread.mapInArrow(tidied(cut_up), "pair string, side int, node long, mark long, fragment int, n long, grams binary")
    edges = links_of_blocks(pieces, percent).union(pivots)
    # one id in several classes joins them
    member = alive.select("doc_id", "fp", "size").join(classes, ["fp", "size"]).select("doc_id", "node", "fp", "size")
    own = member.where("doc_id <> node").groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("b"))
    twice = own.where("a < b").select("a", "b").union(own.join(wanted.select("doc_id"), "doc_id").select("doc_id", "a"))
    roots = components(edges.union(twice))
    final = classes.join(roots, "node", "left").select("fp", "size", F.coalesce("component", "node").alias("component"))
    out = known.join(final, ["fp", "size"], "left")
    inside = F.col("doc_id").isNotNull() & (F.col("size") > 0)
    label = F.when(inside, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id"))
    out = out.select("doc_id", F.col("size").alias("n_shingles"), label.alias("component_id"), "copies")
    out = out.withColumn("copy", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int")))).select("doc_id", "n_shingles", "component_id")
    return out.withColumnRenamed("doc_id", id_col)
