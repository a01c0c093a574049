"""Language identification by Bayesian fusion of evidence.

log P(language | row) = log P(text | language), tempered, + log P(declared language | language) + log P(address suffix |
language) + log P(language | host). The languages are the distinct labels of all rows. The text model is naive Bayes
over hashed byte trigrams, fitted on a bounded sample of labelled rows, in which each language has a part. The confusion of declared languages and suffixes and the priors of hosts are grouped aggregates
over all rows, smoothed from global to top-level domain to site to host.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, tidied

BUCKETS = 1 << 15
TRAIN_ROWS = 2000  # labelled rows that the text model is fitted on, at most (more only where there are more languages: one row each)
LEAST_ROWS = 50  # rows of each language among them, where it has so many and the languages are few enough
TRAIN_CHARS = 50_000  # of longer rows one piece of that length is taken for the fitting (all are classified whole)
TEXT_TRUST = 40.0  # trigrams after which the text's likelihood stops growing
SMOOTH = 5.0
LEAST = 0.5


def grams(raw: bytes) -> np.ndarray:
    """Hashed byte trigrams of a text, A-Z lowered."""
    b = np.frombuffer(b" " + raw.lower() + b" ", np.uint8).astype(np.uint32)
    return (((b[:-2] * np.uint32(0x9E3779B1)) ^ (b[1:-1] * np.uint32(0x85EBCA6B)) ^ (b[2:] * np.uint32(0xC2B2AE35))) * np.uint32(0x27D4EB2F)) >> np.uint32(17)


class TextModel:
    def __init__(self, texts: list[bytes], labels: list[str]):
        self.languages = sorted(set(labels))
        counts = np.full((len(self.languages), BUCKETS), 0.2)
        for t, label in zip(texts, labels):
            counts[self.languages.index(label)] += np.bincount(grams(t), minlength=BUCKETS)
        # per-trigram log likelihood ratio to the noise model, in which every bucket is as likely
        self.table = np.ascontiguousarray((np.log(counts / counts.sum(1, keepdims=True)) + np.log(BUCKETS)).T.astype(np.float32)) if self.languages else np.zeros((BUCKETS, 0), np.float32)

    def scores(self, raw: bytes) -> np.ndarray:
        """Mean log likelihood ratio of each language per trigram, times at most TEXT_TRUST trigrams."""
        total, n = np.zeros(len(self.languages)), 0
        for k in range(0, max(len(raw), 1), 1 << 20):
            part = raw[max(0, k - 2) : k + (1 << 20)]
            g = grams(part)
            total += self.table[g].sum(0, dtype=np.float64)
            n += len(g)
        return total / max(n, 1) * min(n, TEXT_TRUST)


def quotas(counts: dict[str, int], limit: int) -> dict[str, int]:
    """Rows of each label in a sample of limit rows: in proportion, after a least part for each."""
    total = sum(counts.values())
    if total <= limit:
        return dict(counts)
    least = {k: min(n, max(1, min(LEAST_ROWS, limit // len(counts)))) for k, n in counts.items()}
    rest = max(0, limit - sum(least.values()))
    return {k: min(n, least[k] + rest * n // total) for k, n in counts.items()}


def fit(rows: DataFrame, text: str = "text", label: str = "label") -> TextModel:
    """Text model of about TRAIN_ROWS labelled rows, chosen by a hash among the rows of each label; every label has some."""
    some = rows.where(F.col(label).isNotNull() & F.col(text).isNotNull() & (F.length(text) > 0))
    counts = {r["l"]: r["n"] for r in some.groupBy(F.col(label).cast("string").alias("l")).agg(F.count("*").alias("n")).collect()}
    if not counts:
        return TextModel([], [])
    keys = [c for c in ("key", "doc_id", "page_id") if c in some.columns][:1]
    mark = F.xxhash64(*[F.col(c) for c in keys], F.col(text), F.col(label))
    pieces = F.ceil(F.length(text) / TRAIN_CHARS).cast("long")
    piece = F.substring(F.col(text), (F.pmod(F.xxhash64(mark), pieces) * TRAIN_CHARS + 1).cast("int"), F.lit(TRAIN_CHARS))
    marked = some.select(F.col(label).cast("string").alias("l"), mark.alias("mark"), piece.cast("binary").alias("t"))
    quota = quotas(counts, TRAIN_ROWS)
    # tasks send a share of each label and not its whole quota each
    told = [(k, q, min(1.0, (1.1 * q + 20) / counts[k])) for k, q in quota.items()]
    limits = F.broadcast(rows.sparkSession.createDataFrame(told, "l string, quota long, share double"))
    drawn = marked.join(limits, "l").where((F.col("share") >= 1.0) | (F.pmod("mark", F.lit(1 << 32)) < F.col("share") * float(1 << 32)))
    drawn = drawn.withColumn("at", F.row_number().over(Window.partitionBy("l").orderBy("mark", "t"))).where("at <= quota").select("l", "t").collect()
    texts, labels = [bytes(r["t"]) for r in drawn], [r["l"] for r in drawn]
    missing = sorted(set(counts) - set(labels))  # all rows of a label may share one hash
    if missing:
        more = marked.where(F.col("l").isin(missing)).groupBy("l").agg(F.min_by("t", "mark").alias("t")).collect()
        texts, labels = texts + [bytes(r["t"]) for r in more], labels + [r["l"] for r in more]
    return TextModel(texts, labels)


def evidence(rows: DataFrame, model: TextModel) -> DataFrame:
    """key, host, declared, suffix of rows plus scores (array by language of the model); the text itself is dropped."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            got = [model.scores(t.as_py() or b"") if len(model.languages) else np.zeros(0) for t in batch.column(4)]
            size = pa.array([len(t.as_py() or b"") for t in batch.column(4)], pa.int64())
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(4)], pa.array([x.tolist() for x in got], pa.list_(pa.float64())), size], names=["key", "host", "declared", "suffix", "scores", "n_bytes"])

    return rows.select("key", "host", "declared", "suffix", F.col("text").cast("binary").alias("text")).mapInArrow(tidied(run), "key long, host string, declared string, suffix string, scores array<double>, n_bytes long")


def _fused(*logs):
    """Normalised probabilities of the sum of arrays of logs."""
    total = logs[0]
    for x in logs[1:]:
        total = F.zip_with(total, x, lambda a, b: a + b)
    top = F.transform(total, lambda v: F.exp(v - F.array_max(total)))
    return total, F.transform(top, lambda v: v / F.aggregate(top, F.lit(0.0), lambda a, b: a + b))


def fuse(found: DataFrame, languages: list[str], least: float = LEAST) -> DataFrame:
    """key, language, probability, accepted of evidence rows.

    A row is rejected when no language's fused evidence beats the noise model or the best is less likely than
    least. Rows without any text are rejected as undetermined. Grouped aggregates count every row; the joins on host,
    declared language and suffix have one row per key on their small side.
    """
    if not languages:
        return found.select("key", F.lit("und").alias("language"), F.lit(0.0).alias("probability"), F.lit(False).alias("accepted"))
    n = len(languages)
    rows = found.withColumn("best", F.when((F.array_max("scores") > 0) & (F.col("n_bytes") > 0), F.array_position("scores", F.array_max("scores")) - 1))
    rows = rows.withColumn("tld", F.substring_index("host", ".", -1)).withColumn("site", F.substring_index("host", ".", -2))
    each = [F.sum(F.when(F.col("best") == k, 1.0).otherwise(0.0)).alias(f"n{k}") for k in range(n)]

    def counts(*by):
        return rows.where("best is not null").groupBy(*by).agg(*each).withColumn("c", F.array(*[F.col(f"n{k}") for k in range(n)])).drop(*[f"n{k}" for k in range(n)])

    every = counts().first()
    base = np.array(every["c"] if every and every["c"][0] is not None else [0.0] * n) + 1.0
    base = base / base.sum()
    base_col = F.array(*[F.lit(float(x)) for x in base])

    def smoothed(c, prior):
        total = F.aggregate(c, F.lit(0.0), lambda a, b: a + b)
        return F.zip_with(c, prior, lambda a, p: (a + SMOOTH * p) / (total + SMOOTH))

    tld = counts("tld").where("tld is not null").select("tld", smoothed(F.col("c"), base_col).alias("p_tld"))
    site = counts("tld", "site").where("site is not null").join(tld, "tld").select("site", smoothed(F.col("c"), F.col("p_tld")).alias("p_site"))
    host = counts("site", "host").where("host is not null").join(site, "site").select("host", smoothed(F.col("c"), F.col("p_site")).alias("p_host"))

    def likelihood(by):
        kinds = rows.where(F.col("best").isNotNull() & F.col(by).isNotNull()).select(by).distinct().count() + 1
        total = F.array(*[F.lit(float(x)) for x in every["c"]]) if every and every["c"][0] is not None else base_col
        return counts(by).where(F.col(by).isNotNull()).select(by, F.zip_with("c", total, lambda a, t: F.log((a + 1.0) / (t + float(kinds)))).alias(f"l_{by}"))

    zero = F.array(*[F.lit(0.0)] * n)
    out = rows
    for by in ("declared", "suffix"):
        out = out.join(likelihood(by), by, "left")
    out = out.join(host, "host", "left")
    prior = F.transform(F.coalesce(F.col("p_host"), base_col), lambda p: F.log(p))
    total, chance = _fused(F.col("scores"), F.coalesce("l_declared", zero), F.coalesce("l_suffix", zero), prior)
    out = out.withColumn("chance", chance).withColumn("top", F.array_position(F.col("chance"), F.array_max("chance")))
    named = F.element_at(F.array(*map(F.lit, languages)), F.col("top").cast("int"))
    good = F.col("best").isNotNull() & (F.array_max("chance") >= least)
    return out.select("key", F.when(good, named).otherwise("und").alias("language"), F.when(good, F.array_max("chance")).otherwise(0.0).alias("probability"), good.alias("accepted"))


def of_documents(docs: DataFrame, model: TextModel | None = None, id_col: str = "doc_id") -> DataFrame:
    """doc_id, language, probability, accepted; the declared language is lang, the host is source, no suffix is known.

    Null or empty texts are rejected; null lang or source give no evidence; null and repeated ids are rows of their
    own; other columns are ignored; an empty table gives no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("key"), F.col("source").cast("string").alias("host"), F.col("lang").cast("string").alias("declared"), F.lit(None).cast("string").alias("suffix"), F.col("text").cast("string").alias("text"))
    model = model or fit(rows.withColumn("label", F.col("declared")))
    return fuse(cut(evidence(rows, model)), model.languages).withColumnRenamed("key", id_col)


def of_pages(pages: DataFrame, model: TextModel, id_col: str = "page_id") -> DataFrame:
    """page_id, language, probability, accepted; evidence: text between tags, declared markup language, address suffix, host.

    A null url or body gives no such evidence; a page without text is rejected.
    """
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    bare = F.regexp_replace(F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " "), r"<[^>]*>|&[a-zA-Z#0-9]+;", " ")
    host = F.lower(F.regexp_extract(F.col("url"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@]*@)?([^/:?#]+)", 1))
    rows = pages.select(
        F.col(id_col).cast("long").alias("key"),
        F.when(host != "", host).alias("host"),
        F.lower(F.regexp_extract(html, r"(?is)<html\b[^>]*\blang\s*=\s*[\"']?([a-zA-Z]{2,3})", 1)).alias("declared"),
        F.coalesce(
            F.when(F.length(F.substring_index(host, ".", -1)) == 2, F.substring_index(host, ".", -1)),
            F.lower(F.regexp_extract(F.col("url"), r"^[^?#]*?://[^/?#]+/([a-zA-Z]{2})(?:/|$)", 1)),
        ).alias("suffix"),
        F.regexp_replace(bare, r"\s+", " ").alias("text"),
    )
    for c in ("declared", "suffix"):
        rows = rows.withColumn(c, F.when(F.col(c) != "", F.col(c)))
    return fuse(cut(evidence(rows, model)), model.languages).withColumnRenamed("key", id_col)
