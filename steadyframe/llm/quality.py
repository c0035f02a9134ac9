"""Quality by hierarchical empirical Bayes: document evidence with host and path posteriors.

A logistic model over hashed words (those that tell by more than chance) and shape features gives each document a chance of being good and one of
being toxic. Per host and per path of a host these are summed; a host's rate is shrunk toward the global rate and
a path's toward its host's, with a weight that the spread between sites sets (method of moments), so sites
of few documents say little. A document's odds are then multiplied by its path's odds over the global odds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytewords import ALNUM, text_slices, words_of
from .shared import hot_keys, join_hot, materialise, tidy

WORDS = 1 << 18
SHAPES, LEVELS = 9, 16
FEATURES = WORDS + SHAPES * LEVELS


def _kinds() -> dict[str, np.ndarray]:
    table = {k: np.zeros(256, dtype=bool) for k in ("upper", "shout", "bar", "sign", "digit", "line")}
    table["upper"][0x41:0x5B] = True
    table["shout"][ord("!")] = True
    table["bar"][ord("|")] = True
    table["sign"][[ord(c) for c in "#$%&*@^~<>{}[]=+_\\"]] = True
    table["digit"][0x30:0x3A] = True
    table["line"][0x0A] = True
    return table


_KINDS = _kinds()


def features(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Feature ids of each row, end to end, and how many each has: distinct words and a level of each shape."""
    rows = len(offsets) - 1
    found = words_of(raw, offsets, ALNUM)
    row, h = found.row, found.hash
    n_words = np.bincount(row, minlength=rows)
    word = (h >> np.uint64(20)).astype(np.int64) % WORDS
    key = np.unique(row * WORDS + word)
    of, word = key // WORDS, key % WORDS
    length = np.maximum(np.diff(offsets), 1)
    shares = []
    for table in _KINDS.values():
        run = np.concatenate([[0], np.cumsum(table[raw])])
        shares.append((run[offsets[1:]] - run[offsets[:-1]]) / length)
    again = np.zeros(len(h), dtype=bool)
    again[1:] = (h[1:] == h[:-1]) & (row[1:] == row[:-1])
    shares.append(np.bincount(row[again], minlength=rows) / np.maximum(n_words, 1))
    shares.append(np.bincount(of, minlength=rows) / np.maximum(n_words, 1))
    shares.append(np.minimum(np.log2(n_words + 1) / 16, 1.0))
    level = np.stack([np.minimum((np.sqrt(s) * LEVELS).astype(np.int64), LEVELS - 1) + WORDS + i * LEVELS for i, s in enumerate(shares)], axis=1)
    all_of = np.concatenate([of, np.repeat(np.arange(rows), SHAPES)])
    ids = np.concatenate([word, level.reshape(-1)])
    order = np.argsort(all_of, kind="stable")
    return ids[order], np.bincount(all_of, minlength=rows)


def telling(ids: np.ndarray, at: np.ndarray, target: np.ndarray, least_rows: int, least_z: float) -> np.ndarray:
    """Features whose presence goes with the target by more than chance: words of too few rows would be learned by heart. Shapes always count."""
    seen = np.bincount(ids, minlength=FEATURES)
    share = target.mean()
    z = (np.bincount(ids, weights=target[at], minlength=FEATURES) - seen * share) / np.sqrt(np.maximum(seen * share * (1 - share), 1e-9))
    keep = (seen >= least_rows) & (np.abs(z) >= least_z)
    keep[WORDS:] = True
    return keep


def train(ids: np.ndarray, counts: np.ndarray, target: np.ndarray, rounds: int = 200, rate: float = 0.3, ridge: float = 0.1, least_rows: int = 5, least_z: float = 5.0) -> np.ndarray:
    """Weights and, last, the bias of a logistic model over the telling binary features, by full-batch adaptive steps."""
    w = np.zeros(FEATURES + 1)
    n = len(counts)
    if not n:
        return w
    at = np.repeat(np.arange(n), counts)
    keep = telling(ids, at, target, least_rows, least_z)[ids]
    ids, at = ids[keep], at[keep]
    total = np.full(FEATURES + 1, 1e-8)
    positive = min(max(target.mean(), 1e-3), 1 - 1e-3)
    w[-1] = np.log(positive / (1 - positive))
    for _ in range(rounds):
        z = np.bincount(at, weights=w[ids], minlength=n) + w[-1]
        error = (1 / (1 + np.exp(-z)) - target) / n
        g = np.append(np.bincount(ids, weights=error[at], minlength=FEATURES), error.sum()) + ridge * np.append(w[:-1], 0) / n
        total += g * g
        w -= rate * g / np.sqrt(total)
    return w


def scores(ids: np.ndarray, counts: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Chance per row and model; weights: a column per model."""
    begin = np.concatenate([[0], np.cumsum(counts)])[:-1]
    z = np.add.reduceat(weights[ids], begin, axis=0) + weights[-1]
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _sampler(chosen):
    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        want = chosen.value
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            mask = np.isin(ids, want)
            if not mask.any():
                continue
            part = b.filter(pa.array(mask))
            for lo, hi, raw, offsets in text_slices(part, "__sf_text"):
                f, counts = features(raw, offsets)
                cuts = np.split(f.astype(np.int32), np.cumsum(counts)[:-1])
                yield pa.RecordBatch.from_arrays([part.column(0).slice(lo, hi - lo), pa.array([x.tobytes() for x in cuts], pa.binary())], names=["doc_id", "ids"])

    return pick


def fit(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", targets: tuple[str, ...] = ("quality", "toxic"), sample_rows: int = 15_000) -> np.ndarray:
    """One model per target from at most about ``sample_rows`` labelled documents (bounded, chosen by a hash of the id).

    Rows with a null id or target are left out; of an id labelled more than once the least labels count.
    """
    known = labels.select(F.col(doc_id).cast("long").alias("doc_id"), *(F.col(t).cast("double").alias(t) for t in targets)).dropna()
    known = known.groupBy("doc_id").agg(*(F.min(t).alias(t) for t in targets))
    n = known.count()
    if n > sample_rows:
        known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int((1 << 20) * sample_rows / n))
    table = known.toArrow().to_pandas()
    chosen = docs.sparkSession.sparkContext.broadcast(table["doc_id"].to_numpy(dtype=np.int64))
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("__sf_text")).where("doc_id IS NOT NULL")
    found = rows.mapInArrow(tidy(_sampler(chosen)), "doc_id long, ids binary").toArrow().to_pandas().drop_duplicates("doc_id").merge(table, on="doc_id").sort_values("doc_id")
    parts = [np.frombuffer(x, dtype=np.int32) for x in found["ids"]]
    ids = np.concatenate(parts).astype(np.int64) if parts else np.zeros(0, dtype=np.int64)
    counts = np.array([len(x) for x in parts], dtype=np.int64)
    return np.stack([train(ids, counts, found[t].to_numpy(dtype=float)) for t in targets], axis=1)


def _scorer(weights):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = weights.value
        for b in batches:
            for lo, hi, raw, offsets in text_slices(b, "__sf_text"):
                p = scores(*features(raw, offsets), w)
                cols = [c.slice(lo, hi - lo) for c in b.columns[:-1]]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(p[:, 0]), pa.array(p[:, 1])], names=[*b.schema.names[:-1], "good", "bad"])

    return score


def _logit(p: Column) -> Column:
    return F.log(p / (1 - p))


def _shrink_weight(rows: DataFrame, value: str, prior: Column) -> float:
    """Prior weight in documents: within-site variance over the variance between sites, by moments."""
    s = rows.agg(
        F.sum(F.col("n") * F.pow(F.col(value) / F.col("n") - prior, 2)).alias("between"), F.sum(F.col("n") * prior * (1 - prior)).alias("within"),
        F.sum("n").alias("n"), F.count("*").alias("sites"), F.sum(F.col("n") * F.col("n")).alias("nn"),
    ).first()
    if not s["n"] or s["sites"] < 2:
        return 10.0
    within = s["within"] / s["n"]
    size = (s["n"] - s["nn"] / s["n"]) / (s["sites"] - 1)
    between = (s["between"] / (s["sites"] - 1) - within) / max(size, 1.0)
    return float(min(max(within / max(between, 1e-6), 2.0), 1e4))


def hierarchical_quality(docs: DataFrame, weights: np.ndarray, text: str = "text", doc_id: str = "doc_id", host: Column | None = None, path: Column | None = None) -> DataFrame:
    """doc_id, host, path, p_doc, p_host, p_path, quality, toxic, kept of every row.

    ``host`` and ``path`` are columns of ``docs`` (defaults: source, and source with lang); nulls are a site of
    their own. Null and empty texts are scored by shape alone. Sites are summed before they are
    shuffled, and rows of a hot site are dealt to parts for the join back. Repeated rows count and come out each. Other columns
    play no part. An empty table gives no rows.
    """
    host = F.col("source") if host is None else host
    path = F.concat_ws("/", F.col("source"), F.col("lang")) if path is None else path
    sent = docs.sparkSession.sparkContext.broadcast(weights)
    rows = docs.select(
        F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(host.cast("string"), F.lit("")).alias("host"), F.coalesce(path.cast("string"), F.lit("")).alias("path"),
        F.col(text).cast("string").alias("__sf_text"),
    )
    found = materialise(rows.mapInArrow(tidy(_scorer(sent)), "doc_id long, host string, path string, good double, bad double"), "scores")
    paths = found.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("good").alias("good"), F.sum("bad").alias("bad")).persist()
    try:
        hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("good").alias("good"), F.sum("bad").alias("bad"))
        all_ = hosts.agg(F.sum("n").alias("n"), F.sum("good").alias("good"), F.sum("bad").alias("bad")).first()
        n = all_["n"] or 1
        least = lambda x: min(max((x or 0.0) / n, 1e-4), 1 - 1e-4)
        prior = {"good": least(all_["good"]), "bad": least(all_["bad"])}
        for v in ("good", "bad"):
            k = _shrink_weight(hosts, v, F.lit(prior[v]))
            hosts = hosts.withColumn(f"host_{v}", (F.col(v) + k * prior[v]) / (F.col("n") + k))
        sites = materialise(paths.join(hosts.select("host", "host_good", "host_bad"), "host"), "sites")
        for v in ("good", "bad"):
            k = _shrink_weight(sites, v, F.col(f"host_{v}"))
            sites = sites.withColumn(f"path_{v}", (F.col(v) + k * F.col(f"host_{v}")) / (F.col("n") + k))
    finally:
        paths.unpersist()
    # A site can hold a third of all rows.
    site = F.struct("host", "path")
    hot = hot_keys(sites.withColumn("__sf_site", site), "__sf_site", "n", int(n))
    known = sites.select(site.alias("__sf_site"), "host_good", "host_bad", "path_good", "path_bad")
    joined = join_hot(found.withColumn("__sf_site", site), known, "__sf_site", hot, by=("doc_id", "good")).drop("__sf_site")

    def posterior(v: str) -> Column:
        odds = _logit(F.greatest(F.lit(1e-12), F.least(F.lit(1 - 1e-12), F.col(v)))) + _logit(F.col(f"path_{v}")) - _logit(F.lit(prior[v]))
        return 1 / (1 + F.exp(-odds))

    out = joined.withColumn("quality", posterior("good")).withColumn("toxic", posterior("bad"))
    return out.select("doc_id", "host", "path", F.col("good").alias("p_doc"), F.col("host_good").alias("p_host"), F.col("path_good").alias("p_path"), "quality", "toxic", ((F.col("quality") >= 0.5) & (F.col("toxic") < 0.5)).alias("kept"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source", "lang")
    return hierarchical_quality(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
