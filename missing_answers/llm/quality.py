"""Quality classifier by hierarchical empirical Bayes.

A logistic model over surface statistics gives each document's own evidence. Hosts and the paths below them get
posteriors: the mean evidence of a host is shrunk toward the global mean, that of a path toward its host, with prior
strengths estimated by moments from the spread of the groups (grouped aggregation, combined on the map side). A
document's final probability adds its site's shift in log odds, damped by how much of the site is known.

The model is fitted on at most `max_labelled` labelled rows (those with the smallest hash of doc_id); everything else
uses all rows. Texts are read twice: once for the sums of sites, once for the documents themselves. Evidence is summed
in millionths, as integers, so results don't depend on the order of rows.

Null text counts as empty, null host or path as an empty name; a null doc_id changes nothing. Repeated rows and ties
count as often as they stand. Without labels of two kinds the model has one probability for all texts. An empty table
gives an empty result. A column of docs that has the name of a column added here is replaced in classify's result;
judged() adds a single column, whose name the caller chooses, and keeps all others.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import free_name, small, written

UPPER = bytes(range(65, 91))
DIGITS = bytes(range(48, 58))
MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum() and chr(b) not in ".,'-|!")
KEEP_WORDS = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
MILLION = 1_000_000
N_FEATURES = 11


def features(text: bytes) -> list[float]:
    """Surface statistics of one text; ratios, so that length alone moves only the two logarithms."""
    words = text.translate(KEEP_WORDS).split()
    n, size = len(words), max(1, len(text))
    distinct = len(set(words))
    longest = max(map(len, words), default=0)
    return [
        np.log1p(n),
        distinct / max(1, n),
        distinct / max(1.0, n) ** 0.7,
        (size - len(text.translate(None, UPPER))) / size,
        (size - len(text.translate(None, DIGITS))) / size,
        (size - len(text.translate(None, MARKS))) / size,
        text.count(b"|") / max(1, n),
        text.count(b"!") / max(1, n),
        (text.count(b".") + text.count(b",")) / max(1, n),
        size / max(1, n),
        np.log1p(longest),
    ]


@dataclass(frozen=True)
class QualityModel:
    centre: np.ndarray
    scale: np.ndarray
    weights: np.ndarray  # the last is the intercept

    def probability(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -8, 8) @ self.weights[:-1] + self.weights[-1]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 30) -> QualityModel:
    """Ridge logistic regression by Newton steps on standardised features."""
    if len(y) == 0 or y.min() == y.max():
        p = 0.5 if len(y) == 0 else (y.sum() + 1) / (len(y) + 2)
        return QualityModel(np.zeros(N_FEATURES), np.ones(N_FEATURES), np.r_[np.zeros(N_FEATURES), np.log(p / (1 - p))])
    centre, scale = x.mean(0), x.std(0) + 1e-9
    z = np.c_[np.clip((x - centre) / scale, -8, 8), np.ones(len(x))]
    w, pull = np.zeros(z.shape[1]), np.r_[np.full(z.shape[1] - 1, ridge), 1e-6]
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.diag(pull), z.T @ (y - p) - pull * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return QualityModel(centre, scale, w)


def train(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000) -> QualityModel:
    """Fit on a bounded sample of labelled rows; only their features come to the driver."""
    picked = (
        labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull())
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max(F.col("quality").cast("int")).alias("quality"))
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(max_labelled)
    )
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    both = texts.join(F.broadcast(picked), "doc_id").select("quality", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [features(t) for t in b.column(1).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0).cast(pa.int32()), pa.array(rows, pa.list_(pa.float64()))], names=["quality", "x"]
            )

    got = both.mapInArrow(run, "quality int, x array<double>").orderBy("x", "quality").toArrow()
    x = np.array(got.column("x").to_pylist(), float).reshape(-1, N_FEATURES)
    return fit(x, np.array(got.column("quality").to_pylist(), float))


def scored(docs: DataFrame, model: QualityModel, name: str = "evidence_micro") -> DataFrame:
    """docs with one more column: the model's probability in millionths. All other columns stay."""
    at = docs.columns.index("text")
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            texts = b.column(at).cast(pa.binary()).to_pylist()
            x = np.array([features(t or b"") for t in texts]).reshape(-1, N_FEATURES)
            micro = np.rint(model.probability(x) * MILLION).astype(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(micro)], names=[*b.schema.names, name])

    return docs.mapInArrow(run, schema)


def site_posteriors(paths: DataFrame, max_strength: float = 1e4) -> DataFrame:
    """(host, path, site_posterior, global_mean, host_posterior, n_path) from sums (host, path, n, s): n documents with
    s millionths of evidence.

    A strength follows from how far group means spread round the mean above them (a host's round the global one, a
    path's round its host's own), beyond what sampling alone gives.
    """
    hosts = paths.groupBy("host").agg(F.sum("n").alias("host_n"), F.sum("s").alias("host_s"))
    total = hosts.agg(F.sum("host_n").alias("n"), F.sum(F.col("host_s").cast("decimal(38,0)")).alias("s"), F.count("*").alias("g")).first()
    n = total["n"] or 0
    mean = min(max(float(total["s"]) / MILLION / n, 1e-6), 1 - 1e-6) if n else 0.5
    both = paths.join(hosts, "host")

    def strength(groups: DataFrame, m: str, s: str, centre: Column, free: int) -> float:
        if not n:
            return 1.0
        spread = (F.col(s) / F.col(m) / MILLION - centre) ** 2
        seen = groups.agg(F.sum(F.round(spread * F.col(m) * MILLION).cast("long")).alias("v"), F.count("*").alias("g")).first()
        between = seen["v"] / MILLION / n - mean * (1 - mean) * (seen["g"] - free) / n
        if between <= 0:
            return max_strength
        return float(round(min(max(mean * (1 - mean) / between - 1, 1.0), max_strength), 6))

    host_strength = strength(hosts, "host_n", "host_s", F.lit(mean), 0)
    path_strength = strength(both, "n", "s", F.col("host_s") / F.col("host_n") / MILLION, total["g"] or 0)
    host_post = (F.lit(host_strength * mean) + F.col("host_s") / MILLION) / (F.lit(host_strength) + F.col("host_n"))
    shrunk = both.withColumn("host_posterior", host_post)
    post = (F.lit(path_strength) * F.col("host_posterior") + F.col("s") / MILLION) / (F.lit(path_strength) + F.col("n"))
    return shrunk.select(
        "host", "path", post.alias("site_posterior"), F.lit(mean).alias("global_mean"), "host_posterior", F.col("n").alias("n_path")
    )


def _odds(p: Column) -> Column:
    q = F.least(F.greatest(p, F.lit(1e-6)), F.lit(1 - 1e-6))
    return F.log(q / (1 - q))


def judged(
    docs: DataFrame,
    model: QualityModel,
    name: str,
    host: Column | str = "source",
    path: Column | str = "lang",
    site_weight: float = 0.25,
    threshold: float = 0.5,
    max_broadcast_sites: int = 100_000,
) -> DataFrame:
    """docs and a column `name` of (evidence_micro, host_posterior, site_posterior, quality, keep).

    The table of sites is broadcast only after a count shows at most `max_broadcast_sites` rows; else it is joined by
    shuffle, where skewed sites are split by adaptive execution.
    """
    h, p = (F.coalesce((c if isinstance(c, Column) else F.col(c)).cast("string"), F.lit("")) for c in (host, path))
    needed = docs.select(h.alias("host"), p.alias("path"), "text")
    sums = scored(needed, model).groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("evidence_micro").alias("s"))
    sites = written(site_posteriors(written(sums, "site-sums")), "sites")
    few = sites.limit(max_broadcast_sites + 1).count() <= max_broadcast_sites
    evidence, of_host, of_path, site = (free_name(docs, c) for c in ("evidence_micro_", "host_", "path_", "site_"))
    rows = scored(docs.withColumns({of_host: h, of_path: p}), model, evidence)
    sites = sites.select(F.struct("host", "path", "site_posterior", "global_mean", "host_posterior").alias(site))
    same = (F.col(of_host) == F.col(f"{site}.host")) & (F.col(of_path) == F.col(f"{site}.path"))
    joined = rows.join(F.broadcast(sites) if few else sites, same)
    shift = _odds(F.col(f"{site}.site_posterior")) - _odds(F.col(f"{site}.global_mean"))
    z = _odds(F.col(evidence) / MILLION) + F.lit(site_weight) * shift
    quality = 1 / (1 + F.exp(-z))
    parts = {
        "evidence_micro": F.col(evidence),
        "host_posterior": F.col(f"{site}.host_posterior"),
        "site_posterior": F.col(f"{site}.site_posterior"),
        "quality": quality,
        "keep": quality >= threshold,
    }
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns], F.struct(*[c.alias(k) for k, c in parts.items()]).alias(name))


ADDED = ("evidence_micro", "host_posterior", "site_posterior", "quality", "keep")


def classify(docs: DataFrame, model: QualityModel, **options) -> DataFrame:
    """docs with evidence_micro, host_posterior, site_posterior, quality (probability) and keep; options as in judged."""
    name = free_name(docs, "judged")
    own = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in ADDED]
    return judged(docs, model, name, **options).select(*own, *[F.col(f"{name}.{c}").alias(c) for c in ADDED])


def kept(docs: DataFrame, model: QualityModel, **options) -> DataFrame:
    """The rows of docs that the classifier keeps, with all their columns."""
    name = free_name(docs, "judged")
    return judged(docs, model, name, **options).where(F.col(f"{name}.keep")).drop(name)
