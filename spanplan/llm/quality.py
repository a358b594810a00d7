"""Quality classifier: regularised quadratic discriminant on transformed statistics of whole documents.

Each class is a Gaussian over the transformed statistics. Its covariance is shrunk towards the pooled one and
towards a multiple of the identity. Cholesky factors are computed once; the score is the logistic of the
difference of the classes' log densities (from Mahalanobis distances and log determinants) and priors.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import joined_bytes, keep, release, slices, table

MAX_LABELLED = 200_000

_KIND = np.zeros((256, 7), dtype=np.int64)  # lower, upper, digit, space, line end, sentence mark, other ASCII mark
for _b in range(128):
    _c = chr(_b)
    _KIND[_b] = (_c.islower(), _c.isupper(), _c.isdigit(), _c == " ", _c == "\n", _c in ".,;:?!'\"()-", not _c.isalnum() and not _c.isspace() and _c not in ".,;:?!'\"()-")

STATISTICS = (
    "log_words", "word_length", "word_spread", "lower", "upper", "digit", "space", "line_end", "sentence_mark",
    "other_mark", "beyond_ascii", "distinct_words", "repeated_neighbours", "commonest_word", "distinct_lines", "line_words", "capital_words", "marked_words",
)


#: Shares of usual prose towards which the shares of short texts are drawn, and the weight of that in cases.
USUAL = {"lower": 0.76, "upper": 0.02, "digit": 0.003, "space": 0.16, "line": 0.004, "mark": 0.02, "other": 0.002, "beyond": 0.03, "distinct": 0.75, "stuck": 0.01, "commonest": 0.07, "lines": 0.97, "capitals": 0.01, "marked": 0.15}
USUAL_BYTES, USUAL_WORDS, SHORT_WORDS = 200, 40, 40


def _share(k: float, n: float, usual: str, weight: float) -> float:
    """A share on the logit scale, drawn towards the usual one."""
    a = weight * USUAL[usual]
    return float(np.log((k + a) / (n - k + weight - a)))


def statistics(raw: bytes) -> list[float]:
    """Transformed statistics of a text's bytes: logarithms of sizes, logits of shares. Defined for empty texts."""
    n = len(raw)
    by_byte = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    lower, upper, digit, space, line, mark, other = (by_byte @ _KIND).tolist()
    words = raw.split()
    m = len(words)
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=m)
    seen = Counter(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    # words are distinguished by identity of their bytes; neighbours that repeat mark stuck text
    stuck = sum(map(bytes.__eq__, words, words[1:]))
    spread = lengths - 6.2
    return [
        np.log1p(max(m, SHORT_WORDS)),
        np.log1p((lengths.sum() + USUAL_WORDS * 6.2) / (m + USUAL_WORDS)),
        np.log1p(((spread * spread).sum() + USUAL_WORDS * 10) / (m + USUAL_WORDS)),
        _share(lower, n, "lower", USUAL_BYTES),
        _share(upper, n, "upper", USUAL_BYTES),
        _share(digit, n, "digit", USUAL_BYTES),
        _share(space, n, "space", USUAL_BYTES),
        _share(line, n, "line", USUAL_BYTES),
        _share(mark, n, "mark", USUAL_BYTES),
        _share(other, n, "other", USUAL_BYTES),
        _share(n - int(by_byte[:128].sum()), n, "beyond", USUAL_BYTES),
        _share(len(seen), m, "distinct", USUAL_WORDS),
        _share(stuck, max(m - 1, 0), "stuck", USUAL_WORDS),
        _share(max(seen.values(), default=0), m, "commonest", USUAL_WORDS),
        _share(len(set(lines)), len(lines), "lines", 5),
        np.log1p((m + 5 * 40) / (len(lines) + 5)),
        _share(sum(map(bytes.isupper, words)), m, "capitals", USUAL_WORDS),
        _share(m - sum(map(bytes.isalpha, words)), m, "marked", USUAL_WORDS),
    ]


def document_statistics(docs: DataFrame) -> DataFrame:
    """(doc_id, stats array<double>) of every whole text; null texts count as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text", 2 << 20):
                data, at = joined_bytes(b.column(1))
                raw = data.tobytes()
                stats = [statistics(raw[at[i] : at[i + 1]]) for i in range(b.num_rows)]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(stats, pa.list_(pa.float64()))], names=["doc_id", "stats"])
        release()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, stats array<double>")


@dataclass
class Discriminant:
    """Class priors, means and Cholesky factors; classes 0 and 1."""

    centre: np.ndarray
    scale: np.ndarray
    log_prior: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    log_det: np.ndarray

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, towards_pooled: float = 0.1, towards_ball: float = 0.02) -> Discriminant:
        """A class without rows gets the pooled Gaussian and half a row of prior; no rows at all give score 0.5."""
        d = x.shape[1]
        centre = x.mean(0) if len(x) else np.zeros(d)
        scale = x.std(0) if len(x) else np.ones(d)
        scale = np.where(scale > 1e-9, scale, 1.0)
        z = (x - centre) / scale
        own = [z[y == k] for k in (0, 1)]
        pooled = sum(((o - o.mean(0)).T @ (o - o.mean(0)) for o in own if len(o)), np.zeros((d, d))) / max(1, len(z))
        means, factors, dets = [], [], []
        for o in own:
            mu = o.mean(0) if len(o) else np.zeros(d)
            cov = (o - mu).T @ (o - mu) / len(o) if len(o) else pooled
            cov = (1 - towards_pooled) * cov + towards_pooled * pooled
            ball = max(np.trace(cov) / d, 1e-3)
            cov = (1 - towards_ball) * cov + towards_ball * ball * np.eye(d)
            factor = np.linalg.cholesky(cov)
            means.append(mu)
            factors.append(np.linalg.inv(factor))
            dets.append(2 * np.log(np.diag(factor)).sum())
        prior = np.log(np.array([len(o) + 0.5 for o in own]) / (len(z) + 1))
        return cls(centre, scale, prior, np.array(means), np.array(factors), np.array(dets))

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probability of class 1."""
        z = (x - self.centre) / self.scale
        log = [p - 0.5 * (det + (((z - mu) @ f.T) ** 2).sum(1)) for p, mu, f, det in zip(self.log_prior, self.means, self.factors, self.log_det, strict=True)]
        gap = np.clip(log[1] - log[0], -700, 700)
        return 1 / (1 + np.exp(-gap))


def fold(doc_id: str = "doc_id"):
    """crc32 of the id's decimal text, modulo 3; rows with remainder 1 are held out."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(3))


def labelled(docs: DataFrame, labels: DataFrame, most: int = MAX_LABELLED) -> DataFrame:
    """The rows of docs that train() reads: those of its at most `most` ids, which meet the documents by broadcast."""
    known = labels.where("quality in (0, 1)").select(F.col("doc_id").cast("long").alias("_id"), "quality").where(fold("_id") != 1)
    own = docs.select(F.col("doc_id").cast("long").alias("_own")).join(known, F.col("_own") == F.col("_id"))
    ids = keep(own.orderBy(F.xxhash64("_id"), "_id", "quality").limit(most).select("_id").distinct(), "labelled")
    return docs.join(F.broadcast(ids), docs.doc_id.cast("long") == F.col("_id"), "left_semi")


def train(stats: DataFrame, labels: DataFrame, most: int = MAX_LABELLED, **shrink) -> Discriminant:
    """Fits on labelled rows outside the held-out fold: all, or the `most` with the smallest hash of doc_id."""
    known = labels.where("quality in (0, 1)").select(F.col("doc_id").cast("long"), F.col("quality").cast("int"))
    rows = stats.join(known.where(fold() != 1), "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(most).select("stats", "quality").toArrow()
    y = rows.column("quality").to_numpy()
    x = np.array(rows.column("stats").combine_chunks().flatten()).reshape(len(y), len(STATISTICS))
    return Discriminant.fit(x, y, **shrink)


def score_documents(stats: DataFrame, model: Discriminant) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of document_statistics()."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                x = b.column(1).flatten().to_numpy().reshape(b.num_rows, -1)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(model.score(x))], names=["doc_id", "score"])

    scored = stats.select("doc_id", "stats").mapInArrow(run, "doc_id long, score double")
    held = F.coalesce(fold() == 1, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Discriminant, least: float = 0.5) -> DataFrame:
    """The rows of docs whose text scores at least `least`, with all their columns; null texts count as empty."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text", 2 << 20):
                data, ends = joined_bytes(b.column(at))
                raw = data.tobytes()
                if b.num_rows:
                    x = np.array([statistics(raw[ends[i] : ends[i + 1]]) for i in range(b.num_rows)])
                    yield b.filter(pa.array(model.score(x) >= least))
        release()

    return docs.mapInArrow(run, docs.schema)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of documents by a discriminant fitted on labels outside the held-out fold.

    One row for each row; null and empty texts have the statistics of an empty one; a null id is not held out. Repeated rows have equal
    scores. Without labels all scores are 0.5; no rows give no rows.
    """
    stats = keep(document_statistics(table(spark, sf_dir, "documents")), "stats")
    return score_documents(stats, train(stats, table(spark, sf_dir, "labels")))
