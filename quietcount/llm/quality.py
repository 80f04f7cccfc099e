"""Quality grades by ordinal cumulative-link regression on hashed text.

P(grade <= k) is the logistic function of (threshold_k - w.x): one weight vector is shared by all grades, thresholds
are ordered.  Features of a text are present or absent: words, prefixes of words and the shapes of words (case, signs,
repeats), hashed to a fixed width.  A document gets its expected grade and the probability of the top grade.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.llm.common import lean

WIDTH = 1 << 18
_SIGNS = re.compile(r"[^\w\s]{2,}")


class Features(dict):
    """Hashed features of words, remembered within a task up to a bound."""

    def __missing__(self, word: str) -> tuple[int, ...]:
        if len(self) > 300_000:
            self.clear()
        low = word.lower().strip(".,;:!?\"'()[]")
        signs = _SIGNS.search(word)
        shape = ("U" if word.isupper() and len(word) > 3 else "") + ("S" + signs[0][0] if signs else "") + ("" if any(map(str.isalnum, word)) else "N" + word[:1])
        names = ["w" + low, "p" + low[:5]] if low else []
        if shape:
            names.append("s" + shape)
        out = tuple(xxhash.xxh32_intdigest(n.encode("utf-8", "surrogatepass")) % WIDTH for n in names)
        self[word] = out
        return out

    def of(self, text: str) -> np.ndarray:
        """Sorted distinct features of a whole text."""
        words = text.split()
        seen: set[int] = set()
        for word in set(words):
            seen.update(self[word])
        if words:
            repeats = sum(map(str.__eq__, words, words[1:])) / len(words)
            distinct = int(10 * len(set(words)) / len(words) / (1 + len(words) / 2000))
            for name in (f"repeats{min(9, int(repeats * 20))}", f"distinct{distinct}"):
                seen.add(xxhash.xxh32_intdigest(name.encode()) % WIDTH)
        return np.array(sorted(seen), dtype=np.int32)


@dataclass
class OrdinalModel:
    weights: np.ndarray
    thresholds: np.ndarray  # ascending, one fewer than grades

    def latent(self, rows: list[np.ndarray]) -> np.ndarray:
        sizes = np.array([len(r) for r in rows])
        sums = np.zeros(len(rows))
        full = np.flatnonzero(sizes)
        if len(full):
            values = self.weights[np.concatenate([rows[i] for i in full])]
            sums[full] = np.add.reduceat(values, np.concatenate([[0], np.cumsum(sizes[full])[:-1]]))
        return sums

    def at_most(self, latent: np.ndarray) -> np.ndarray:
        """P(grade <= k), a column for each threshold."""
        return _logistic(self.thresholds[None, :] - latent[:, None])


def _logistic(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


def loss_and_pull(latent: np.ndarray, thresholds: np.ndarray, grades: np.ndarray, cost: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Mean weighted minus log-likelihood of grades, and its derivatives by each latent value and by each threshold."""
    n, top = len(grades), len(thresholds)
    cum = _logistic(thresholds[None, :] - latent[:, None])
    edge = np.concatenate([np.zeros((n, 1)), cum, np.ones((n, 1))], axis=1)
    slope = np.concatenate([np.zeros((n, 1)), cum * (1 - cum), np.zeros((n, 1))], axis=1)
    at = np.arange(n)
    likely = np.maximum(edge[at, grades + 1] - edge[at, grades], 1e-12)
    pull = cost[grades] / likely / n
    by_threshold = np.zeros(top)
    np.add.at(by_threshold, np.minimum(grades, top - 1), -pull * slope[at, grades + 1] * (grades < top))
    np.add.at(by_threshold, np.maximum(grades - 1, 0), pull * slope[at, grades] * (grades > 0))
    return float(-(cost[grades] * np.log(likely)).sum() / n), pull * (slope[at, grades + 1] - slope[at, grades]), by_threshold


def fit(rows: list[np.ndarray], grades: np.ndarray, n_grades: int, epochs: int = 60, rate: float = 0.3, decay: float = 1e-4, least_z: float = 5.0, seed: int = 7, only_down: bool = True) -> OrdinalModel:
    """Balanced maximum likelihood by mini-batches with per-weight rates; thresholds stay ordered by their gaps.

    With `only_down`, weights are held at 0 or below: a text starts at the top grade and evidence takes it down, so that
    neither the length of a text nor its many ordinary words can outweigh a few telling ones.

    Only features whose count in some grade lies `least_z` standard deviations off its share keep a weight: words
    that say nothing of the grade would add up to noise in long texts.  Repeats of a text count once.
    """
    first_seen = sorted({(r.tobytes(), int(g)): i for i, (r, g) in reversed(list(enumerate(zip(rows, grades, strict=True))))}.values())
    rows, grades = [rows[i] for i in first_seen], grades[first_seen]
    by_grade = np.stack([np.bincount(np.concatenate([r for r, g in zip(rows, grades, strict=True) if g == k] or [np.zeros(0, dtype=np.int32)]), minlength=WIDTH) for k in range(n_grades)])
    part = np.bincount(grades, minlength=n_grades)[:, None] / len(grades)
    off = np.abs(by_grade - by_grade.sum(axis=0) * part) / np.sqrt(np.maximum(by_grade.sum(axis=0) * part * (1 - part), 0.25))
    telling = off.max(axis=0) >= least_z
    rows = [r[telling[r]] for r in rows]
    weights, power = np.zeros(WIDTH), np.full(WIDTH, 1e-2)
    first, gaps = -1.0, np.full(n_grades - 2, np.log(2.0))
    t_power = np.full(n_grades - 1, 1e-2)
    share = np.bincount(grades, minlength=n_grades).astype(float)
    cost = np.where(share > 0, len(grades) / (np.maximum(share, 1) * max(1, (share > 0).sum())), 0.0)
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        order = rng.permutation(len(rows))
        for start in range(0, len(order), 64):
            part = order[start : start + 64]
            cuts = first + np.concatenate([[0.0], np.cumsum(np.exp(gaps))])
            batch = [rows[i] for i in part]
            _, by_latent, g_cut = loss_and_pull(OrdinalModel(weights, cuts).latent(batch), cuts, grades[part], cost)
            sizes = np.array([len(r) for r in batch])
            flat = np.concatenate(batch) if sizes.sum() else np.zeros(0, dtype=np.int32)
            touched, inverse = np.unique(flat, return_inverse=True)
            g = np.bincount(inverse, weights=np.repeat(by_latent, sizes), minlength=len(touched)) + decay * weights[touched]
            power[touched] += g * g
            weights[touched] -= rate * g / np.sqrt(power[touched])
            if only_down:
                weights[touched] = np.minimum(weights[touched], 0.0)
            g_free = np.concatenate([[g_cut.sum()], np.cumsum(g_cut[::-1])[::-1][1:] * np.exp(gaps)])
            t_power += g_free * g_free
            step = rate * g_free / np.sqrt(t_power)
            first -= step[0]
            gaps = gaps - step[1:]
    return OrdinalModel(weights.astype(np.float32), first + np.concatenate([[0.0], np.cumsum(np.exp(gaps))]))


def graded(labels: DataFrame) -> DataFrame:
    """doc_id, grade: 0 poor, 1 good but toxic, 2 good.  Rows without a quality are left out; of repeats the lowest counts."""
    grade = F.when(F.col("quality") <= 0, 0).when(F.coalesce(F.col("toxic"), F.lit(0)) > 0, 1).otherwise(2)
    return labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy("doc_id").agg(F.min(grade).alias("grade"))


@lean
def _featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known = Features()
    for batch in batches:
        for start in range(0, batch.num_rows, 256):
            part = batch.slice(start, 256)
            rows = [known.of(t or "").tobytes() for t in part.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(rows, pa.binary())], ["doc_id", "grade", "features"])


def fit_on(docs: DataFrame, labels: DataFrame, n_grades: int = 3, per_grade: int = 3000, **options) -> OrdinalModel | None:
    """Fit on at most `per_grade` labelled documents of each grade, by hash of the id; None without labelled rows."""
    known = graded(labels)
    counts = {r["grade"]: r["count"] for r in known.groupBy("grade").count().collect()}
    if not counts:
        return None
    level = F.lit(None).cast("double")
    for grade, n in counts.items():
        level = F.when(F.col("grade") == grade, F.lit(min(1.0, per_grade / n))).otherwise(level)
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) / 1_000_000.0
    chosen = known.filter(place < level)  # no more rows than grades x per_grade, but for chance
    sample = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")
    rows = sample.select("doc_id", "grade", "text").mapInArrow(_featurise, "doc_id long, grade int, features binary").collect()
    rows.sort(key=lambda r: (r["doc_id"], r["features"]))
    if not rows:
        return None
    return fit([np.frombuffer(r["features"], dtype=np.int32) for r in rows], np.array([r["grade"] for r in rows]), n_grades, **options)


def grade_documents(docs: DataFrame, model: OrdinalModel | None, least_tail: float = 0.5) -> DataFrame:
    """doc_id, expected_grade, tail_probability (of the top grade), kept (tail at least `least_tail`), for every row.

    Null and empty texts have no features and get grade and tail 0, as does everything without a model; they are not
    kept.  Very long texts are read whole; repeated rows get equal results; other columns are ignored.
    """
    shipped = docs.sparkSession.sparkContext.broadcast(model)  # of fixed width

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, known = shipped.value, Features()
        for whole in batches:
            for start in range(0, whole.num_rows, 256):
                batch = whole.slice(start, 256)
                rows = [known.of(t or "") for t in batch.column(1).to_pylist()]
                expected, tail = np.zeros(len(rows)), np.zeros(len(rows))
                if own is not None:
                    cum = own.at_most(own.latent(rows))
                    full = np.array([len(r) > 0 for r in rows])
                    expected = np.where(full, (1 - cum).sum(axis=1), 0.0)
                    tail = np.where(full, 1 - cum[:, -1], 0.0)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(expected), pa.array(tail), pa.array(tail >= least_tail)], ["doc_id", "expected_grade", "tail_probability", "kept"])

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return slim.mapInArrow(run, "doc_id long, expected_grade double, tail_probability double, kept boolean")


def op2_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return grade_documents(docs, fit_on(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
