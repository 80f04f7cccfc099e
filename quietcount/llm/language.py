"""Language identification with string kernels.

Texts meet through the blended-spectrum presence kernel: the number of n-grams of orders 1 to 3 that both contain, over
the geometric mean of how many each contains.  Landmark texts give a Nystroem map of that kernel, and one ridge
regression per language (one against the rest) is fitted on all mapped training texts.  Scoring is two matrix products per
batch: presence by landmarks, then landmarks by languages.

N-grams are coded exactly: every letter of the landmarks has a class of its own, from 2 on; white space, digits and
signs are class 1; every other letter is class 0.  An n-gram is one number to the base of the classes.  The kernel is
that of the n-grams that landmarks contain, all of them; others don't count.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.llm.common import id_remainder, lean, pinned, read_documents, unpin

#: N-grams of 1 to ORDERS letters; up to DENSE codes are looked up in a table, more by binary search.
ORDERS, DENSE = 3, 1 << 24
UNDECIDED = "und"
#: The quantile of held-out labelled texts below which a kernel or a margin is low.
LOW = 0.01
#: What of those quantiles (share of known n-grams, kernel, margin) is asked for.
SLACK = (0.5, 0.75, 0.75)
#: Shorter texts have too few n-grams to come near a landmark; of them only the share of known n-grams is asked.
LEAST_CHARS = 32


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


@dataclass
class KernelModel:
    languages: list[str]
    classes: np.ndarray  # code point -> class, for the code points below its length; 0 beyond
    base: int  # classes in all
    grams: np.ndarray  # sorted codes of the n-grams that landmarks have; a column for each
    landmarks: np.ndarray  # columns x landmarks, each landmark of norm 1
    weights: np.ndarray  # landmarks x languages
    floors: tuple[float, float, float] = (0.0, 0.0, 0.0)  # of what `evidence` gives

    def __post_init__(self):
        self._places = None

    def __getstate__(self):
        return self.__dict__ | {"_places": None}  # the table is made where it is used

    def columns(self, codes: np.ndarray) -> np.ndarray:
        """The column of each n-gram, -1 for those that no landmark has."""
        if not len(self.grams):
            return np.full(len(codes), -1)
        if self.base**ORDERS > DENSE // 2:
            at = np.minimum(np.searchsorted(self.grams, codes), len(self.grams) - 1)
            return np.where(self.grams[at] == codes, at, -1)
        if self._places is None:
            self._places = np.full(_offset(self.base, ORDERS), -1, dtype=np.int32)
            self._places[self.grams] = np.arange(len(self.grams))
        return self._places[codes]

    def presence(self, texts: list[str], hits: np.ndarray | None = None) -> np.ndarray:
        """Rows of 0 and 1: which known n-grams each whole text has.  hits: gets the places where a known one stands."""
        width = max(1, len(self.grams))
        out = np.zeros((len(texts), width), dtype=np.float32)
        flat = out.reshape(-1)
        for row, codes in coded(texts, self.classes, self.base):
            at = self.columns(codes)
            here = np.flatnonzero(at >= 0)
            flat[row[here] * width + at[here]] = 1.0
            if hits is not None:
                hits += np.bincount(row[here], minlength=len(texts))
        return out

    def scores(self, texts: list[str]) -> np.ndarray:
        return self._kernel(self.presence(texts)) @ self.weights

    def _kernel(self, seen: np.ndarray) -> np.ndarray:
        norm = np.sqrt(np.maximum(seen.sum(axis=1), 1.0))
        return (seen @ self.landmarks) / norm[:, None]

    def evidence(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Regression values, and in columns the share of known n-grams, the kernel with the nearest landmark and the
        margin of the best language to the second (to -1 if there is one language)."""
        hits = np.zeros(len(texts))
        kernel = self._kernel(self.presence(texts, hits))
        values = kernel @ self.weights
        ranked = np.sort(np.column_stack([values, np.full(len(texts), -1.0)]) if values.shape[1] == 1 else values, axis=1)
        share = hits / np.array([ORDERS * (len(t.lower()) + 1) for t in texts])
        return values, np.column_stack([share, kernel.max(axis=1), ranked[:, -1] - ranked[:, -2]])

    def recognised(self, texts: list[str], least_score: float) -> tuple[np.ndarray, np.ndarray]:
        """False where few n-grams are known, or where a text is both far from every landmark and between languages;
        and the best language's place."""
        values, seen = self.evidence(texts)
        odd = (seen[:, 1] < self.floors[1]) & (seen[:, 2] < self.floors[2])
        odd &= np.array([len(t) for t in texts]) >= LEAST_CHARS
        return ((1 + values.max(axis=1)) / 2 >= least_score) & (seen[:, 0] >= self.floors[0]) & ~odd, values.argmax(axis=1)


def _offset(base: int, order: int) -> int:
    """The first code of n-grams of `order` + 1 letters."""
    return sum(base**k for k in range(1, order + 1))


def coded(texts: list[str], classes: np.ndarray, base: int, most_chars: int = 500_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Text number and code of every n-gram, a bounded number of characters (or one longer text) and one order at a time.

    A text ends like a word, and n-grams don't run from one text into the next.
    """
    sizes = np.array([len(t.lower()) + 2 for t in texts])
    ends = np.cumsum(sizes)
    start = 0
    while start < len(texts):
        stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most_chars)))
        points = np.frombuffer(" \0".join([*(t.lower() for t in texts[start:stop]), ""]).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        letter = classes[np.minimum(points, len(classes) - 1)].astype(np.int64)
        letter[ends[start:stop] - (ends[start - 1] if start else 0) - 1] = 0  # between texts
        row = np.repeat(np.arange(start, stop), sizes[start:stop])
        code = letter
        for order in range(ORDERS):
            if order:
                code = code[:-1] * base + letter[order:]
            yield row[: len(code)], code + _offset(base, order)
        start = stop


def _classes(texts: list[str]) -> tuple[np.ndarray, int]:
    """Class 1 is all that is no letter; each letter of the texts follows; class 0 is any other letter."""
    letters = sorted(c for c in set().union(*(set(t.lower()) for t in texts)) if c.isalpha())
    table = np.zeros(max(0x3002, *(ord(c) + 2 for c in letters)) if letters else 0x3002, dtype=np.int32)  # beyond the table: class 0
    for point in range(0x3001):
        table[point] = 0 if chr(point).isalpha() else 1
    for k, letter in enumerate(letters):
        table[ord(letter)] = k + 2
    return table, len(letters) + 2


def based(texts: list[str], labels: list[str], landmarks_per_language: int = 40) -> tuple[KernelModel, np.ndarray]:
    """A model without weights on each language's first texts as landmarks, and the root that maps kernels with them."""
    languages = sorted(set(labels))
    chosen, taken = [], dict.fromkeys(languages, 0)
    for i, language in enumerate(labels):
        taken[language] += 1
        if taken[language] <= landmarks_per_language:
            chosen.append(i)
    marks = [texts[i] for i in sorted(chosen, key=lambda i: labels[i])]
    classes, base = _classes(marks)
    letters = lambda order, codes: [(codes - _offset(base, order)) // base**k % base for k in range(order + 1)]
    grams = []
    for text in marks:
        for order, (_, codes) in enumerate(coded([text], classes, base, most_chars=max(1, len(text) + 2))):
            codes = np.unique(codes)
            grams.append(codes[np.logical_and.reduce([x > 0 for x in letters(order, codes)])])  # class 0 stands for many letters
    grams = np.unique(np.concatenate(grams)) if grams else np.zeros(0, dtype=np.int64)
    model = KernelModel(languages, classes, base, grams, np.zeros((0, 0)), np.zeros((0, 0)))
    seen = model.presence(marks).astype(np.float64)
    basis = seen / np.sqrt(np.maximum(seen.sum(axis=1), 1.0))[:, None]
    values, vectors = np.linalg.eigh(basis @ basis.T)
    keep = values > 1e-8 * max(values.max(initial=0.0), 1e-300)
    model.landmarks = np.ascontiguousarray(basis.T, dtype=np.float32)
    return model, vectors[:, keep] / np.sqrt(values[keep])


def moments(model: KernelModel, root: np.ndarray, texts: list[str], labels: list[str], sizes: dict[str, int]) -> np.ndarray:
    """What texts add to the regression's normal equations, a language's texts weighing 1 together: columns of the
    mapped texts' products with each other, then with each language's targets."""
    out = np.zeros((root.shape[1], root.shape[1] + len(model.languages)))
    basis = model.landmarks.astype(np.float64)
    for start in range(0, len(texts), 256):
        rows, own = model.presence(texts[start : start + 256]).astype(np.float64), np.array(labels[start : start + 256])
        rows /= np.sqrt(np.maximum(rows.sum(axis=1), 1.0))[:, None]
        x = rows @ basis @ root
        y = np.where(own[:, None] == np.array(model.languages)[None, :], 1.0, -1.0)
        out += (x / np.array([sizes[v] for v in own])[:, None]).T @ np.column_stack([x, y])
    return out


def solve(model: KernelModel, root: np.ndarray, sums: np.ndarray, ridge: float = 1e-3) -> KernelModel:
    k = len(sums)
    model.weights = (root @ np.linalg.solve(sums[:, :k] + ridge * np.eye(k), sums[:, k:])).astype(np.float32)
    return model


def fit(texts: list[str], labels: list[str], landmarks_per_language: int = 40, ridge: float = 1e-3) -> KernelModel:
    """Fit on texts at hand, in the order given."""
    model, root = based(texts, labels, landmarks_per_language)
    return solve(model, root, moments(model, root, texts, labels, {v: labels.count(v) for v in model.languages}), ridge)


def _labelled(docs: DataFrame, held_out: bool) -> DataFrame:
    known = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull())
    return known.filter((id_remainder("doc_id", 4) == 2) == F.lit(held_out)).select("doc_id", "lang", "text")


def landmark_texts(docs: DataFrame, per_language: int = 40, most_rows: int = 20_000, usual_chars: int = 20_000) -> tuple[list[str], list[str]]:
    """Texts that span the kernel's map, and nothing else: the first `per_language` labelled rows of each language by hash
    of the id, `most_rows` in all, cut to rank by executors before any reaches the driver.  Texts are whole; those of more
    than `usual_chars` characters are taken only where a language has too few others."""
    slim = _labelled(docs, False).select("lang", (F.length("text") > usual_chars).alias("long"), F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias("h"), "text")
    ranked = slim.withColumn("place", F.row_number().over(W.partitionBy("lang").orderBy("long", "h", "text"))).filter(F.col("place") <= per_language)
    rows = ranked.orderBy("place", "lang").limit(most_rows).select("lang", "place", "text").collect()
    rows.sort(key=lambda r: (r["lang"], r["place"]))
    return [r["text"] for r in rows], [r["lang"] for r in rows]


def learn(docs: DataFrame, batch_rows: int = 256, **landmarks) -> KernelModel | None:
    """The model of all labelled rows that are not held out; None without any.

    Tasks add up their texts' moments; partial sums are added in the order of their partitions, so that reruns agree.
    """
    texts, labels = landmark_texts(docs, **landmarks)
    if not texts:
        return None
    model, root = based(texts, labels, len(texts))
    sizes = {r["lang"]: r["n"] for r in _labelled(docs, False).groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    shape = (root.shape[1], root.shape[1] + len(model.languages))
    shipped = docs.sparkSession.sparkContext.broadcast((model, root, sizes))

    @lean
    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (own, root_, sizes_), out, part = shipped.value, np.zeros(shape), None
        for whole in batches:
            for start in range(0, whole.num_rows, batch_rows):
                batch = whole.slice(start, batch_rows)
                part = batch.column(2)[0].as_py()
                out += moments(own, root_, batch.column(1).to_pylist(), batch.column(0).to_pylist(), sizes_)
        if part is not None:
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([out.tobytes()], pa.binary())], ["part", "sums"])

    def total(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("part").to_pylist(), table.column("sums").to_pylist(), strict=True))
        return pa.table({"part": pa.array([rows[0][0]], pa.int32()), "sums": pa.array([sum(np.frombuffer(x) for _, x in rows).tobytes()], pa.binary())})

    known = _labelled(docs, False).filter(F.col("lang").isin(*model.languages))
    sums = known.select("lang", "text", F.spark_partition_id().alias("part")).mapInArrow(add, "part int, sums binary")
    few = sums.groupBy((F.col("part") % 32).alias("of")).applyInArrow(total, "part int, sums binary").collect()
    return solve(model, root, sum(np.frombuffer(r["sums"]) for r in sorted(few, key=lambda r: r["part"])).reshape(shape))


def floors(docs: DataFrame, model: KernelModel, batch_rows: int = 256) -> tuple[float, float, float]:
    """Floors from all labelled rows that the model was not fitted on; without such rows nothing is rejected."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for start in range(0, whole.num_rows, batch_rows):
                texts = [t for t in whole.column(0).slice(start, batch_rows).to_pylist() if has_letter(t) and len(t) >= LEAST_CHARS]
                if texts:
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in shipped.value.evidence(texts)[1].T], ["share", "kernel", "margin"])

    seen = pinned(_labelled(docs, True).select("text").mapInArrow(run, "share double, kernel double, margin double"))
    n = seen.count()
    if not n:
        return 0.0, 0.0, 0.0
    low = lambda c: seen.select(c).orderBy(c).limit(int(LOW * (n - 1)) + 1).agg(F.max(c)).first()[0]
    out = tuple(float(low(c)) * slack for c, slack in zip(("share", "kernel", "margin"), SLACK, strict=True))
    unpin(seen)
    return out


def predict(docs: DataFrame, model: KernelModel | None, batch_rows: int = 256) -> DataFrame:
    """doc_id, lang_pred, score of every row, from its whole text alone.

    Null texts and texts without a letter are `und` with score 0, and so is everything if no row was labelled.  A
    score is half of one plus the best regression value, held to 0 to 1.  Very long texts are read whole; repeated rows
    get equal results; other columns are ignored.
    """
    shipped = docs.sparkSession.sparkContext.broadcast(model)  # bounded by landmarks and columns

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shipped.value
        for whole in batches:
            for start in range(0, whole.num_rows, batch_rows):
                batch = whole.slice(start, batch_rows)
                texts = batch.column(1).to_pylist()
                names, score = [UNDECIDED] * len(texts), np.zeros(len(texts))
                at = [i for i, t in enumerate(texts) if t and has_letter(t)] if own else []
                if at:
                    values = own.scores([texts[i] for i in at])
                    best = values.argmax(axis=1)
                    for i, k in zip(at, best, strict=True):
                        names[i] = own.languages[k]
                    score[at] = np.clip((1 + values[np.arange(len(at)), best]) / 2, 0, 1)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def identify(docs: DataFrame, **landmarks) -> DataFrame:
    return predict(docs, learn(docs, **landmarks))


def identified_documents(docs: DataFrame, least_score: float = 0.1, batch_rows: int = 256, **landmarks) -> DataFrame:
    """The rows whose language is recognised: those that are not `und` and score at least `least_score`.

    Recognised texts also have enough known n-grams, and are not both far from all landmarks and between languages, by
    the measure of held-out labelled rows.  Rows stay unchanged, but that a null `lang` is filled with the prediction.
    """
    model = learn(docs, **landmarks)
    if model:
        model.floors = floors(docs, model)
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    column, lang = docs.columns.index("text"), docs.columns.index("lang")

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shipped.value
        for whole in batches:
            for start in range(0, whole.num_rows, batch_rows):
                batch = whole.slice(start, batch_rows)
                rows, names = batch.column(column).to_pylist(), batch.column(lang).to_pylist()
                at = [i for i, t in enumerate(rows) if t and has_letter(t)] if own else []
                keep = np.zeros(len(rows), dtype=bool)
                if at:
                    keep[at], best = own.recognised([rows[i] for i in at], least_score)
                    for i, k in zip(at, best, strict=True):
                        names[i] = own.languages[k] if names[i] is None else names[i]
                yield batch.set_column(lang, batch.schema.field(lang), pa.array(names, batch.schema.field(lang).type)).filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def op4_string_kernel_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = identify(read_documents(spark, sf_dir))
    return found.select("doc_id", (id_remainder("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")
