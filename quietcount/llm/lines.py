"""Near-duplicate lines by a segment-partition edit join.

Lines are near if they are a tenth of the shorter one's characters apart at most, and two edits at most.  Two lines
within t edits share at least one of the t + 1 segments into which the shorter is cut, near the same place.  Every
distinct line files its own segments, and probes with those substrings that a line of its length, or of up to t less,
could share (the multi-match-aware choice).  Meetings are thinned by a letter-count bound, and what is left is verified
with a banded bit-parallel edit distance.

Equal lines are one class throughout.  A line stays if it is the first of its class and no earlier line is within the
distance; blank lines always stay.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.llm.common import fresh, id_filter, in_filter, join_classes, lean, pinned, read_documents, unpin

#: Edits at most, and characters of the shorter line for each; lines under SHARE characters meet only their equals.
DISTANCE, SHARE = 2, 10
_BINS = 16


def allowed(length: int) -> int:
    """Edits that may lie between a line of that many characters and one as long or longer."""
    return min(DISTANCE, length // SHARE)


def segments(length: int, parts: int) -> list[tuple[int, int]]:
    """Starts and ends of even segments, the longer ones last."""
    short = parts - length % parts
    cuts = [0]
    for i in range(parts):
        cuts.append(cuts[-1] + length // parts + (i >= short))
    return list(zip(cuts[:-1], cuts[1:], strict=True))


def probes(length: int) -> list[tuple[int, int, int, int]]:
    """(length of the filed line, its segment, start, end): what a line of `length` must look up."""
    out = []
    for other in range(max(SHARE, length - DISTANCE), length + 1):
        gap, distance = length - other, allowed(other)
        if gap > distance:
            continue
        for i, (a, b) in enumerate(segments(other, distance + 1)):
            near = range(a - i, a + i + 1)
            tail = range(a + gap - (distance - i), a + gap + (distance - i) + 1)
            out += [(other, i, s, s + b - a) for s in near if s in tail and 0 <= s and s + b - a <= length]
    return out


class Plans(dict):
    def __missing__(self, length: int):
        own = [(length, i, a, b) for i, (a, b) in enumerate(segments(length, allowed(length) + 1))]
        self[length] = value = ([(f"{n},{i},", a, b) for n, i, a, b in own], [(f"{n},{i},", a, b) for n, i, a, b in probes(length)])
        return value


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def line_id(line: str) -> int:
    return _signed(xxhash.xxh3_64_intdigest(line.encode("utf-8", "surrogatepass"), seed=1))


def letter_counts(lines: list[str], most_chars: int = 500_000) -> np.ndarray:
    """For each line its characters of each of 16 kinds, modulo 16, in 4 bits each."""
    out = np.zeros(len(lines), dtype=np.uint64)
    sizes = np.array([len(x) for x in lines], dtype=np.int64)
    ends = np.cumsum(sizes)
    start = 0
    while start < len(lines):  # a bounded number of characters at a time, or one longer line
        stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most_chars)))
        points = np.frombuffer("".join(lines[start:stop]).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        kind = (points * np.uint32(2_654_435_761)) >> np.uint32(28)
        row = np.repeat(np.arange(0, (stop - start) * _BINS, _BINS), sizes[start:stop])
        counts = np.bincount(row + kind, minlength=(stop - start) * _BINS).reshape(-1, _BINS) & 15
        out[start:stop] = (counts.astype(np.uint64) << (np.arange(_BINS, dtype=np.uint64) * np.uint64(4))).sum(axis=1, dtype=np.uint64)
        start = stop
    return out.view(np.int64)


def split_lines(text: str | None) -> list[str]:
    return (text or "").split("\n")


def normal(line: str) -> str:
    """What lines are compared by: the line without white space at its ends."""
    return line.strip()


@lean
def _occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 1024):
            doc, no, ids = [], [], []
            part = batch.slice(start, 1024)
            for doc_id, text in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                for k, line in enumerate(split_lines(text.as_py())):
                    if line := normal(line):
                        doc.append(doc_id)
                        no.append(k)
                        ids.append(line_id(line))
            yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(no, pa.int32()), pa.array(ids, pa.int64())], ["doc_id", "line_no", "line"])


@lean
def _filings(batches: Iterator[pa.RecordBatch], probe: bool) -> Iterator[pa.RecordBatch]:
    """key, line, length, letters of what lines file, or probe for: each distinct line of a batch once."""
    plans = Plans()
    digest = xxhash.xxh3_64_intdigest
    for batch in batches:
        seen: set[int] = set()
        for start in range(0, batch.num_rows, 256):
            key, line_ids, found, many = [], [], [], []
            for text in batch.column(0).slice(start, 256):
                for line in split_lines(text.as_py()):
                    line = normal(line)
                    if len(line) < SHARE or (own := line_id(line)) in seen:
                        continue
                    seen.add(own)
                    plan = plans[len(line)][probe]
                    key += [digest((p + line[a:b]).encode("utf-8", "surrogatepass")) for p, a, b in plan]
                    many.append(len(plan))
                    line_ids.append(own)
                    found.append(line)
            if key:
                spread = lambda xs, t: pa.array(np.repeat(np.array(xs, dtype=t), many))  # noqa: B023, E731
                yield pa.RecordBatch.from_arrays([pa.array(np.array(key, dtype=np.uint64).view(np.int64)), spread(line_ids, np.int64), spread([len(x) for x in found], np.int32), spread(letter_counts(found), np.int64)], ["key", "line", "length", "letters"])


def _letters_apart(a: Column, b: Column) -> Column:
    """Sum over kinds of the circular difference of counts; an edit moves it by 2 at most."""
    total = F.lit(0)
    for k in range(_BINS):
        gap = F.abs(F.shiftright(a, 4 * k).bitwiseAND(F.lit(15)) - F.shiftright(b, 4 * k).bitwiseAND(F.lit(15)))
        total = total + F.least(gap, F.lit(16) - gap)
    return total


def _texts(docs: DataFrame, wanted: np.ndarray) -> DataFrame:
    """line, text of the distinct lines whose id may be wanted."""
    shipped = docs.sparkSession.sparkContext.broadcast(wanted)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = shipped.value
        last = len(words) * 64 - 1
        for batch in batches:
            found: dict[int, str] = {}
            for text in batch.column(0):
                own = [x for x in map(normal, split_lines(text.as_py())) if len(x) >= SHARE]
                ids = np.fromiter(map(line_id, own), dtype=np.int64, count=len(own))
                for k in np.flatnonzero(in_filter(words, ids & last)):
                    found[int(ids[k])] = own[k]
            yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.int64()), pa.array(list(found.values()), pa.string())], ["line", "text"])

    return docs.select("text").mapInArrow(run, "line long, text string").dropDuplicates(["line"])


def within(a: str, b: str, distance: int) -> bool:
    """Whether the edit distance is at most `distance`: a band of diagonals kept in the bits of one number."""
    if len(a) > len(b):
        a, b = b, a
    gap = len(b) - len(a)
    if gap > distance:
        return False
    start = 0
    while start < len(a) and a[start] == b[start]:
        start += 1
    end = 0
    while end < len(a) - start and a[-1 - end] == b[-1 - end]:
        end += 1
    a, b = a[start : len(a) - end], b[start : len(b) - end]
    if not a:
        return True
    # reach[e]: bit (j - i + distance) is set where prefixes of i and j characters are e edits apart or fewer
    full = (1 << (2 * distance + 1)) - 1
    reach = [0] * (distance + 1)
    for e in range(distance + 1):
        reach[e] = ((1 << (e + 1)) - 1) << distance  # b's first e characters inserted
    for i, letter in enumerate(a):
        equal = 0
        for d in range(-distance, distance + 1):
            j = i + d
            if 0 <= j < len(b) and b[j] == letter:
                equal |= 1 << (d + distance)
        old = reach
        reach = [0] * (distance + 1)
        for e in range(distance + 1):
            now = old[e] & equal
            if e:
                now |= old[e - 1] | (old[e - 1] >> 1)
                now |= (reach[e - 1] << 1) & full
            reach[e] = now
        if not reach[distance]:
            return False
    return bool(reach[distance] >> (gap + distance) & 1)


@lean
def _verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        yield pdf.loc[[within(a, b, allowed(min(len(a), len(b)))) for a, b in zip(pdf["text_u"], pdf["text_v"], strict=True)], ["u", "v"]]


def line_links(docs: DataFrame) -> DataFrame:
    """(u, v): ids of different lines that are near, each pair once.

    Batches file a line that is in many of them many times, so both sides are made distinct where they arrive, before
    they meet, and lengths and letter counts are compared inside the join.
    """
    filings = lambda probe, *n: docs.select("text").mapInArrow(lambda b: _filings(b, probe), "key long, line long, length int, letters long").toDF("key", *n).repartition("key").dropDuplicates(["key", n[0]])
    filed, looked = filings(False, "u", "n_u", "l_u"), filings(True, "v", "n_v", "l_v")
    # of two lines of one length, either finds the other, so one direction is enough
    once = (F.col("u") != F.col("v")) & ((F.col("n_u") < F.col("n_v")) | (F.col("u") < F.col("v")))
    edits = F.least(F.lit(DISTANCE), F.floor(F.least("n_u", "n_v") / SHARE))
    met = filed.join(looked, "key").filter(once & (_letters_apart(F.col("l_u"), F.col("l_v")) <= 2 * edits))
    pairs = pinned(met.select("u", "v").distinct())
    ids = pairs.select(F.col("u").alias("line")).unionByName(pairs.select(F.col("v").alias("line"))).distinct()
    n = ids.count()
    texts = pinned(_texts(docs, id_filter(ids, "line", n, hashed=True)).join(ids, "line", "left_semi"))
    both = pairs.join(texts.toDF("u", "text_u"), "u").join(texts.toDF("v", "text_v"), "v")
    links = pinned(both.select("u", "v", "text_u", "text_v").mapInPandas(_verify, "u long, v long"))
    unpin(pairs, texts)
    return links


def dedup_lines(docs: DataFrame) -> DataFrame:
    """doc_id, line_no, class_doc_id, class_line_no, n_links, kept: a row for every line that isn't blank.

    class_*: the first occurrence (by doc_id, then line) of the equal lines; n_links: other classes within the distance.
    Null and empty texts have no lines, very long ones are split whole; repeated rows repeat their lines, of which the
    first is kept in each; documents with a null id come first in order.  Other columns are ignored.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    lines = pinned(slim.mapInArrow(_occurrences, "doc_id long, line_no int, line long"))
    classes = lines.groupBy("line").agg(F.min(F.struct("doc_id", "line_no")).alias("first"), F.count(F.lit(1)).alias("n_members"))
    classes = pinned(classes)
    links = line_links(docs)
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    firsts = classes.select("line", "first")
    ranked = both.join(firsts.toDF("u", "first_u"), "u").join(firsts.toDF("v", "first_v"), "v")
    per = ranked.groupBy(F.col("u").alias("line")).agg(F.count(F.lit(1)).alias("n_links"), F.max(F.col("first_v") < F.col("first_u")).alias("late"))
    info = classes.join(per, "line", "left").select("line", "n_members", "first", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("late", F.lit(False)).alias("late"))
    out = join_classes(lines, info, "line", lines.count())
    kept = F.struct("doc_id", "line_no").eqNullSafe(F.col("first")) & ~F.col("late")
    return out.select("doc_id", "line_no", F.col("first.doc_id").alias("class_doc_id"), F.col("first.line_no").alias("class_line_no"), "n_links", kept.alias("kept"))


def deduplicated_documents(docs: DataFrame) -> DataFrame:
    """The documents without the lines that aren't kept; documents of which no line stays go.

    Columns stay as they are, whatever their names, but that n_chars, if there, follows the text.  Rows with the same
    doc_id are treated alike.
    """
    own, gone, new = fresh(docs, "own_id", "gone", "new_text")
    lost = dedup_lines(docs).filter("NOT kept").groupBy(F.col("doc_id").alias(own)).agg(F.collect_set("line_no").alias(gone))
    both = docs.join(lost, F.col("doc_id").eqNullSafe(F.col(own)), "left")
    left = F.filter(F.split(F.col("text"), "\n"), lambda x, i: ~F.array_contains(F.col(gone), i))
    text = F.when(F.col(gone).isNull(), F.col("text")).otherwise(F.array_join(left, "\n"))
    both = both.withColumn(new, text).filter(F.col(gone).isNull() | (F.length(F.trim(F.col(new))) > 0))
    columns = [F.col(new).alias(c) if c == "text" else F.length(new).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns]
    return both.select(*columns)


def op1_segment_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(read_documents(spark, sf_dir))
