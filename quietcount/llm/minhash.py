"""Near-duplicate documents by MinHash: universal hash minima, bands, verification, connected components.

Documents with equal shingle sets become one node.  Nodes that agree in all rows of a band share a bucket, and chains of
buckets make clusters, found by the component steps on one star per bucket.  A bucket is never expanded into pairs of
rows: each node's signature and shingles travel once to its cluster (or to pairs of its cluster's blocks, if it is
large), where signatures thin the pairs, full sets confirm them, and only links that join two parts come out.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.llm.common import bit_of, fresh, id_filter, in_filter, join_classes, lean, pinned, read_documents, splitmix
from quietcount.llm.components import components

SHINGLE, HASHES, ROWS = 5, 128, 4
#: Links have 100 * intersection >= LINK * union; signatures that agree in fewer places than LEAST_AGREE of HASHES,
#: five standard deviations below that similarity, are not compared in full.  Most shingles and nodes of a cluster's block, on average.
LINK, LEAST_AGREE, BLOCK, NODES = 75, 72, 500_000, 1024


class Words(dict):
    """64-bit hashes of words, remembered up to a bound."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def shingle_set(text: str | None, words: Words) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles of five words; of all its words, if fewer; none without words."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.zeros(0, dtype=np.uint64)
    h = np.fromiter(map(words.__getitem__, parts), dtype=np.uint64, count=len(parts))
    n = min(SHINGLE, len(h))
    total = np.full(len(h) - n + 1, n, dtype=np.uint64)
    with np.errstate(over="ignore"):
        for i in range(n):
            total = total * np.uint64(0x9E3779B97F4A7C15) + h[i : len(h) - n + 1 + i]
    return np.unique(splitmix(total))


def _hash_family() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20_011)
    a = rng.integers(0, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    return a[:, None], rng.integers(0, 1 << 63, HASHES, dtype=np.uint64)[:, None]


_A, _B = _hash_family()


def signature(shingles: np.ndarray) -> np.ndarray:
    """Minima of multiply-shift hashes (their upper 32 bits) over a non-empty set."""
    low = np.full(HASHES, np.iinfo(np.uint64).max, dtype=np.uint64)
    with np.errstate(over="ignore"):
        for start in range(0, len(shingles), 2048):
            low = np.minimum(low, (shingles[None, start : start + 2048] * _A + _B).min(axis=1))
    return (low >> np.uint64(32)).astype(np.uint32)


def bands(sig: np.ndarray) -> np.ndarray:
    parts = sig.reshape(-1, ROWS).astype(np.uint64)
    key = np.arange(1, len(parts) + 1, dtype=np.uint64)
    for r in range(ROWS):
        key = splitmix(key ^ parts[:, r] << np.uint64(17 if r % 2 else 3)) + parts[:, r]
    return splitmix(key).view(np.int64)


def _node(shingles: np.ndarray) -> int:
    return int.from_bytes(hashlib.md5(shingles.tobytes()).digest()[:8], "big", signed=True)


@lean
def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    words = Words()
    for batch in batches:
        for start in range(0, batch.num_rows, 512):
            part = batch.slice(start, 512)
            n, node, keys = [], [], []
            for text in part.column(1):
                s = shingle_set(text.as_py(), words)
                n.append(len(s))
                node.append(_node(s) if len(s) else None)
                keys.append(bands(signature(s)) if len(s) else np.zeros(0, dtype=np.int64))
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(k) for k in keys])]), pa.int32()), pa.array(np.concatenate(keys)))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(n, pa.int64()), pa.array(node, pa.int64()), lists], ["doc_id", "text_key", "n_shingles", "node", "bands"])


def _facts(docs: DataFrame, wanted: np.ndarray) -> DataFrame:
    """node, sig, shingles of the documents whose id may be wanted."""
    shipped = docs.sparkSession.sparkContext.broadcast(wanted)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words()
        for batch in batches:
            keep = np.flatnonzero(in_filter(shipped.value, batch.column(1).to_numpy()))
            for start in range(0, len(keep), 256):
                node, sig, sets = [], [], []
                for i in keep[start : start + 256]:
                    s = shingle_set(batch.column(0)[int(i)].as_py(), words)
                    if len(s):
                        node.append(_node(s))
                        sig.append(signature(s).view(np.int32))
                        sets.append(s.view(np.int64))
                if node:
                    lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(x) for x in xs])]), pa.int32()), pa.array(np.concatenate(xs))) for xs in (sig, sets)]
                    yield pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), *lists], ["node", "sig", "shingles"])

    known = bit_of(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id", len(wanted) * 64)
    return known.select("text", "_bit").mapInArrow(run, "node long, sig array<int>, shingles array<long>")


def agreement(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """In how many places signatures (rows) of two lists agree."""
    out = np.zeros((len(a), len(b)), dtype=np.uint8)
    for h in range(a.shape[1]):
        out += a[:, h, None] == b[None, :, h]
    return out


def common(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Sizes of intersections of two lists' sets, by products of presence matrices over what at least two sets have."""
    sizes = [len(x) for x in a] + [len(x) for x in b]
    owner = np.repeat(np.concatenate([np.arange(len(a)), np.arange(len(b))]), sizes)
    second = np.repeat(np.arange(len(sizes)) >= len(a), sizes)
    values = np.concatenate([*a, *b])
    order = np.argsort(values, kind="stable")
    values, owner, second = values[order], owner[order], second[order]
    head = np.concatenate([[True], values[1:] != values[:-1]])
    place = np.cumsum(head) - 1
    often = np.bincount(place)[place] > 1
    place, owner, second = (np.cumsum(head & often) - 1)[often], owner[often], second[often]
    out = np.zeros((len(a), len(b)), dtype=np.float32)
    for start in range(0, int(place[-1]) + 1 if len(place) else 0, 2048):
        low, high = np.searchsorted(place, [start, start + 2048])
        at, own, far = place[low:high] - start, owner[low:high], second[low:high]
        x, y = np.zeros((len(a), 2048), dtype=np.float32), np.zeros((len(b), 2048), dtype=np.float32)
        x[own[~far], at[~far]] = 1.0
        y[own[far], at[far]] = 1.0
        out += x @ y.T
    return out.astype(np.int64)


def forest(nodes: np.ndarray, sigs: np.ndarray, sets: list[np.ndarray], side: np.ndarray, least_agree: int = LEAST_AGREE) -> list[tuple[int, int]]:
    """Links that join the parts of a block, or of two blocks (side 0 and 1, compared across only)."""
    order = np.argsort(nodes, kind="stable")
    one = bool((side == side[0]).all())
    left, right = (order, order) if one else (order[side[order] == 0], order[side[order] == 1])
    maybe = agreement(sigs[left], sigs[right]) >= least_agree
    if one:
        maybe &= nodes[left][:, None] < nodes[right][None, :]
    rows, cols = np.flatnonzero(maybe.any(axis=1)), np.flatnonzero(maybe.any(axis=0))
    if not len(rows):
        return []
    left, right, maybe = left[rows], right[cols], maybe[np.ix_(rows, cols)]
    both = common([sets[i] for i in left], [sets[i] for i in right])
    n_left, n_right = np.array([len(sets[i]) for i in left]), np.array([len(sets[i]) for i in right])
    x, y = np.nonzero(maybe & (100 * both >= LINK * (n_left[:, None] + n_right[None, :] - both)))
    parent: dict[int, int] = {}

    def top(n: int) -> int:
        while (up := parent.get(n, n)) != n:
            parent[n] = n = parent.get(up, up)
        return n

    out = []
    for u, v in zip(nodes[left[x]].tolist(), nodes[right[y]].tolist(), strict=True):
        a, b = top(u), top(v)
        if a != b:
            parent[max(a, b)] = min(a, b)
            out.append((u, v))
    return out


def _links(clustered: DataFrame, facts: DataFrame, least_agree: int) -> DataFrame:
    """Links (u, v) inside clusters; `clustered` has node, cluster and n, the node's number of shingles."""
    need = F.greatest(F.ceil(F.sum("n") / F.lit(BLOCK)), F.ceil(F.count(F.lit(1)) / F.lit(NODES)))
    sizes = clustered.groupBy("cluster").agg(need.cast("int").alias("blocks"))
    # a block meets itself and every other, and has its side in each pair
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("own")
    dealt = clustered.join(sizes, "cluster").select("cluster", "node", own, F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    dealt = dealt.select("cluster", F.least("own", "other").alias("a"), F.greatest("own", "other").alias("b"), (F.col("own") > F.col("other")).cast("int").alias("side"), "node")

    def compare(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        nodes, side = table.column("node").to_numpy(), table.column("side").to_numpy()
        sigs = np.stack([x.values.to_numpy() for x in table.column("sig")])
        sets = [x.values.to_numpy() for x in table.column("shingles")]
        found = forest(nodes, sigs, sets, side, least_agree)
        return pa.table({"u": pa.array([u for u, _ in found], pa.int64()), "v": pa.array([v for _, v in found], pa.int64())})

    return dealt.join(facts, "node").groupBy("cluster", "a", "b").applyInArrow(compare, "u long, v long")


def _text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")), text.isNull())


def _labelled(docs: DataFrame, least_agree: int) -> DataFrame:
    """doc_id, text_key, n_shingles, c (a name for the component, null without shingles), component_id of every row."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", _text_key(F.col("text")).alias("text_key"))
    rows = pinned(slim.mapInArrow(_sketch, "doc_id long, text_key long, n_shingles long, node long, bands array<long>"))
    full = rows.filter(F.col("node").isNotNull())
    classes = pinned(full.groupBy("node").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("n_members"), F.first("n_shingles").alias("n")))
    # one row of each node: a null id stands for one only where no member has an id
    reps = full.join(classes.select(F.col("node").alias("of"), "rep"), (F.col("node") == F.col("of")) & F.col("doc_id").eqNullSafe(F.col("rep")), "left_semi")
    keyed = reps.dropDuplicates(["node"]).select("node", F.explode("bands").alias("key"))
    firsts = keyed.groupBy("key").agg(F.min("node").alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("key", "first")
    stars = keyed.join(firsts, "key").filter(F.col("node") != F.col("first")).select(F.col("first").alias("u"), F.col("node").alias("v"))
    clustered = pinned(components(stars).withColumnRenamed("component", "cluster").join(classes.select("node", "rep", "n"), "node"))
    facts = pinned(_facts(docs, id_filter(clustered, "rep", clustered.count())).join(clustered.select("node"), "node", "left_semi").dropDuplicates(["node"]))
    names = components(_links(clustered, facts, least_agree))
    labelled = classes.join(names, "node", "left").withColumn("c", F.coalesce("component", "node"))
    least = labelled.groupBy("c").agg(F.min("rep").alias("component_id"))
    info = pinned(labelled.select("node", "n_members", "c").join(least, "c").select("node", "n_members", "c", "component_id"))
    found = join_classes(full.select("doc_id", "text_key", "n_shingles", "node"), info, "node", rows.count())
    alone = rows.filter(F.col("node").isNull()).select("doc_id", "text_key", "n_shingles", F.lit(None).cast("long").alias("c"), F.col("doc_id").alias("component_id"))
    return found.select("doc_id", "text_key", "n_shingles", "c", "component_id").unionByName(alone)


def near_duplicates(docs: DataFrame, least_agree: int = LEAST_AGREE) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row.

    Null, empty and wordless texts have no shingles and are alone; very long texts count whole.  Rows with equal sets
    are linked whatever their number; each row of a repeated id has the component of its own text.  A null id is never
    a component's name unless all its members have none.  Other columns are ignored.  `least_agree` = 0 compares all
    pairs of a cluster in full, without the signatures.
    """
    found = _labelled(docs, least_agree).select("doc_id", "n_shingles", "component_id")
    return found.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """One row of each component, unchanged, and all rows without words.

    Of a component the row with the least id stays (null ids come last, then the least hash of the text); of rows that
    repeat id and text, any one.
    """
    rows = pinned(_labelled(docs, LEAST_AGREE))
    own, key, met_own, met_key = fresh(docs, "own_id", "text_key", "met_id", "met_key")
    best = rows.filter("c IS NOT NULL").groupBy("c").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_key")).alias("b"))
    best = best.select(F.col("b.doc_id").alias(own), F.col("b.text_key").alias(key)).distinct()
    again = rows.filter("c IS NOT NULL").groupBy(F.col("doc_id").alias(own), F.col("text_key").alias(key)).agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select(own, key)
    again = pinned(best.join(again.withColumnRenamed(own, "same_id"), [key]).filter(F.col(own).eqNullSafe(F.col("same_id"))).select(own, key))
    laid = docs.withColumn(own, F.col("doc_id").cast("long")).withColumn(key, _text_key(F.col("text")))

    def meeting(ids: DataFrame, how: str, rows: DataFrame) -> DataFrame:
        right = ids.select(F.col(own).alias(met_own), F.col(key).alias(met_key))
        return rows.join(right, F.col(own).eqNullSafe(F.col(met_own)) & (F.col(key) == F.col(met_key)), how)

    wordless = rows.filter("c IS NULL").select(F.col("doc_id").alias(own), F.col("text_key").alias(key)).distinct()
    once = meeting(again, "left_anti", meeting(best.unionByName(wordless), "left_semi", laid))
    one = meeting(again, "left_semi", laid).dropDuplicates([own, key])
    return once.unionByName(one).select(*[F.col(f"`{c}`") for c in docs.columns])


def op10_minhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read_documents(spark, sf_dir))


OP10_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
shingles AS (
  SELECT doc_id, w[i:i + 4] AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM words WHERE len(w) >= 5)
  UNION SELECT doc_id, w FROM words WHERE len(w) BETWEEN 1 AND 4),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
shared AS (
  SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS i FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (
  SELECT u, v FROM shared JOIN sizes x ON x.doc_id = u JOIN sizes y ON y.doc_id = v WHERE 100 * i >= 75 * (x.n + y.n - i)),
both_ways AS (SELECT u, v FROM links UNION SELECT v, u FROM links),
reach AS (SELECT doc_id AS u, doc_id AS v FROM documents UNION SELECT r.u, b.v FROM reach r JOIN both_ways b ON r.v = b.u)
SELECT d.doc_id, coalesce(any_value(s.n), 0)::BIGINT AS n_shingles, min(r.v) AS component_id, d.doc_id = min(r.v) AS kept
FROM documents d JOIN reach r ON r.u = d.doc_id LEFT JOIN sizes s ON s.doc_id = d.doc_id GROUP BY d.doc_id
"""
