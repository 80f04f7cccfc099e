"""A hierarchical Pitman-Yor language model over words.

Every word of the training part has a restaurant of its own for the words that follow it, and the start of a text has
one.  They share one parent, the restaurant of all words, whose base measure spells a word byte by byte (bigrams of
bytes, learned from the training words), so that it sums to one over all words, seen or not.  Counts come from the
whole training part of the corpus.  Seating is sampled by Gibbs sweeps: for every pair of words, the tables that the
second fills in the first's restaurant are drawn from their conditional law given all other tables, then a word's
tables in the parent given the customers that all contexts send.  Totals of restaurants and of words are aggregated
after every sweep for the next one.  Predictive probabilities use tables averaged over the sweeps that are kept.

A pair that came once fills one table whatever the seating, so only pairs that came again take part in sweeps.  Texts
are read once into blocks with a dictionary each.  Blocks send their distinct pairs as compressed lists, by partition of
the first word (of both words where the first is very frequent), and get the pairs' tables back in the same order.
A partition's pairs stay together as one row of packed arrays; a sweep sends it its words' probabilities and takes back
the words' tables, so what is joined and shuffled is a row for each word of a partition, not for each pair.
Words are 64-bit hashes between blocks.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
import zstandard
from pyspark import Broadcast, TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.llm.common import id_remainder, lean, pinned, read_documents, splitmix, tidy, unpin

#: The end as a word; as the word before, the start.
END = b""
#: Stands between words when they are spelled: no word contains it.
_EDGE = 10
#: Bytes that a word can have, and its end.
_SYMBOLS = 256 - 6 + 1
#: Up to so many customers of a dish their tables are drawn from the exact conditional law; of more customers, laws
#: that lie below SMALL tables hardly depend on the customers any more, and others are nearly normal.
EXACT, SMALL = 1024, 100
#: Weights of seatings in memory at a time.
AT_ONCE = 500_000
#: At most so many words, the most frequent ones, have their pairs spread over partitions by both words.  Their totals go
#: through the driver.
HOT_WORDS = 65_536


def word_hash(word: bytes) -> int:
    x = xxhash.xxh3_64_intdigest(word, seed=7)
    return x - (1 << 64) if x >> 63 else x


def tokens(text: str | None) -> list[bytes]:
    """Words in lower case (A-Z only), then the end."""
    return [*(text or "").encode("utf-8", "surrogatepass").lower().split(), END]


# spelling


def _letters(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Consecutive bytes of all words, each with its edges, as places in a 256 x 256 table, and where words start."""
    raw = np.frombuffer(b"\n" + b"\n".join(words) + b"\n", dtype=np.uint8).astype(np.int32)
    starts = np.concatenate([[0], np.cumsum([len(w) + 1 for w in words])[:-1]]).astype(np.int64)
    return raw[:-1] * 256 + raw[1:], starts


def spelling_table(counts: np.ndarray) -> np.ndarray:
    """Natural logs of the next byte's chances from bigram counts, plus one half each."""
    table = counts.reshape(256, 256) + 0.5
    return np.log(table / (counts.reshape(256, 256).sum(axis=1, keepdims=True) + 0.5 * _SYMBOLS)).ravel()


def spell(words: list[bytes], table: np.ndarray) -> np.ndarray:
    """The base measure of each word."""
    if not words:
        return np.zeros(0)
    pairs, starts = _letters(words)
    return np.exp(np.add.reduceat(table[pairs], starts))


# seating


@functools.lru_cache(maxsize=4)
def stirling(discount: float, most: int) -> list[np.ndarray]:
    """For n customers, logs of the summed weights of all seatings at 1..n tables (generalised Stirling numbers)."""
    rows = [np.zeros(0), np.zeros(1)]
    for n in range(1, most):
        t = np.arange(1, n + 1)
        stay = np.append(rows[n] + np.log(n - t * discount), -np.inf)
        rows.append(np.logaddexp(stay, np.concatenate([[-np.inf], rows[n]])))
    return rows


def _centre(count: np.ndarray, others: np.ndarray, strength: float, discount: float, chance: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mode and standard deviation of the number of tables of many customers.

    The weights of seatings are coefficients of a power series, taken at its saddle point: with x = 1 - exp(-z) there,
    the tables that belong to z and the slope of the log law are explicit, and the slope's root is found by halving.
    """

    def at(z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        grown = -np.expm1(-discount * z) / discount
        t = count * grown / (-np.expm1(-z) * np.exp((1 - discount) * z))
        return t, np.log(grown) - np.log(t) + np.log(np.maximum(chance, 1e-300)) + np.log(strength + discount * (others + t))

    low, high = np.full(len(count), 1e-7), np.full(len(count), 600.0)
    for _ in range(70):
        middle = (low + high) / 2
        above = at(middle)[1] > 0
        low, high = np.where(above, low, middle), np.where(above, middle, high)
    (t0, s0), (t1, s1) = at(low * 0.999), at(low * 1.001)
    return at(low)[0], np.sqrt(np.maximum((t0 - t1) / np.maximum(s1 - s0, 1e-300), 0.0))


def draw_tables(count: np.ndarray, others: np.ndarray, strength: float, discount: float, chance: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """Tables that `count` customers of one dish fill, given the tables of all other dishes of the restaurant.

    chance: the parent's probability of the dish.  Up to EXACT customers a draw follows the conditional law, by the
    weights of all seatings.  Beyond, it follows the law of EXACT customers if few tables are likely, or else a normal
    law at the mode (approximations, tested against the exact law).  Draws depend on seeds only.
    """
    tables = np.minimum(count, 1).astype(np.float64)
    uniform = lambda s: (splitmix(s) >> np.uint64(11)).astype(np.float64) * 2.0**-53
    weights, like = stirling(discount, EXACT), np.minimum(count, EXACT).astype(np.int64)
    large = np.flatnonzero(count > EXACT)
    if len(large):
        mode, spread = _centre(count[large].astype(np.float64), others[large], strength, discount, chance[large])
        far = mode >= SMALL
        at = large[far]
        with np.errstate(over="ignore"):
            u, v = uniform(seed[at]), uniform(seed[at] + np.uint64(0x5DEECE66D))
        normal = np.sqrt(-2 * np.log(np.maximum(u, 1e-300))) * np.cos(2 * np.pi * v)
        tables[at] = np.clip(np.rint(mode[far] + spread[far] * normal), 1, count[at])
        like[at] = 0
    order = np.argsort(like, kind="stable")
    sizes = np.unique(like[like > 1])
    for c, start, stop in zip(sizes.tolist(), np.searchsorted(like[order], sizes), np.searchsorted(like[order], sizes, side="right"), strict=True):
        for begin in range(start, stop, max(1, AT_ONCE // c)):
            at = order[begin : min(stop, begin + max(1, AT_ONCE // c))]
            steps = np.log(strength + discount * (others[at, None] + np.arange(c)[None, :])) + np.log(np.maximum(chance[at, None], 1e-300))
            law = weights[c][None, :] + np.cumsum(steps, axis=1)
            law = np.cumsum(np.exp(law - law.max(axis=1, keepdims=True)), axis=1)
            tables[at] = 1 + (law[:, :-1] < uniform(seed[at])[:, None] * law[:, -1:]).sum(axis=1)
    return tables


@dataclass
class Rates:
    """Discounts and strengths of contexts and of the parent, and the parent's totals."""

    d1: float
    d0: float
    parent_customers: float
    parent_tables: float
    n: int
    s1: float = 1.0
    s0: float = 1.0

    def parent_new(self) -> float:
        return (self.s0 + self.d0 * self.parent_tables) / (self.s0 + self.parent_customers)


# blocks


def _planes(row: np.ndarray) -> bytes:
    """32-bit numbers byte plane by byte plane, packed."""
    return zstandard.ZstdCompressor(level=3).compress(row.astype("<i4").view(np.uint8).reshape(-1, 4).T.tobytes())


def _from_planes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), dtype=np.uint8).reshape(4, -1).T).view("<i4").ravel()


def _long(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, dtype="<i8")


BLOCKS = "block long, doc_id array<long>, held_out array<boolean>, codes binary, words binary, n_tokens long"


@lean
def _blocks(batches: Iterator[pa.RecordBatch], most_chars: int) -> Iterator[pa.RecordBatch]:
    """A row for each block: its documents, their words as codes, and the words by code (the end is code 0)."""
    place = TaskContext.get().partitionId() << 24
    pack = zstandard.ZstdCompressor(level=3).compress

    def row() -> pa.RecordBatch:
        columns = [pa.array([place], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([outs], pa.list_(pa.bool_())), pa.array([_planes(np.concatenate(rows))], pa.binary()), pa.array([pack(b"\n".join(codes))], pa.binary()), pa.array([sum(map(len, rows))], pa.int64())]
        return pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in BLOCKS.split(", ")])

    codes: dict[bytes, int] = {END: 0}
    ids, outs, rows, chars = [], [], [], 0
    for batch in batches:
        for doc_id, out, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            text = text.as_py() or ""
            if rows and chars + len(text) > most_chars:
                yield row()
                place, codes, ids, outs, rows, chars = place + 1, {END: 0}, [], [], [], 0
            known = codes.setdefault
            rows.append(np.array([known(w, len(codes)) for w in tokens(text)], dtype=np.int32))
            ids.append(doc_id)
            outs.append(out)
            chars += len(text)
    if rows:
        yield row()


class Block:
    """A block's arrays, from its row."""

    def __init__(self, codes: bytes, words: bytes, held_out: list[bool]):
        self.codes = _from_planes(codes)
        self.words = zstandard.ZstdDecompressor().decompress(words).split(b"\n")
        self.ends = np.flatnonzero(self.codes == 0) + 1
        self.lengths = np.diff(self.ends, prepend=0)
        self.train = np.repeat(~np.array(held_out, dtype=bool), self.lengths)

    @functools.cached_property
    def hashes(self) -> np.ndarray:
        digest = functools.partial(xxhash.xxh3_64_intdigest, seed=7)
        return np.fromiter(map(digest, self.words), dtype=np.uint64, count=len(self.words)).view(np.int64)

    def in_training(self) -> np.ndarray:
        return np.bincount(self.codes[self.train], minlength=len(self.words))

    def pairs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Codes before and after and times in training of the distinct pairs, and each token's pair."""
        before = np.concatenate([self.codes[-1:], self.codes[:-1]])  # a text's last code is the end, before a word the start
        keys, of_token = np.unique(before * np.int64(len(self.words)) + self.codes, return_inverse=True)
        a, b = np.divmod(keys, len(self.words))
        return a, b, np.bincount(of_token[self.train], minlength=len(keys)), of_token

    def dealt(self, a: np.ndarray, b: np.ndarray, parts: int, hot: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Each pair's partition, and the order by partition and hashes in which pairs are sent."""
        before, after = self.hashes[a], self.hashes[b]
        spread = np.ones(len(a), dtype=np.uint64)
        if len(hot[0]):
            at = np.minimum(np.searchsorted(hot[0], before), len(hot[0]) - 1)
            spread = np.where(hot[0][at] == before, hot[1][at], 1).astype(np.uint64)
        with np.errstate(over="ignore"):
            part = ((splitmix(before.view(np.uint64)) + splitmix(after.view(np.uint64)) % spread) % np.uint64(parts)).astype(np.int32)
        place = np.empty(len(self.words), dtype=np.int64)
        place[np.argsort(self.hashes, kind="stable")] = np.arange(len(self.words))
        if parts * len(self.words) ** 2 < 1 << 63:
            return part, np.argsort((part * np.int64(len(self.words)) + place[a]) * len(self.words) + place[b], kind="stable")
        return part, np.lexsort((place[b], place[a], part))


def _each(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, Block]]:
    for batch in batches:
        for block, held, codes, words in zip(*(batch.column(c) for c in ("block", "held_out", "codes", "words")), strict=True):
            yield block.as_py(), Block(codes.as_py(), words.as_py(), held.as_py())


@lean
def _bigrams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, block in _each(batches):
        known = [w for w, n in zip(block.words, block.in_training(), strict=True) if n]
        counts = np.bincount(_letters(known)[0]) if known else np.zeros(0, dtype=np.int64)
        at = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(counts[at], pa.int64())], ["at", "n"])


def _dictionary(blocks: DataFrame, table: np.ndarray | None) -> DataFrame:
    """word, n, g (times in training and base measure) of the blocks' training words, or block, code, word of all."""
    shipped = blocks.sparkSession.sparkContext.broadcast(table)  # 256 x 256

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name, block in _each(batches):
            n, g = block.in_training(), spell(block.words, shipped.value) if shipped.value is not None else None
            at = np.arange(len(n)) if g is None else np.flatnonzero(n)
            for start in range(0, len(at), 50_000):
                part = at[start : start + 50_000]
                word = pa.array(block.hashes[part])
                if g is None:
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), name)), pa.array(part, pa.int32()), word], ["block", "code", "word"])
                else:
                    yield pa.RecordBatch.from_arrays([word, pa.array(n[part], pa.int64()), pa.array(g[part])], ["after", "n", "g"])

    slim = blocks.select("block", "held_out", "codes", "words")
    return slim.mapInArrow(run, "block long, code int, word long" if table is None else "after long, n long, g double")


# pairs

SENT = "p int, block long, contexts binary, lengths binary, afters binary, code binary, n binary"
PARTS = "contexts binary, place binary, singles binary, afters binary, of_context binary, of_after binary, c binary"
USES = "i int, after long, in_again long, n_again long, twos long"
SPREAD = "before long, customers long, alone long, tables long"
LISTS = "block long, times binary, at binary, context binary, context_customers binary, context_singles binary"
MET = ", ".join(["p int", PARTS, USES, SPREAD, LISTS])


def _table(schema: str, n: int, columns: dict) -> dict:
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary()}
    names = [c.split() for c in schema.split(", ")]
    return {name: pa.array(columns[name], kinds[kind]) if name in columns else pa.nulls(n, kinds[kind]) for name, kind in names}


def _sent(blocks: DataFrame, parts: int, hot: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """Each block's distinct pairs for each partition: contexts, how many pairs each has, and what follows."""
    shipped = blocks.sparkSession.sparkContext.broadcast(hot)  # bounded by HOT_WORDS

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name, block in _each(batches):
            a, b, n, _ = block.pairs()
            part, order = block.dealt(a, b, parts, shipped.value)
            cuts = np.searchsorted(part[order], np.arange(parts + 1))
            for p in np.flatnonzero(np.diff(cuts)):
                own = order[cuts[p] : cuts[p + 1]]
                contexts, lengths = _runs(block.hashes[a[own]])
                afters, code = np.unique(block.hashes[b[own]], return_inverse=True)
                row = {"p": [p], "block": [name], "contexts": [contexts.tobytes()], "lengths": [_planes(lengths)], "afters": [afters.tobytes()], "code": [_planes(code)], "n": [_planes(n[own])]}
                yield pa.RecordBatch.from_pydict(_table(SENT, 1, row))

    return blocks.select("block", "held_out", "codes", "words").mapInArrow(run, SENT)


def _runs(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values and lengths of runs."""
    heads = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]])) if len(values) else np.zeros(0, dtype=np.int64)
    return values[heads], np.diff(np.append(heads, len(values)))


def _stored(schema: str, p: int, contexts: np.ndarray, singles: np.ndarray, place: np.ndarray, afters: np.ndarray, pair: tuple[np.ndarray, np.ndarray], c: np.ndarray) -> list[dict]:
    """A row of one partition's pairs that came again, and a row for each word that they end with.

    pair: each pair's context and word, as places in `contexts` and `afters`.
    """
    of_context, of_after = pair
    row = {"p": [p], "contexts": [contexts.astype("<i8").tobytes()], "place": [_planes(place)], "singles": [_planes(singles)], "afters": [afters.astype("<i8").tobytes()]}
    row |= {"of_context": [_planes(of_context)], "of_after": [_planes(of_after)], "c": [_planes(c)]}
    size = len(afters)
    count = lambda w=None: np.bincount(of_after, weights=w, minlength=size).astype(np.int64)
    uses = {"p": np.full(size, p), "i": np.arange(size), "after": afters, "in_again": count(c), "n_again": count(), "twos": count(c == 2)}
    return [_table(schema, 1, row), _table(schema, size, uses)]


def _merge(hot: np.ndarray):
    """Of one partition's lists: its pairs that came again and their words, contexts that are spread, and each list."""

    def run(table: pa.Table) -> pa.Table:
        lists = sorted(table.to_pylist(), key=lambda r: r["block"])
        p = lists[0]["p"]
        contexts = functools.reduce(np.union1d, (_long(r["contexts"]) for r in lists))
        afters = np.unique(np.concatenate([_long(r["afters"]) for r in lists]))
        asked = [np.searchsorted(contexts, _long(r["contexts"])) for r in lists]
        before = np.concatenate([np.repeat(x, _from_planes(r["lengths"])) for x, r in zip(asked, lists, strict=True)])
        after = np.concatenate([np.searchsorted(afters, _long(r["afters"]))[_from_planes(r["code"])] for r in lists])
        n = np.concatenate([_from_planes(r["n"]) for r in lists])
        sizes = [int(_from_planes(r["lengths"]).sum()) for r in lists]
        keys, pair = np.unique(before * np.int64(len(afters)) + after, return_inverse=True)
        of_pair, v = np.divmod(keys, len(afters))
        c = np.bincount(pair, weights=n, minlength=len(keys)).astype(np.int64)
        again = np.flatnonzero(c > 1)
        k = np.zeros(len(keys), dtype=np.int64)
        k[again] = np.arange(len(again))
        customers = np.bincount(of_pair, weights=c, minlength=len(contexts)).astype(np.int64)
        singles = np.bincount(of_pair[c == 1], minlength=len(contexts))
        out = []
        if len(again):
            place, of_context = np.unique(of_pair[again], return_inverse=True)
            ends, of_after = np.unique(v[again], return_inverse=True)
            out += _stored(MET, p, contexts[place], singles[place], place, afters[ends], (of_context, of_after), c[again])
        named = np.flatnonzero(np.isin(contexts, hot))
        tables = singles + np.bincount(of_pair[again], minlength=len(contexts))
        out.append(_table(MET, len(named), {"before": contexts[named], "customers": customers[named], "alone": singles[named], "tables": tables[named]}))
        ends = np.cumsum(sizes)
        rows = {x: [] for x in ("p", "block", "times", "at", "context", "context_customers", "context_singles")}
        for r, end, size, at in zip(lists, ends, sizes, asked, strict=True):
            own = pair[end - size : end]
            rows["p"].append(p)
            rows["block"].append(r["block"])
            rows["times"].append(_planes(c[own]))
            rows["at"].append(_planes(k[own[c[own] > 1]]))
            rows["context"].append(_planes(at))
            rows["context_customers"].append(customers[at].astype("<i8").tobytes())
            rows["context_singles"].append(_planes(singles[at]))
        out.append(_table(MET, len(lists), rows))
        tidy()
        return pa.concat_tables([pa.table(x) for x in out])

    return run


# sweeps


def _discount(ones: float, twos: float) -> float:
    """From how many dishes came once and twice; held to the open unit interval."""
    return min(0.95, max(0.05, ones / (ones + 2 * twos))) if ones else 0.5


def _gathered(batches: Iterator[pa.RecordBatch], rows: int = 200_000) -> Iterator[pa.Table]:
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held)
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held)


def _turned(turn: int) -> np.uint64:
    with np.errstate(over="ignore"):
        return np.uint64(turn + 1) * np.uint64(0xD1B54A32D192ED03)


SEATED = "p int, tables binary, total binary, after long, before long, more long"


def _seat(rates: Rates, turn: int, keep: bool, spread: Broadcast):
    """One sweep over a partition's pairs: their tables, the tables' sum over the sweeps kept so far, and the tables of
    words and of contexts that are spread over partitions.

    spread: hashes of such contexts, and their tables in all partitions (HOT_WORDS at most).
    """
    d1, s1 = rates.d1, rates.s1

    def run(own: pa.Table, chances: pa.Table) -> pa.Table:
        rows = own.to_pylist()
        part = next(r for r in rows if r["contexts"] is not None)
        held = next((r for r in rows if r["tables"] is not None), None)
        contexts, afters = _long(part["contexts"]), _long(part["afters"])
        of_context, of_after, c = (_from_planes(part[x]) for x in ("of_context", "of_after", "c"))
        t = _from_planes(held["tables"]).astype(np.float64) if held else np.ones(len(c))
        total = _from_planes(held["total"]).astype(np.int64) if held else np.zeros(len(c), dtype=np.int64)
        tables = _from_planes(part["singles"]) + np.bincount(of_context, weights=t, minlength=len(contexts))
        names, sums = spread.value
        hot = np.flatnonzero(np.isin(contexts, names))
        tables[hot] = sums[np.searchsorted(names, contexts[hot])]
        parent = np.zeros(len(afters))
        parent[chances.column("i").to_numpy()] = chances.column("parent").to_numpy()
        filled = np.empty(len(c))
        for start in range(0, len(c), 200_000):
            at = slice(start, start + 200_000)
            u, v = of_context[at], of_after[at]
            with np.errstate(over="ignore"):
                seed = splitmix(splitmix(contexts[u].view(np.uint64)) + afters[v].view(np.uint64) + _turned(turn))
            filled[at] = draw_tables(c[at], np.maximum(tables[u] - t[at], 0), s1, d1, parent[v], seed)
        of_hot = np.bincount(of_context, weights=filled, minlength=len(contexts))[hot].astype(np.int64)
        of_word = np.bincount(of_after, weights=filled, minlength=len(afters)).astype(np.int64)
        p = part["p"]
        state = _table(SEATED, 1, {"p": [p], "tables": [_planes(filled)], "total": [_planes(total + filled.astype(np.int64) if keep else total)]})
        out = [state, _table(SEATED, len(afters), {"after": afters, "more": of_word}), _table(SEATED, len(hot), {"before": contexts[hot], "more": of_hot})]
        tidy()
        return pa.concat_tables([pa.table(x) for x in out])

    return run


def _seat_words(sent: DataFrame, rates: Rates, turn: int) -> DataFrame:
    """after, g, sent, top: tables of words in the parent."""
    d0, s0, tables = rates.d0, rates.s0, rates.parent_tables

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _gathered(batches):
            word, g, customers = (c.to_numpy() for c in part.columns)
            with np.errstate(over="ignore"):
                seed = splitmix(word.view(np.uint64) + _turned(turn))
            top = draw_tables(customers, np.full(len(word), max(0.0, tables - 1)), s0, d0, g, seed)
            yield pa.RecordBatch.from_arrays([pa.array(word), pa.array(g), pa.array(customers), pa.array(top)], ["after", "g", "sent", "top"])

    return sent.select("after", "g", F.col("sent").cast("double").alias("sent")).mapInArrow(run, "after long, g double, sent double, top double")


def _parent(rates: Rates):
    return (F.col("sent") - rates.d0 * F.col("top")) / (rates.s0 + rates.parent_customers) + F.lit(rates.parent_new()) * F.col("g")


def _sums(df: DataFrame, *columns: str) -> list[float]:
    return [float(x or 0) for x in df.agg(*[F.sum(c) for c in columns]).first()]


def _sweeps(parts: DataFrame, uses: DataFrame, spread: dict[int, int], alone: dict[int, int], words: DataFrame, sweeps: int, kept: int) -> tuple[DataFrame, DataFrame, Rates, dict[int, int]]:
    """Of partitions (p, PARTS), their words (p, USES) and all words (after, c, g): the partitions' `total`, tables
    summed over kept sweeps, in the order of their pairs; the words with their parent's probability; rates; and the
    tables of spread contexts, summed alike.

    spread, alone: all tables at first, and those of pairs that came once, of contexts in several partitions.
    """
    of_again = uses.groupBy("after").agg(F.sum("in_again").alias("in_again"), F.sum("n_again").alias("n_again"))
    parted = words.join(of_again, "after", "left").fillna(0, ["in_again", "n_again"])
    parted = pinned(parted.select("after", "c", "g", (F.col("c") - F.col("in_again")).alias("singles"), "n_again"))
    met = lambda n: F.when(F.col("singles") + F.col("n_again") == n, 1)
    columns = parted.withColumn("one", met(1)).withColumn("two", met(2)).withColumn("x", F.lit(1))
    n, ones, word_ones, word_twos, n_words = _sums(columns, "c", "singles", "one", "two", "x")
    pairs, twos = _sums(uses, "n_again", "twos")
    rates = Rates(_discount(ones, twos), _discount(word_ones, word_twos), ones + pairs, n_words, int(n))
    moving = pinned(parted.filter("n_again > 0").select("after", "c", "g", "singles"))
    still = parted.filter("n_again = 0").select("after", "g", F.col("c").alias("sent"))
    uses = uses.select("p", "i", "after")
    parents = moving.select("after", (F.col("c") / F.lit(max(1.0, n))).alias("parent"))
    state, tops, drawn, sums_kept, totals = None, [], [], [], dict.fromkeys(spread, 0)
    for turn in range(sweeps):
        keep = turn >= sweeps - kept
        names = np.array(sorted(spread), dtype=np.int64)
        shipped = parts.sparkSession.sparkContext.broadcast((names, np.array([spread[x] for x in names.tolist()], dtype=np.float64)))
        rows = parts.select("p", *[c.split()[0] for c in PARTS.split(", ")])
        held = state.filter("tables IS NOT NULL").select("p", "tables", "total") if state is not None else rows.limit(0).select("p", F.lit(None).cast("binary").alias("tables"), F.lit(None).cast("binary").alias("total"))
        chances = uses.join(parents, "after").select(F.col("p").alias("of_p"), "i", "parent")
        seated = rows.unionByName(held, allowMissingColumns=True).groupBy("p").cogroup(chances.groupBy("of_p")).applyInArrow(_seat(rates, turn, keep, shipped), SEATED)
        old, state = state, pinned(seated)
        sent = state.filter("after IS NOT NULL").groupBy("after").agg(F.sum("more").alias("more")).join(moving, "after").select("after", "g", (F.col("singles") + F.col("more")).alias("sent"))
        top = pinned(_seat_words(sent, rates, turn))
        rest = _seat_words(still, rates, turn)  # words whose pairs all came once: drawn where they are read
        sums = [x + y for x, y in zip(_sums(top, "sent", "top"), _sums(rest, "sent", "top"), strict=True)]
        if spread:
            now = {r["before"]: r["more"] for r in state.filter("before IS NOT NULL").groupBy("before").agg(F.sum("more").alias("more")).collect()}  # HOT_WORDS at most
            spread = {w: alone[w] + now.get(w, 0) for w in spread}
            totals = {w: x + keep * spread[w] for w, x in totals.items()}
        if old is not None:
            unpin(old)
        if drawn and turn <= sweeps - kept:
            unpin(drawn.pop())  # its probabilities are used, and it isn't one of those that are kept
        drawn.append(top)
        if keep:
            tops += [top, rest]
            sums_kept.append(sums)
        rates.parent_customers, rates.parent_tables = sums
        parents = top.select("after", _parent(rates).alias("parent"))
    rates.parent_customers, rates.parent_tables = (float(x) for x in np.mean(sums_kept, axis=0))
    every = functools.reduce(DataFrame.unionByName, tops)
    mean = every.groupBy("after").agg(F.avg("sent").alias("sent"), F.avg("top").alias("top"))
    facts = pinned(parted.select("after", "c", "g").join(mean, "after").select("after", "c", _parent(rates).alias("parent")))
    unpin(parted, moving, *drawn)
    return state.filter("total IS NOT NULL").select("p", "total"), facts, rates, totals


def _packed(table: pa.Table) -> pa.Table:
    p = table.column("p")[0].as_py()
    before, after, c, singles = (table.column(x).to_numpy() for x in ("before", "after", "c", "singles"))
    contexts, first, of_context = np.unique(before, return_index=True, return_inverse=True)
    afters, of_after = np.unique(after, return_inverse=True)
    stored = _stored(f"p int, {PARTS}, {USES}", p, contexts, singles[first], np.arange(len(contexts)), afters, (of_context, of_after), c)
    return pa.concat_tables([pa.table(x) for x in stored])


@lean
def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for r in batch.to_pylist():
            before, after = _long(r["contexts"])[_from_planes(r["of_context"])], _long(r["afters"])[_from_planes(r["of_after"])]
            yield pa.RecordBatch.from_arrays([pa.array(before), pa.array(after), pa.array(_from_planes(r["total"]).astype(np.float64))], ["before", "after", "total"])


def seatings(again: DataFrame, contexts: DataFrame, words: DataFrame, sweeps: int, kept: int) -> tuple[DataFrame, DataFrame, Rates]:
    """Of pairs that came again (p, before, after, c; all pairs of a word before have one p), their contexts (before,
    singles) and all words (after, c, g): the pairs with `total`, their tables summed over kept sweeps; the words with
    their parent's probability; rates.
    """
    rows = again.select("p", "before", "after", "c").join(contexts.select("before", "singles"), "before")
    stored = pinned(rows.groupBy("p").applyInArrow(_packed, f"p int, {PARTS}, {USES}"))
    parts = stored.filter("contexts IS NOT NULL")
    state, facts, rates, _ = _sweeps(parts, stored.filter("i IS NOT NULL"), {}, {}, words, sweeps, kept)
    pairs = parts.select("p", "contexts", "of_context", "afters", "of_after").join(state, "p").drop("p")
    return pairs.mapInArrow(_unpacked, "before long, after long, total double"), facts, rates


# scores

ANSWERS = "block long, p int, times binary, totals binary, customers binary, tables binary"
SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _answer(kept: int):
    """For every list that a partition got: each pair's times and summed tables, each context's customers and tables."""

    def run(lists: pa.Table, seated: pa.Table) -> pa.Table:
        found = {x: next((r[x] for r in seated.to_pylist() if r[x] is not None), None) for x in ("place", "of_context", "total")}
        of_pair, place, of_context = (_from_planes(found[x]) if found[x] is not None else np.zeros(0, dtype=np.int32) for x in ("total", "place", "of_context"))
        of_place = np.bincount(of_context, weights=of_pair, minlength=len(place)).astype(np.int64)
        rows = {x: [] for x in ("block", "p", "times", "totals", "customers", "tables")}
        for r in lists.to_pylist():
            context = _from_planes(r["context"])
            tables = np.zeros(int(max(context.max(initial=0), place.max(initial=0))) + 1, dtype=np.int64)
            tables[place] = of_place
            rows["block"].append(r["block"])
            rows["p"].append(r["p"])
            rows["times"].append(r["times"])
            rows["totals"].append(_planes(of_pair[_from_planes(r["at"])]))
            rows["customers"].append(r["context_customers"])
            rows["tables"].append((_from_planes(r["context_singles"]).astype(np.int64) * kept + tables[context]).astype("<i8").tobytes())
        return pa.table(_table(ANSWERS, len(rows["p"]), rows))

    return run


def score_documents(docs: DataFrame, held_out_remainder: int = 1, modulus: int = 5, sweeps: int = 4, kept: int = 2, block_chars: int = 16_000_000, part_tokens: int = 2_000_000) -> DataFrame:
    """The columns of the contract for every row: counts, the base score and the model's log10 probability.

    A null or empty text is its end alone; very long texts are one document of one block; repeated rows count and
    score each; an empty table gives no rows; without training rows the spelling alone scores.  Other columns are
    ignored.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (id_remainder("doc_id", modulus) == held_out_remainder).alias("held_out"), "text")
    blocks = pinned(slim.mapInArrow(lambda batches: _blocks(batches, block_chars), BLOCKS))
    spelled = blocks.select("block", "held_out", "codes", "words")
    bigrams = np.zeros(65_536)
    for row in spelled.mapInArrow(_bigrams, "at int, n long").groupBy("at").agg(F.sum("n").alias("n")).collect():  # 65,536 rows at most
        bigrams[row["at"]] = row["n"]
    table = spelling_table(bigrams)
    words = pinned(_dictionary(blocks, table).groupBy("after").agg(F.sum("n").alias("c"), F.max("g").alias("g")))
    all_tokens = int(_sums(blocks, "n_tokens")[0])
    parts, most = max(1, -(-all_tokens // part_tokens)), part_tokens / 4
    frequent = words.filter(F.col("c") > max(most, all_tokens / HOT_WORDS)).select("after", "c").orderBy("after").collect()  # HOT_WORDS at most
    hot = np.array([r["after"] for r in frequent], dtype=np.int64), np.array([-(-r["c"] // most) for r in frequent], dtype=np.int64)
    met = pinned(_sent(blocks, parts, hot).groupBy("p").applyInArrow(_merge(hot[0]), MET))
    several = met.filter("before IS NOT NULL").groupBy("before").agg(*[F.sum(x).alias(x) for x in ("customers", "alone", "tables")]).collect()  # HOT_WORDS at most
    parts_of, first, alone = met.filter("contexts IS NOT NULL"), {r["before"]: r["tables"] for r in several}, {r["before"]: r["alone"] for r in several}
    state, facts, rates, totals = _sweeps(parts_of, met.filter("i IS NOT NULL"), first, alone, words, sweeps, kept)
    spread = {r["before"]: (r["customers"], totals[r["before"]]) for r in several}
    lists = met.filter("block IS NOT NULL").select("p", *[c.split()[0] for c in LISTS.split(", ")])
    seated = parts_of.select("p", "place", "of_context").unionByName(state, allowMissingColumns=True).withColumnRenamed("p", "of_p")
    answers = lists.groupBy("p").cogroup(seated.groupBy("of_p")).applyInArrow(_answer(kept), ANSWERS)
    known = _dictionary(blocks, None).join(facts.select(F.col("after").alias("word"), "c", "parent"), "word")
    known = pinned(known.select(F.col("block").alias("of_block"), "code", "c", "parent"))
    n, v, new_word, s1, d1 = rates.n, facts.count(), rates.parent_new(), rates.s1, rates.d1
    unpin(facts, words)
    right = known.unionByName(answers.withColumnRenamed("block", "of_block"), allowMissingColumns=True)

    def read(left: pa.Table, right: pa.Table) -> pa.Table:
        (row,) = left.to_pylist()
        block = Block(row["codes"], row["words"], row["held_out"])
        of_word = right.select(["code", "c", "parent"]).filter(pa.compute.is_valid(right.column("code")))
        size = len(block.words)
        c, parent = np.zeros(size, dtype=np.int64), new_word * spell(block.words, table)
        code = of_word.column("code").to_numpy()
        c[code] = of_word.column("c").to_numpy()
        parent[code] = of_word.column("parent").to_numpy()
        a, b, _, of_token = block.pairs()
        part, order = block.dealt(a, b, parts, hot)
        cuts = np.searchsorted(part[order], np.arange(parts + 1))
        mass, customers, tables = np.zeros(len(a)), np.zeros(size), np.zeros(size)
        answers = right.select(["p", "times", "totals", "customers", "tables"]).filter(pa.compute.is_valid(right.column("p")))
        for r in (x for part in answers.to_batches(max_chunksize=1) for x in part.to_pylist()):
            own = order[cuts[r["p"]] : cuts[r["p"] + 1]]
            times = _from_planes(r["times"]).astype(np.float64)
            filled = np.minimum(times, 1.0)
            filled[times > 1] = _from_planes(r["totals"]) / kept
            mass[own] = times - d1 * filled
            heads = a[own][np.concatenate([[True], a[own][1:] != a[own][:-1]])]
            customers[heads], tables[heads] = _long(r["customers"]), _long(r["tables"]) / kept
        for i in np.flatnonzero(np.isin(block.hashes, hot[0])):
            if (whole := spread.get(int(block.hashes[i]))) is not None:
                customers[i], tables[i] = whole[0], whole[1] / kept
        # by pair, of which there are fewer than tokens
        chance = mass / (s1 + customers)[a] + ((s1 + d1 * tables) / (s1 + customers))[a] * parent[b]
        del part, order, mass, a, b, of_word, answers
        starts = block.ends - block.lengths
        add = lambda x: np.add.reduceat(x, starts)
        base = np.log10((c + 0.5) / (n + 0.5 * (v + 1)))[block.codes]
        columns = [row["doc_id"], row["held_out"], block.lengths, add((c[block.codes] > 0).astype(np.int64)), np.full(len(starts), n), add(base), add(np.log10(chance)[of_token])]
        tidy()
        return pa.table([pa.array(x) if not isinstance(x, list) else pa.array(x, t) for x, t in zip(columns, (pa.int64(), pa.bool_(), *[None] * 5), strict=True)], names=[x.split()[0] for x in SCORES.split(", ")])

    return blocks.groupBy("block").cogroup(right.groupBy("of_block")).applyInArrow(read, SCORES)


def perplexity(scored: DataFrame) -> DataFrame:
    """By part of the corpus: perplexity per token of the model and of the base."""
    power = lambda c: F.pow(F.lit(10.0), -F.sum(c) / F.sum("n_tokens"))
    return scored.groupBy("held_out").agg(power("score").alias("perplexity"), power("base_score").alias("base_perplexity"))


def op8_pitman_yor_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(read_documents(spark, sf_dir))
