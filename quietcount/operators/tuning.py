"""Private choice of the group size, from the noisy sample alone (so it spends no budget).

The estimate of the counts is sorted; every candidate size is scored by the L1 distance that grouping, averaging and
noise would put between that estimate and its release.  Ways to score, which give the same numbers:

* `prefix`: all sizes of any number of columns, by prefix sums of blocks of the sorted estimate, a group costing a
  binary search (the default), or as many steps as its values' ranks have bits where the order is another;
* `explode`: candidates times positions as a plan, for few candidates that are asked for.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_laplace, laplace_array, uniform_array
from quietcount.operators.core import dense_position
from quietcount.operators.grouping import assign
from quietcount.sources.pinning import pinned

OBJECTIVES = ("simulated", "expected")


def candidate_sizes(d: int, delta: int, kind: str | list[int] = "all", growth: float = 0.25) -> list[int] | Column:
    """Sizes to try, as a column of integers."""
    if isinstance(kind, list):
        return F.array(*[F.lit(int(w)) for w in kind])
    if kind == "all":
        return F.sequence(F.lit(1), F.lit(int(d)))
    if kind == "geometric":
        sizes, k = {min(d, delta), d}, 0
        while (w := int((1 + growth) ** k)) <= d:
            sizes.add(w)
            k += 1
        return F.array(*[F.lit(w) for w in sorted(sizes)])
    raise ValueError(f"unknown candidates {kind}")


def sorted_estimate(noisy: DataFrame, factor: float, large: bool = False) -> DataFrame:
    """(run, col_idx, pos, est): columns in order of their noisy sample counts, and what those say of the counts."""
    ranked = dense_position(noisy.select("run", "col_idx", "ts"), [F.col("ts"), F.col("col_idx")], "pos", ["run"], large)
    return ranked.select("run", "col_idx", "pos", (F.col("ts") * F.lit(float(factor))).alias("est"))


def score_explode(estimate: DataFrame, sizes: Column, d: int, delta: int, budget: float, objective: str = "simulated", key: str = "42") -> DataFrame:
    """(run, w, l1) for every candidate: means and one draw for each group, joined back to its positions."""
    laid = estimate.select("run", "pos", "est", F.explode(sizes).alias("w")).withColumn("grp", assign(F.col("pos"), F.col("w"), d))
    scale = F.lit(float(delta)) / (F.lit(float(budget)) * F.col("w"))
    centres = laid.groupBy("run", "w", "grp").agg(F.avg("est").alias("centre"))
    if objective == "simulated":
        centres = centres.withColumn("centre", F.col("centre") + keyed_laplace(key, "tunenoise", scale, F.col("run"), F.col("w"), F.col("grp")))
    gap = F.abs(F.col("centre") - F.col("est"))
    cost = gap if objective == "simulated" else gap + scale * F.exp(-gap / scale)
    return laid.join(centres, ["run", "w", "grp"]).groupBy("run", "w").agg(F.sum(cost).alias("l1"))


class Ordered:
    """L1 distances of ranges of an ascending vector from given centres, a binary search each."""

    def __init__(self, values: np.ndarray):
        self.values, self.prefix = values, np.concatenate([[0.0], np.cumsum(values)])

    def means(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        return (self.prefix[high] - self.prefix[low]) / (high - low)

    def distances(self, low: np.ndarray, high: np.ndarray, centre: np.ndarray) -> np.ndarray:
        cut = np.clip(np.searchsorted(self.values, centre, side="right"), low, high)
        return centre * (cut - low) - (self.prefix[cut] - self.prefix[low]) + (self.prefix[high] - self.prefix[cut]) - centre * (high - cut)

    def near(self, low: np.ndarray, high: np.ndarray, centre: np.ndarray, scale: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where in ranges the values within NEAR scales of the centre begin, and how many they are."""
        first = np.clip(np.searchsorted(self.values, centre - NEAR * scale), low, high)
        return first, np.clip(np.searchsorted(self.values, centre + NEAR * scale, side="right"), first, high) - first

    def tails(self, low: np.ndarray, high: np.ndarray, centre: np.ndarray, scale: np.ndarray, at_once: int = 1 << 16) -> np.ndarray:
        """Sums over ranges of scale * exp(-gap / scale), of the values within NEAR scales of the centre."""
        first, size = self.near(low, high, centre, scale)
        out, some = np.zeros(len(low)), np.flatnonzero(size)
        first, size, centre, scale = first[some], size[some], centre[some], scale[some]
        ends, sums, start = np.cumsum(size), np.zeros(len(some)), 0
        while start < len(some):
            done = int(ends[start - 1]) if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, done + at_once, side="right")))
            n, starts = size[start:stop], ends[start:stop] - size[start:stop] - done
            at = np.repeat(first[start:stop] - starts, n)
            at += np.arange(len(at))
            gap = self.values[at]
            gap -= np.repeat(centre[start:stop], n)
            np.abs(gap, out=gap)
            gap *= np.repeat(-1.0 / scale[start:stop], n)
            sums[start:stop] = np.add.reduceat(np.exp(gap, out=gap), starts)
            start = stop
        out[some] = sums * scale
        return out


class Unordered:
    """The same distances of ranges of a vector in any order, by a wavelet matrix: a step for each bit of the values' ranks.

    Tails cost a step for each value of a range.
    """

    def __init__(self, values: np.ndarray):
        self.values, self.prefix = values, np.concatenate([[0.0], np.cumsum(values)])
        self.distinct, rank = np.unique(values, return_inverse=True)
        self.levels = []
        for bit in reversed(range(len(self.distinct).bit_length())):
            zero = (rank >> bit & 1) == 0
            zeros = np.concatenate([[0], np.cumsum(zero)]).astype(np.int32)
            self.levels.append((bit, zeros, np.concatenate([[0.0], np.cumsum(np.where(zero, values, 0.0))])))
            rank, values = (np.concatenate([x[zero], x[~zero]]) for x in (rank, values))

    means, tails = Ordered.means, Ordered.tails

    def near(self, low: np.ndarray, high: np.ndarray, centre: np.ndarray, scale: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return low, high - low

    def distances(self, low: np.ndarray, high: np.ndarray, centre: np.ndarray) -> np.ndarray:
        below = np.searchsorted(self.distinct, centre, side="right")
        n, total, a, b = np.zeros(len(low), dtype=np.int64), np.zeros(len(low)), low, high
        for bit, zeros, sums in self.levels:
            up, za, zb = (below >> bit & 1) == 1, zeros[a], zeros[b]
            n += np.where(up, zb - za, 0)
            total += np.where(up, sums[b] - sums[a], 0.0)
            a, b = np.where(up, zeros[-1] + a - za, za), np.where(up, zeros[-1] + b - zb, zb)
        return centre * n - total + (self.prefix[high] - self.prefix[low] - total) - centre * (high - low - n)


def score_one(values: np.ndarray, w: int, scale: float) -> float:
    """The expected L1 of one size on values in any order."""
    low = np.arange(max(1, len(values) // w)) * w
    size = np.diff(np.append(low, len(values)))
    gap = np.abs(np.repeat(np.add.reduceat(values, low) / size, size) - values)
    return float((gap + scale * np.exp(-gap / scale)).sum())


def edges(sizes: np.ndarray, d: int, start: int, stop: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each size, the groups that cross the ends of a block of positions: first, end, final, begin.

    `first` and `final` are the groups of the block's first and last position.  If `first` began before the block, it
    ends at `end`, maybe after the block; else `end` is `start`.  If `final` begins in the block and ends after it, it
    does so at `begin`; else `begin` is `stop`.
    """
    last = np.maximum(1, d // sizes) - 1
    first, final = np.minimum(start // sizes, last), np.minimum((stop - 1) // sizes, last)
    end = np.where(first * sizes < start, np.where(first == last, d, (first + 1) * sizes), start)
    on = (final * sizes >= start) & (np.where(final == last, d, (final + 1) * sizes) > stop)
    return first, end, final, np.where(on, final * sizes, stop)


def score_sizes(values: np.ndarray, sizes: np.ndarray, unit: float, objective: str, draw: Callable[[np.ndarray, np.ndarray], np.ndarray], ascending: bool, at_once: int = 300_000, start: int = 0, d: int | None = None, head: np.ndarray | None = None, tail: np.ndarray | None = None) -> np.ndarray:
    """The L1 of each size, `at_once` of their groups at a time; `unit` over a size is the scale of its noise.

    `values` may be a block, from position `start` on, of `d` values.  Groups that cross its ends are counted as far as
    they lie in it, from the centres `head` (of those begun before) and `tail` (of those that go on).
    """
    stop = start + len(values)
    d = stop if d is None else d
    if objective == "expected" and not ascending and len(values) == d:
        return np.array([score_one(values, int(w), unit / w) for w in sizes])
    vector = Ordered(values) if ascending else Unordered(values)

    def cost(low: np.ndarray, high: np.ndarray, centre: np.ndarray, scale: np.ndarray) -> np.ndarray:
        gaps = vector.distances(low, high, centre)
        return gaps if objective == "simulated" else gaps + vector.tails(low, high, centre, scale)

    first, end, final, begin = edges(sizes, d, start, stop)
    inner = first + (end > start)
    groups = final + (begin == stop) - inner
    last, ends, l1 = np.maximum(1, d // sizes) - 1, np.cumsum(groups), np.zeros(len(sizes))
    for at in range(0, int(ends[-1]) if len(ends) else 0, at_once):
        flat = np.arange(at, min(at + at_once, int(ends[-1])))
        place = np.searchsorted(ends, flat, side="right")
        w, grp = sizes[place], flat - (ends - groups)[place] + inner[place]
        low = grp * w - start
        high = np.where(grp == last[place], d - start, low + w)
        centre, scale = vector.means(low, high), unit / w
        if objective == "simulated":
            centre = centre + laplace_array(draw(w, grp), scale)
        l1 += np.bincount(place, weights=cost(low, high, centre, scale), minlength=len(sizes))
    for low, high, centre in ((np.full(len(sizes), start), np.minimum(end, stop), head), (begin, np.full(len(sizes), stop), tail)):
        crossing = np.flatnonzero(high > low)
        for at in range(0, len(crossing), at_once):
            some = crossing[at : at + at_once]
            l1[some] += cost(low[some] - start, high[some] - start, centre[some], unit / sizes[some])
    return l1


def crossing_sums(values: np.ndarray, sizes: np.ndarray, d: int, start: int) -> tuple[np.ndarray, np.ndarray]:
    """Of each size, what a block adds to the sums of the groups that cross its two ends."""
    prefix, stop = np.concatenate([[0.0], np.cumsum(values)]), start + len(values)
    _, end, _, begin = edges(sizes, d, start, stop)
    return prefix[np.minimum(end, stop) - start], prefix[-1] - prefix[begin - start]


def crossing_centres(heads: list[np.ndarray], tails: list[np.ndarray], sizes: np.ndarray, d: int, block: int, unit: float, objective: str, draw: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """From all blocks' crossing sums, the centres of the groups that cross their ends, block by block."""
    bounds = [(k * block, min(d, (k + 1) * block)) for k in range(len(heads))]
    sums, closed = np.zeros(len(sizes)), []
    for (start, stop), head, tail in zip(bounds, heads, tails, strict=True):
        first, end, _, begin = edges(sizes, d, start, stop)
        sums = sums + head
        done = np.flatnonzero((end > start) & (end <= stop))
        w, grp, centre = sizes[done], first[done], np.zeros(len(sizes))
        centre[done] = sums[done] / (end[done] - grp * w)
        if objective == "simulated":
            centre[done] += laplace_array(draw(w, grp), unit / w)
        closed.append(centre)
        sums = np.where(begin < stop, tail, np.where(end > stop, sums, 0.0))
    after, heads, tails = np.zeros(len(sizes)), [], []
    for (start, stop), centre in zip(reversed(bounds), reversed(closed), strict=True):
        end = edges(sizes, d, start, stop)[1]
        tails.append(after)
        after = np.where(end > stop, after, centre)
        heads.append(after)
    return heads[::-1], tails[::-1]


#: So many positions of the vector are held by one task, if they ascend and if not: there each takes 12 bytes more for every bit of ranks.
BLOCK, BLOCK_UNORDERED = 1 << 23, 1 << 21
#: From so many scales on, what the expected objective adds to a gap is less than half the gap's last binary digit.
NEAR = 34.0


def score_prefix(estimate: DataFrame, d: int, delta: int, budget: float, objective: str = "simulated", key: str = "42", ascending: bool = True, part_groups: int = 4_000_000, chunk: int = 1 << 16, block: int | None = None, lot: int = 1 << 17) -> DataFrame:
    """(run, w, l1) of all sizes 1..d.

    Sizes are dealt to tasks, interleaved, and each task gets a block of its run's vector, packed into arrays, whose
    length is checked.  A task draws its groups' noise itself.  All sizes have about d ln d groups, `part_groups` to a
    task; for the expected objective about 12 d**1.5 values lie near their groups' means, 1200 times as many to a task:
    they cost less, and every further task takes a copy of its block to disk.  That objective costs d steps a size
    instead on values in any but ascending order.

    Vectors of up to `block` columns are one block.  Of longer ones, the groups that cross the ends of blocks, for each
    size and block two at most, are put together first: every block adds up its share of their sums, which gives
    their centres, `lot` sizes at a time, which go back to the blocks.  So no task holds more than a block and two
    numbers for each size of its part, or those of a lot for every block.
    """
    block = block or (BLOCK if ascending else BLOCK_UNORDERED)
    blocks, unit = max(1, math.ceil(d / block)), delta / budget
    work = d * (math.log(max(d, 1)) + 1)
    if objective == "expected":
        work += 12 * d**1.5 / 1200 if ascending else d * d / 100
    if blocks > 1:
        work, part_groups = work / blocks + 3 * d, 2 * part_groups
    parts = max(1, min(d, math.ceil(work / part_groups)))
    cells = F.sort_array(F.collect_list(F.struct("pos", "est")))
    place = [F.floor(F.col("pos") / n).cast("int").alias(name) for n, name in ((block, "block"), (chunk, "chunk"))]
    packed = estimate.groupBy("run", *place).agg(cells.getField("est").alias("est"))
    each = F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")
    # by number: tasks are few bytes and much work, and must not be put together
    spread = ["run", "block", "part"] if blocks > 1 else ["part"]
    deal = lambda df: df.repartition(4 * parts * blocks, *spread)

    def sizes_of(part: int) -> np.ndarray:
        return np.arange(part or parts, d + 1, parts)

    def values_of(chunks: pd.DataFrame, at: int) -> np.ndarray:
        est = np.concatenate([np.zeros(0), *chunks.sort_values("chunk")["est"]])
        if len(est) != min(block, d - at * block):
            raise ValueError(f"{len(est)} columns came, not {min(block, d - at * block)}")
        return est

    def draw_of(run: int) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
        return lambda w, grp: uniform_array(key, "tunenoise", np.full(len(w), run), w, grp)

    def score_block(run: int, at: int, part: int, chunks: pd.DataFrame, head: np.ndarray | None = None, tail: np.ndarray | None = None) -> pd.DataFrame:
        sizes = sizes_of(part)
        l1 = score_sizes(values_of(chunks, at), sizes, unit, objective, draw_of(run), ascending, start=at * block, d=d, head=head, tail=tail)
        return pd.DataFrame({"run": run, "w": sizes, "l1": l1})

    if blocks == 1:
        alone = lambda names, chunks: score_block(int(names[0]), 0, int(names[1]), chunks)
        return deal(packed.select("run", "chunk", "est", each)).groupBy("run", "part").applyInPandas(alone, "run int, w int, l1 double")

    shares = math.ceil(parts / 4)  # sums are less work than scores
    lots = lambda part: ((k, sizes_of(part)[k * lot : (k + 1) * lot]) for k in range(math.ceil(len(sizes_of(part)) / lot)))

    def add_up(names: tuple, chunks: pd.DataFrame) -> pd.DataFrame:
        run, at, share = (int(x) for x in names)
        values = values_of(chunks, at)
        out = [(run, at, part, k, *crossing_sums(values, sizes, d, at * block)) for part in range(share, parts, shares) for k, sizes in lots(part)]
        return pd.DataFrame(out, columns=["run", "block", "part", "lot", "head", "tail"])

    def centre(names: tuple, sums: pd.DataFrame) -> pd.DataFrame:
        run, part, k = (int(x) for x in names)
        sums = sums.sort_values("block")
        if list(sums["block"]) != list(range(blocks)):
            raise ValueError(f"{len(sums)} blocks came, not {blocks}")
        heads, tails = crossing_centres(list(sums["head"]), list(sums["tail"]), dict(lots(part))[k], d, block, unit, objective, draw_of(run))
        return pd.DataFrame({"run": run, "block": range(blocks), "part": part, "lot": k, "head": heads, "tail": tails})

    def score(names: tuple, chunks: pd.DataFrame, centres: pd.DataFrame) -> pd.DataFrame:
        run, at, part = (int(x) for x in names)
        centres = centres.sort_values("lot")
        return score_block(run, at, part, chunks, *[np.concatenate(centres[side].to_list()) for side in ("head", "tail")])

    rows, whole = "run int, block int, part int, lot int, head array<double>, tail array<double>", pinned(packed)
    share = F.explode(F.sequence(F.lit(0), F.lit(shares - 1))).alias("share")
    sums = whole.select("run", "block", "chunk", "est", share).repartition(4 * shares * blocks, "run", "block", "share")
    sums = sums.groupBy("run", "block", "share").applyInPandas(add_up, rows)
    centres = sums.repartition(4 * parts, "run", "part", "lot").groupBy("run", "part", "lot").applyInPandas(centre, rows)
    both = [deal(df).groupBy("run", "block", "part") for df in (whole.select("run", "block", "chunk", "est", each), centres)]
    return both[0].cogroup(both[1]).applyInPandas(score, "run int, w int, l1 double").groupBy("run", "w").agg(F.sum("l1").alias("l1"))


def score(estimate: DataFrame, d: int, delta: int, budget: float, candidates: str | list[int] = "all", objective: str = "simulated", strategy: str = "auto", key: str = "42", ascending: bool = True) -> DataFrame:
    """(run, w, l1) of the candidates.  `auto` takes prefix sums for all sizes, however many columns there are."""
    if objective not in OBJECTIVES:
        raise ValueError(f"unknown objective {objective}")
    if strategy == "prefix" or (strategy == "auto" and candidates == "all"):
        return score_prefix(estimate, d, delta, budget, objective, key, ascending)
    return score_explode(estimate, candidate_sizes(d, delta, candidates), d, delta, budget, objective, key)


def choose(scores: DataFrame) -> DataFrame:
    """(run, w): the best size, of equals the smallest."""
    return scores.groupBy("run").agg(F.min_by("w", F.struct("l1", "w")).alias("w"))
