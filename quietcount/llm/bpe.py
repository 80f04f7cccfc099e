"""Byte-level BPE by merge replay over a block of the corpus.

Texts are cut into pre-tokens; a block's distinct pre-tokens are laid out once as one array of byte tokens with links
to left and right neighbours.  An inverted index maps every mergeable pair (by the rank of its merged token) to the
positions where it stands.  Ranks are replayed from low to high: each takes its positions, merges the ones that still
hold, and files the pairs that the merge made with the touched neighbours under their own ranks.  Documents are then
read off the block's table of words by vectorised gathers, so every distinct word is merged once however often it occurs.

A block is a bounded amount of text from one partition: nothing is shuffled, and a lost task only repeats its blocks.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from quietcount.llm.common import lean, read_documents

_NONE = np.int32(2**31 - 1)


def load_ranks(path: str) -> list[bytes]:
    """Token bytes by id from a rank file (base64 bytes, space, rank)."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    out = [b""] * (max(int(r) for _, r in pairs) + 1)
    for token, rank in pairs:
        out[int(rank)] = base64.b64decode(token)
    return out


def portable_pattern(pattern: str) -> str:
    """The pattern with white space as the Unicode property, as tokenisers in Rust read it."""
    return pattern.replace(r"[^\s", r"[^\p{White_Space}").replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}")


class MergeReplay:
    def __init__(self, tokens: list[bytes]):
        self.tokens = tokens
        ranks = {t: i for i, t in enumerate(tokens) if t}
        self.byte_id = np.array([ranks[bytes([b])] for b in range(256)], dtype=np.int32)
        self.whole = ranks
        n = len(tokens)
        keys, merged = [], []
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                a, b = ranks.get(token[:cut]), ranks.get(token[cut:])
                if a is not None and b is not None:
                    keys.append(a * n + b)
                    merged.append(rank)
        order = np.argsort(np.array(keys, dtype=np.int64))
        self.keys = np.array(keys, dtype=np.int64)[order]
        self.merged = np.array(merged, dtype=np.int32)[order]
        self.n = n
        self.lengths = np.array([len(t) for t in tokens], dtype=np.int64)
        self.bytes = np.frombuffer(b"".join(tokens), dtype=np.uint8)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)])[:-1]

    def pair_ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        wanted = a.astype(np.int64) * self.n + b
        at = np.minimum(np.searchsorted(self.keys, wanted), len(self.keys) - 1)
        return np.where(self.keys[at] == wanted, self.merged[at], _NONE)

    def encode_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all words end to end, and each word's number of ids."""
        sizes = np.array([len(w) for w in words], dtype=np.int64)
        raw = np.frombuffer(b"".join(words), dtype=np.uint8)
        total = len(raw)
        if not total:
            return np.zeros(0, dtype=np.int64), sizes
        token = self.byte_id[raw]
        end = np.cumsum(sizes)
        right = np.arange(1, total + 1, dtype=np.int32)
        right[end[sizes > 0] - 1] = -1
        left = np.arange(-1, total - 1, dtype=np.int32)
        left[(end - sizes)[sizes > 0]] = -1
        has = np.flatnonzero(right >= 0)
        rank = np.full(total, _NONE, dtype=np.int32)
        rank[has] = self.pair_ranks(token[has], token[right[has]])
        index: dict[int, list[np.ndarray]] = {}
        heap: list[int] = []

        def file(at: np.ndarray) -> None:
            """Put positions into the index under the rank of the pair that starts there."""
            at = at[rank[at] < _NONE]
            if not len(at):
                return
            own = rank[at]
            order = np.argsort(own, kind="stable")
            at, own = at[order], own[order]
            cuts = np.flatnonzero(np.diff(own)) + 1
            firsts = own[np.concatenate([[0], cuts])].tolist()
            for r, part in zip(firsts, np.split(at, cuts), strict=True):
                if r in index:
                    index[r].append(part)
                else:
                    index[r] = [part]
                    heapq.heappush(heap, r)

        file(has)
        alive = np.ones(total, dtype=bool)
        while heap:
            r = heapq.heappop(heap)
            parts = index.pop(r)
            at = parts[0] if len(parts) == 1 else np.concatenate(parts)
            at = at[alive[at] & (rank[at] == r)]
            if not len(at):
                continue
            at = np.unique(at) if len(parts) > 1 else np.sort(at)
            if len(at) > 1:  # of pairs that overlap in a chain, the leftmost goes first and blocks the next
                chained = right[at[:-1]] == at[1:]
                if chained.any():
                    place = np.arange(len(at))
                    head = np.concatenate([[True], ~chained])
                    at = at[(place - np.maximum.accumulate(np.where(head, place, 0))) % 2 == 0]
            gone = right[at]
            token[at] = r
            alive[gone] = False
            after = right[gone]
            right[at] = after
            follows = after >= 0
            left[after[follows]] = at[follows]
            rank[at] = _NONE
            rank[at[follows]] = self.pair_ranks(token[at[follows]], token[after[follows]])
            before = left[at]
            led = before >= 0
            rank[before[led]] = self.pair_ranks(token[before[led]], token[at[led]])
            file(np.unique(np.concatenate([at[follows], before[led]])))
        kept = np.flatnonzero(alive)
        counts = np.add.reduceat(alive, (end - sizes)[sizes > 0], dtype=np.int64)
        out = np.zeros(len(words), dtype=np.int64)
        out[sizes > 0] = counts
        return token[kept], out

    def decode(self, ids: np.ndarray) -> np.ndarray:
        """The bytes of ids, end to end."""
        return gather(self.bytes, self.starts[ids], self.lengths[ids])


def gather(values: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Slices of an array end to end."""
    total = int(lengths.sum())
    step = np.ones(total, dtype=np.int64)
    filled = np.flatnonzero(lengths)
    if not total:
        return values[:0]
    starts, lengths = starts[filled], lengths[filled]
    heads = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    step[heads] = starts
    step[heads[1:]] -= starts[:-1] + lengths[:-1] - 1
    return values[np.cumsum(step)]


class BlockCodec:
    """Encodes blocks of texts; the table of words lasts for one block."""

    def __init__(self, tokens: list[bytes], pattern: str):
        self.replay = MergeReplay(tokens)
        self.find = regex.compile(portable_pattern(pattern)).findall

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        codes: dict[str, int] = {}
        known = codes.setdefault
        rows = []
        for text in texts:
            rows.append(np.array([known(w, len(codes)) for w in self.find(text)], dtype=np.int32))
        ids, counts = self.replay.encode_words([w.encode() for w in codes])
        starts = np.cumsum(counts) - counts
        return [gather(ids, starts[row], counts[row]) for row in rows]


def encode_documents(docs: DataFrame, tokens: list[bytes], pattern: str, block_chars: int = 4_000_000, keep_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, ids (binary, little-endian unsigned 32-bit; null unless kept).

    A null or empty text has no tokens and the hashes of no bytes.  Rows are independent, so repeated rows repeat and
    an empty table gives no rows; other columns are ignored.  A text longer than `block_chars` is a block of its own.
    """
    shipped = docs.sparkSession.sparkContext.broadcast((tokens, pattern))  # one vocabulary, whatever the data

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = BlockCodec(*shipped.value)

        def block(ids: list, texts: list) -> pa.RecordBatch:
            n, id_hash, decoded_hash, raw = [], [], [], []
            for row in codec.encode(texts):
                stored = row.astype("<u4").tobytes()
                back = np.frombuffer(stored, dtype="<u4").astype(np.int64)
                n.append(len(row))
                id_hash.append(hashlib.sha256(stored).hexdigest())
                decoded_hash.append(hashlib.sha256(codec.replay.decode(back).tobytes()).hexdigest())
                raw.append(stored if keep_ids else None)
            return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(id_hash, pa.string()), pa.array(decoded_hash, pa.string()), pa.array(raw, pa.binary())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"])

        ids, texts, chars = [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                text = text.as_py() or ""
                if texts and chars + len(text) > block_chars:
                    yield block(ids, texts)
                    ids, texts, chars = [], [], 0
                ids.append(doc_id)
                texts.append(text)
                chars += len(text)
        if texts:
            yield block(ids, texts)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, ids binary")


def public_vocabulary(name: str = "byte_bpe_multi_50k.tiktoken") -> tuple[list[bytes], str]:
    from quietcount import _tokenizer_assets

    return load_ranks(_tokenizer_assets.path(name)), _tokenizer_assets.PATTERN


def op3_merge_replay_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(read_documents(spark, sf_dir), *public_vocabulary(), keep_ids=False).drop("ids")
