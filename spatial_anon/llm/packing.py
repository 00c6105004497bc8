"""Order-preserving packing of token streams into sequences by dynamic programming.

The documents of a partition form one stream of tokens, in order. A sequence is a stretch of at
most `length` tokens between two cuts. Cuts are free at document ends, cost little at sentence
ends and more elsewhere; a sequence costs its padding. With S the stream position of a cut,

    best(j) = penalty(j) + length - S(j) + min over S(i) >= S(j) - length of best(i) + S(i),

a minimum over a sliding window that a monotone queue yields in amortised constant time. Sequences
whose fill is a power of two are not padded; cuts at these few distances are looked up besides.
"""

from __future__ import annotations

import zlib
from array import array
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import thrifty

LENGTH = 2048
END = 1
#: Costs in tokens of padding.
SENTENCE_PENALTY = 4.0
TOKEN_PENALTY = 32.0
#: Tokens whose cuts are chosen together, and words kept with their ids.
BLOCK_TOKENS = 1 << 17
CACHE_WORDS = 100_000

# White space besides blank and line feed.
_RARE_SPACE = "\t\r\x0b\x0c\x1c\x1d\x1e\x1f\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"


def _byte_of() -> dict[str, int]:
    """Byte spelt by each character of a byte-level vocabulary: printable ones by themselves, the rest from U+0100 on."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in shown)}


class Encoder:
    """Token ids of whole texts, with the ids of space-separated pieces kept.

    The vocabulary's pre-tokeniser never joins what a single space separates, so a text without
    runs of white space, and none at its ends, is encoded piece by piece. New pieces go to a faster
    engine over the same ranks if it agrees with the tokenizer on a probe. A text that holds one of
    the vocabulary's added tokens is left to the tokenizer as a whole, which gives that token's id.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.added = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.kept: dict[str, bytes] = {}
        vocab = self.whole.get_vocab()
        size = max(vocab.values()) + 1
        self.ends, self.starts, self.blank = (np.zeros(size, bool) for _ in range(3))
        for token, i in vocab.items():
            self.ends[i] = token[-1:] in ".!?\u010a"  # U+010A spells a line feed, U+0120 a blank
            self.blank[i] = token[:1] == "\u0120"
            self.starts[i] = token[:1] in "\u0120\u010a" or token == "\u010a"
        self.fast = self._fast(vocab)

    def _fast(self, vocab: dict[str, int]):
        import tiktoken
        from spatial_anon._tokenizer_assets import PATTERN

        byte = _byte_of()
        try:
            ranks = {bytes(map(byte.__getitem__, t)): i for t, i in vocab.items() if t not in self.added}
            found = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
            probe = "".join(map(chr, range(9, 1200))) + " Of the étaient schön it's 12,345.67  \n\n x\r\n\ty !!!"
            return found if found(probe) == self.whole.encode(probe, add_special_tokens=False).ids else None
        except (KeyError, ValueError):
            return None

    def _ids(self, text: str) -> bytes:
        found = self.fast(text) if self.fast else self.whole.encode(text, add_special_tokens=False).ids
        return array("I", found).tobytes()

    def _pieces(self, words: list[str]) -> Iterator[bytes]:
        """Ids of each word with a blank before it; encoded at once, as only a word's first token begins with a blank."""
        ids = self._ids(" " + " ".join(words))
        at = (4 * np.flatnonzero(self.blank[np.frombuffer(ids, "<u4")])).tolist()
        if len(at) != len(words):
            return (self._ids(" " + w) for w in words)
        return (ids[a:b] for a, b in zip(at, [*at[1:], len(ids)], strict=True))

    def encode(self, text: str) -> np.ndarray:
        if not text:
            return np.empty(0, "<u4")
        if any(map(text.__contains__, self.added)):
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4")
        words = text.count(" ") + text.count("\n")
        if not words or len(text.split()) != words + 1 or any(map(text.__contains__, _RARE_SPACE)):
            return np.frombuffer(self._ids(text), "<u4")
        first, *rest = text.split(" ")
        kept = self.kept
        if len(kept) > CACHE_WORDS:
            kept.clear()
        new = list(set(rest).difference(kept))
        if new:
            kept.update(zip(new, self._pieces(new), strict=True))
        return np.frombuffer(self._ids(first) + b"".join(map(kept.__getitem__, rest)), "<u4")


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def choose_cuts(positions: np.ndarray, penalties: np.ndarray, length: int = LENGTH) -> list[int]:
    """Indices of the cuts of a cheapest division of a stream, the first and the last included.

    positions ascend and no two neighbours lie more than `length` apart. Ties go to the longer sequence.
    """
    pos = positions.tolist()
    pen = penalties.tolist()
    n = len(pos)
    # Cuts a power of two before each cut: they end sequences without padding.
    near: dict[int, list[int]] = {}
    for b in range(length.bit_length()):
        at = np.searchsorted(positions, positions - (1 << b))
        hit = np.flatnonzero(positions[at] == positions - (1 << b))
        for j, i in zip(hit.tolist(), at[hit].tolist(), strict=True):
            near.setdefault(j, []).append(i)
    best = [0.0] * n
    back = [0] * n
    queue: deque[int] = deque([0])
    value = [pos[0]] + [0.0] * (n - 1)
    for j in range(1, n):
        here = pos[j]
        while pos[queue[0]] < here - length:
            queue.popleft()
        i = queue[0]
        cost = length - here + value[i]
        if j in near:
            for x in near[j]:  # from short to long, so that ties go to the longer sequence
                if best[x] <= cost:
                    cost, i = best[x], x
        best[j] = cost + pen[j]
        back[j] = i
        value[j] = best[j] + here
        while queue and value[queue[-1]] > value[j]:
            queue.pop()
        queue.append(j)
    cuts = [n - 1]
    while cuts[-1]:
        cuts.append(back[cuts[-1]])
    return cuts[::-1]


def _sentence_cuts(ids: np.ndarray, enc: Encoder) -> np.ndarray:
    """Token places right after the ends of sentences."""
    return np.flatnonzero(enc.ends[ids[:-1]] & enc.starts[ids[1:]]) + 1


def pack_partition(rows: Iterator[tuple[int | None, str | None]], path: str, base: int, length: int = LENGTH) -> Iterator[tuple]:
    """Pieces of the documents of one partition, in order: the rows of pack()."""
    enc = encoder(path)
    step = max(1, min(128, length // 16))
    docs: list[list] = []  # doc_id, ids, tokens of it that are placed already
    cuts: list[np.ndarray] = []
    costs: list[np.ndarray] = []
    total = 0
    sequence = base

    def solve(last: bool) -> Iterator[tuple]:
        nonlocal docs, cuts, costs, total, sequence
        if not total:
            return
        at = np.concatenate([np.zeros(1, np.int64), *cuts])
        cost = np.concatenate([np.zeros(1), *costs])
        chosen = choose_cuts(at, cost, length)
        if not last and len(chosen) > 2:
            chosen = chosen[:-2]  # what the last sequences hold is packed again with what follows
        elif not last:
            return
        d, inside = 0, 0
        for a, b in zip(chosen[:-1], chosen[1:], strict=True):
            left, offset = int(at[b] - at[a]), 0
            while left:
                doc_id, ids, placed, whole = docs[d]
                take = min(left, len(ids) - inside)
                piece = ids[inside : inside + take]
                yield doc_id, placed + inside, take, zlib.crc32(piece.tobytes()), whole, sequence, offset
                left, offset, inside = left - take, offset + take, inside + take
                if inside == len(ids):
                    d, inside = d + 1, 0
            sequence += 1
        end = int(at[chosen[-1]])
        docs = docs[d:]
        if inside:
            docs[0] = [docs[0][0], docs[0][1][inside:], docs[0][2] + inside, docs[0][3]]
        rest = at > end
        cuts, costs, total = [at[rest] - end], [cost[rest]], total - end

    for doc_id, text in rows:
        text = text or ""
        body = enc.encode(text)
        ids = np.append(body, np.uint32(END)).astype("<u4")
        n = len(ids)
        marks = np.full(n + 1, np.inf)
        if n > 1:
            marks[_sentence_cuts(body, enc)] = SENTENCE_PENALTY
        marks[0] = np.inf
        marks[n] = 0.0
        # Any token may end a sequence, at a price; few places suffice where sentences are short.
        soft = np.flatnonzero(np.isfinite(marks))
        gap = np.diff(np.concatenate(([0], soft)))
        far = gap > 2 * step
        for s, g in zip(soft[far], gap[far], strict=True):
            marks[np.arange(s - g + step, s, step)] = TOKEN_PENALTY
        place = np.flatnonzero(np.isfinite(marks))
        cuts.append(place + total)
        costs.append(marks[place])
        docs.append([doc_id, ids, 0, n])
        total += n
        if total >= BLOCK_TOKENS:
            yield from solve(False)
    yield from solve(True)


_OUT = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])


def _packing(path: str, length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        def rows() -> Iterator[tuple]:
            for batch in batches:
                yield from zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)

        held: list[tuple] = []
        for piece in pack_partition(rows(), path, TaskContext.get().partitionId() << 40, length):
            held.append(piece)
            if len(held) >= 20_000:
                yield pa.record_batch([pa.array(list(c), t.type) for c, t in zip(zip(*held, strict=True), _OUT, strict=True)], schema=_OUT)
                held = []
        if held:
            yield pa.record_batch([pa.array(list(c), t.type) for c, t in zip(zip(*held, strict=True), _OUT, strict=True)], schema=_OUT)

    return run


def pack(docs: DataFrame, path: str, length: int = LENGTH) -> DataFrame:
    """Pieces of documents in sequences: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Each document is its ids by the tokenizer at `path` and then id 1; null texts count as empty.
    Partitions are packed as they are read, in order, without a shuffle; sequence_id counts from
    the partition's number in its high bits. Repeated rows are packed each. Extra columns are ignored.
    """
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(
        thrifty(_packing(path, length)), "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
    )
