"""Exact Jaccard self-join of documents on word shingles, by token-combination prefixes.

A document is the set of 64-bit hashes of its distinct 5-word shingles. All sets are ordered alike:
rare shingles first, then frequent ones, each class by hash. Two sets that reach the threshold share
k shingles among the first n - o + k of each, where o bounds their overlap from below. Rare shingles
of these prefixes are indexed one by one. Frequent shingles are dealt into G classes by hash; among
G + 1 shared ones two fall in one class, so that with prefixes extended to k = G + 1 pairs of frequent
shingles of one class are index keys. Candidates are verified on whole sets.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged, thrifty

SHINGLE = 5
#: A shingle is called frequent if tasks together report it in so many texts, or in more where too
#: many would be: which ones are called so decides the work, never the result.
FREQUENT = 6
MAX_FREQUENT = 1 << 22
#: Classes of frequent shingles, and the set size up to which each shingle is a key by itself.
CLASSES = 32
SINGLES_UP_TO = 60
#: Bits of the filters sent to all tasks; fixed, whatever the input.
FILTER_BITS = 1 << 27
#: Keys with more members than this first link members to a few of them only.
WHOLE_KEY = 8
#: Bits of the bitmaps that rule out pairs: those that compare many sets at once, and the longest.
MARK_BITS = 1024
MAX_MARK_BITS = 1 << 16

#: Members of a key that one task compares with one another; larger keys are dealt to several by blocks.
BLOCK = 4096
#: Bytes of text hashed at once, shingles counted at once, sets remembered by a task: bounds of its memory.
HASH_BYTES = 1 << 19
COUNT_SHINGLES = 2_000_000
SEEN = 100_000
RUN_ROWS = 500_000

_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(33))) * _U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> _U(33))) * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


#: Odd base of the polynomial hash of a word's bytes, its inverse and the powers of both, all modulo 2**64.
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 2**64)
_STEP = _U(0x2545F4914F6CDD1D)
_BYTE = _mix(np.arange(256, dtype=_U) + _U(0x51ED270B))
_BYTE[65:91] = _BYTE[97:123]  # A-Z count as a-z
_BLANK = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, _U)
    out[0] = 1
    return np.multiply.accumulate(out)


_UP, _DOWN = _powers(_BASE, HASH_BYTES), _powers(_INVERSE, HASH_BYTES)


def _word_sums(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and polynomial sums of the words of at most HASH_BYTES bytes; no word spans a bound."""
    word = ~_BLANK[data]
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1]
    last[:-1] &= ~word[1:]
    inner = bounds[(bounds > 0) & (bounds < len(data))]
    first[inner] = word[inner]
    last[inner - 1] = word[inner - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    sums = np.empty(len(data) + 1, _U)
    sums[0] = 0
    np.cumsum(_BYTE[data] * _UP[: len(data)], out=sums[1:])
    return starts, ends, (sums[ends] - sums[starts]) * _DOWN[starts]


def _finished(sums: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    return _mix(sums + lengths.astype(_U) * _STEP)


def _long_words(data: np.ndarray) -> np.ndarray:
    """Word hashes of one text of any length, in pieces; words that go on in the next piece are put together."""
    out = []
    held, size = 0, 0  # sum and length of a word that reaches the end of the piece before
    for at in range(0, len(data), HASH_BYTES):
        piece = data[at : at + HASH_BYTES]
        starts, ends, sums = _word_sums(piece, np.empty(0, np.int64))
        lengths = ends - starts
        if size and not (len(starts) and starts[0] == 0):
            out.append(_finished(np.array([held], _U), np.array([size])))
            held, size = 0, 0
        elif size:
            sums[0] = _U((held + int(sums[0]) * pow(_BASE, size, 2**64)) % 2**64)
            lengths[0] += size
            held, size = 0, 0
        if len(ends) and ends[-1] == len(piece):
            held, size = int(sums[-1]), int(lengths[-1])
            sums, lengths = sums[:-1], lengths[:-1]
        out.append(_finished(sums, lengths))
    if size:
        out.append(_finished(np.array([held], _U), np.array([size])))
    return np.concatenate(out) if out else np.empty(0, _U)


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))]


def _few_words(words: np.ndarray) -> np.ndarray:
    """The one shingle of a text with fewer words than a shingle has."""
    out = words[:1]
    for w in words[1:]:
        out = _mix(out * _STEP + w)
    return _mix(out + _U(len(words)))


def _shingles(words: np.ndarray) -> np.ndarray:
    """Hash of the SHINGLE words from each place on."""
    n = max(0, len(words) - SHINGLE + 1)
    out = words[:n].copy()
    for j in range(1, SHINGLE):
        out = out * _STEP + words[j : j + n]
    return _mix(out)


def _sets_of(data: np.ndarray, offsets: np.ndarray) -> Iterator[np.ndarray]:
    """Sorted distinct shingle hashes of each text, text i being data[offsets[i]:offsets[i + 1]]."""
    i, n = 0, len(offsets) - 1
    none = np.empty(0, _U)
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + HASH_BYTES, "right")) - 1)
        part = data[offsets[i] : offsets[j]]
        if len(part) > HASH_BYTES:
            words = _long_words(part)
            ends = np.array([len(words)])
        else:
            bounds = offsets[i : j + 1] - offsets[i]
            starts, stops, sums = _word_sums(part, bounds)
            words = _finished(sums, stops - starts)
            ends = np.searchsorted(starts, bounds[1:])
        grams = _shingles(words)
        at = 0
        for end in ends.tolist():
            if end - at >= SHINGLE:
                yield _distinct(grams[at : end - SHINGLE + 1])
            elif end > at:
                yield _few_words(words[at:end])
            else:
                yield none
            at = end
        i = j


def shingle_set(data: bytes) -> np.ndarray:
    """Sorted distinct shingle hashes of a UTF-8 text: words part at ASCII blanks, A-Z count as a-z."""
    return next(_sets_of(np.frombuffer(data, np.uint8), np.array([0, len(data)])))


def _signature(s: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set."""
    with np.errstate(over="ignore"):
        a, b = _mix(s ^ _U(0x1234567)).sum(dtype=_U), _mix(s ^ _U(0xABCDEF0123)).sum(dtype=_U)
    return int(np.int64(a.astype(np.int64))), int(np.int64(b.astype(np.int64)))


def _sets(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    column = pc.fill_null(batch.column(batch.schema.get_field_index("text")).cast(pa.large_binary()), b"")
    if not len(column):
        return
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8)
    data = np.frombuffer(data, np.uint8) if data and data.size else np.empty(0, np.uint8)
    yield from enumerate(_sets_of(data, offsets))


def _signed(x) -> np.ndarray:
    return np.asarray(x, _U).view(np.int64)


def _task_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of documents (kind 0), and shingles that at least two texts of a stretch hold (kind 1)."""
    schema = pa.schema([("kind", pa.int32()), ("doc_id", pa.int64()), ("n", pa.int64()), ("sa", pa.int64()), ("sb", pa.int64())])
    held: list[np.ndarray] = []
    seen: set[tuple[int, int]] = set()
    size = 0

    def frequent() -> pa.RecordBatch:
        token, count = np.unique(np.concatenate(held), return_counts=True) if held else (np.empty(0, _U), np.empty(0, int))
        token, count = token[count > 1], count[count > 1]
        k = len(token)
        return pa.record_batch([pa.array(np.ones(k, np.int32)), pa.array(_signed(token)), pa.array(count.astype(np.int64)), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64())], schema=schema)

    for batch in batches:
        ids, n, sa, sb = batch.column(batch.schema.get_field_index("doc_id")).to_pylist(), [], [], []
        for _, s in _sets(batch):
            a, b = _signature(s)
            n.append(len(s))
            sa.append(a)
            sb.append(b)
            if len(s) and (a, b) not in seen:
                if len(seen) >= SEEN:
                    seen.clear()
                seen.add((a, b))
                held.append(s)
                size += len(s)
        yield pa.record_batch([pa.array(np.zeros(len(ids), np.int32)), pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(sa, pa.int64()), pa.array(sb, pa.int64())], schema=schema)
        if size > COUNT_SHINGLES:
            yield frequent()
            held, seen, size = [], set(), 0
    yield frequent()


def _in_filter(filt: np.ndarray, values: np.ndarray) -> np.ndarray:
    at = _mix(values) & _U(len(filt) * 8 - 1)
    return (filt[(at >> _U(3)).astype(np.int64)] >> (at & _U(7)).astype(np.uint8)) & 1 > 0


def index_entries(s: np.ndarray, frequent: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of a set (sorted by hash) and whether the set may be the smaller one under them.

    frequent: mask over s. For a pair with sizes nx <= ny the overlap is at least 8/9 nx and
    4/5 ny, so the smaller set needs a shorter prefix than the larger one.
    """
    n = len(s)
    order = np.concatenate((s[~frequent], s[frequent]))
    rare = n - int(frequent.sum())
    o_small, o_large = -(-8 * n // 9), -(-4 * n // 5)
    keys, small = [], []
    if n <= SINGLES_UP_TO:
        p = n - o_large + 1
        keys.append(order[:p])
        small.append(np.arange(p) < n - o_small + 1)
    if 5 * n >= 4 * SINGLES_UP_TO:
        k = CLASSES + 1
        far = min(n, n - o_large + k)
        if rare >= far:  # no frequent shingle in sight: the plain prefix is enough
            if n > SINGLES_UP_TO:
                p = n - o_large + 1
                keys.append(order[:p])
                small.append(np.arange(p) < n - o_small + 1)
        else:
            near = min(n, n - o_small + k)
            keys.append(order[: min(rare, far)])
            small.append(np.arange(min(rare, far)) < near)
            common = order[rare:far]
            inner = np.arange(rare, far) < near
            group = common >> _U(7) & _U(CLASSES - 1)
            for c in range(CLASSES):
                own = np.flatnonzero(group == c)
                if len(own) > 1:
                    i, j = np.triu_indices(len(own), 1)
                    # Hash order within a class is the same in all sets.
                    keys.append(_mix(common[own[i]] * _U(0x2545F4914F6CDD1D) + common[own[j]]))
                    small.append(inner[own[i]] & inner[own[j]])
    key, flag = np.concatenate(keys), np.concatenate(small)
    if len(keys) > 1:  # a key met twice counts once
        best = np.lexsort((~flag, key))
        key, flag = key[best], flag[best]
        new = np.concatenate(([True], key[1:] != key[:-1]))
        key, flag = key[new], flag[new]
    return key, flag


def _entry_batches(filter_bytes: bytes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filt = np.frombuffer(filter_bytes.value, np.uint8)
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            out: list[list[np.ndarray]] = [[], [], [], []]
            for _, s in _sets(batch):
                if not len(s):
                    continue
                sig = _signature(s)
                if sig in seen:
                    continue
                if len(seen) >= SEEN:
                    seen.clear()
                seen.add(sig)
                keys, small = index_entries(s, _in_filter(filt, s))
                m = len(keys)
                for column, x in zip(out, (_signed(keys), np.full(m, sig[0]), np.full(m, sig[1]), (2 * len(s) + small).astype(np.int32)), strict=True):
                    column.append(x)
            if out[0]:
                yield pa.record_batch([pa.array(np.concatenate(x)) for x in out], names=["key", "sa", "sb", "ns"])

    return run


_PAIR = pa.schema([("kind", pa.int32()), ("key", pa.int64()), ("a1", pa.int64()), ("a2", pa.int64()), ("an", pa.int32()), ("b1", pa.int64()), ("b2", pa.int64()), ("bn", pa.int32()), ("small", pa.bool_())])


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Table, int | None]]:
    """Batches re-cut so that no key is split between two of them, but for keys with more than RUN_ROWS rows.

    Such a key comes in parts, each with the last row of the part before; it is named with them.
    """
    rest: pa.Table | None = None
    large: int | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        key = t.column("key").to_numpy()
        first_of_last = int(np.searchsorted(key, key[-1]))
        if first_of_last == 0 and rest is not None and rest.column("key")[0].as_py() == key[-1]:
            rest = pa.concat_tables([rest, t])
            if rest.num_rows > RUN_ROWS:
                large = int(key[-1])
                yield rest, large
                rest = rest.slice(rest.num_rows - 1).combine_chunks()
            continue
        head = t.slice(0, first_of_last)
        done = pa.concat_tables([rest, head]) if rest is not None else head
        if done.num_rows:
            yield done, large
        large = None
        rest = t.slice(first_of_last)
    if rest is not None and rest.num_rows:
        yield rest, large


def _allowed(n: np.ndarray, small: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Pairs whose sizes allow the threshold and whose smaller member stands in the index."""
    ni, nj = n[i].astype(np.int64), n[j].astype(np.int64)
    sizes = 5 * np.minimum(ni, nj) >= 4 * np.maximum(ni, nj)
    return sizes & np.where(ni < nj, small[i], np.where(nj < ni, small[j], small[i] | small[j]))


def _candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs under keys with few members (kind 0); for larger ones links to some members and the members (kind 1)."""
    for t, large in _runs(batches):
        key, ns = t.column("key").to_numpy(), t.column("ns").to_numpy()
        sa, sb = t.column("sa").to_numpy(), t.column("sb").to_numpy()
        # Sorted by key, size, set: drop what tasks sent of the same set.
        new = np.concatenate(([True], (key[1:] != key[:-1]) | (sa[1:] != sa[:-1]) | (sb[1:] != sb[:-1])))
        key, ns, sa, sb = key[new], ns[new], sa[new], sb[new]
        n, small = ns >> 1, (ns & 1).astype(bool)
        start = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        count = np.diff(np.append(start, len(key)))
        left, right, hot = [], [], []
        part = key[start] == large if large is not None else np.zeros(len(start), bool)
        for size in range(2, WHOLE_KEY + 1):
            s = start[(count == size) & ~part]
            if len(s):
                i, j = np.triu_indices(size, 1)
                left.append((s[:, None] + i).ravel())
                right.append((s[:, None] + j).ravel())
        many = (count > WHOLE_KEY) | part
        for s, c, of_large in zip(start[many], count[many], part[many], strict=True):
            own = np.arange(s, s + c)
            if not of_large and not small[own].any():
                continue
            hot.append(own)
            # Leaders differ by key; neighbours in size are likely partners.
            lead = s + int(key[s]) % c
            left += [own, own[:-1]]
            right += [np.full(c, lead), own[1:]]
        if left:
            i, j = np.concatenate(left), np.concatenate(right)
            ok = _allowed(n, small, i, j) & (i != j)
            i, j = i[ok], j[ok]
            swap = (sa[i] > sa[j]) | ((sa[i] == sa[j]) & (sb[i] > sb[j]))
            i, j = np.where(swap, j, i), np.where(swap, i, j)
            _, first = np.unique(np.stack((sa[i], sa[j])), axis=1, return_index=True) if len(i) else (None, np.empty(0, int))
            i, j = i[first], j[first]
            k = len(i)
            if k:
                yield pa.record_batch([pa.array(np.zeros(k, np.int32)), pa.nulls(k, pa.int64()), *map(pa.array, (sa[i], sb[i], n[i], sa[j], sb[j], n[j])), pa.nulls(k, pa.bool_())], schema=_PAIR)
        if hot:
            i = np.concatenate(hot)
            k = len(i)
            yield pa.record_batch([pa.array(np.ones(k, np.int32)), *map(pa.array, (key[i], sa[i], sb[i], n[i])), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int32()), pa.array(small[i])], schema=_PAIR)


def _mark(s: np.ndarray) -> bytes:
    """Bitmap of a set: bit b tells whether an odd number of its shingles fall on b. A bit or more for each shingle."""
    bits = MARK_BITS
    while bits < min(len(s), MAX_MARK_BITS):
        bits *= 2
    at = (s >> _U(20) & _U(bits - 1)).astype(np.int64)
    return np.packbits((np.bincount(at, minlength=bits) & 1).astype(bool), bitorder="little").tobytes()


def _folded(mark: np.ndarray, words: int) -> np.ndarray:
    """The bitmap of the same set with fewer bits."""
    return np.bitwise_xor.reduce(mark.reshape(-1, words), axis=0)


def _short_marks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """s1, s2 and the bitmap of MARK_BITS bits of each set."""
    for batch in batches:
        marks = [_folded(np.frombuffer(x, _U), MARK_BITS // 64).tobytes() for x in batch.column(batch.schema.get_field_index("mark")).to_pylist()]
        yield pa.record_batch([batch.column(batch.schema.get_field_index("s1")), batch.column(batch.schema.get_field_index("s2")), pa.array(marks, pa.binary())], names=["s1", "s2", "mark"])


def _different(labelled: DataFrame) -> DataFrame:
    """key, c (members) of the keys with members in several components, one of all keys that have the same members.

    Shingles of one passage are keys of the same sets, which need to be compared once. Members are
    told apart by two 64-bit hashes of all of them.
    """
    one, two = (F.xxhash64(F.lit(seed), "sa", "sb", "small") for seed in (1, 2))
    # The sum counts a member that comes twice, as one does at the borders of a large key's parts.
    whole = labelled.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count(F.lit(1)).alias("c"), F.bit_xor(one).alias("x"), F.sum(two.cast("decimal(20,0)")).alias("y"))
    return whole.filter("lo <> hi").groupBy("c", "x", "y").agg(F.min("key").alias("key")).select("key", "c")


def _likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs that their bitmaps do not rule out: a bit that differs stands for at least one shingle of one set only."""
    for batch in batches:
        at = batch.schema.get_field_index
        keep = []
        most = (batch.column(at("an")).to_numpy().astype(np.int64) + batch.column(at("bn")).to_numpy()) // 9
        for x, y, m in zip(batch.column(at("x")).to_pylist(), batch.column(at("y")).to_pylist(), most.tolist(), strict=True):
            x, y = np.frombuffer(x, _U), np.frombuffer(y, _U)
            words = min(len(x), len(y))
            keep.append(int(np.bitwise_count(_folded(x, words) ^ _folded(y, words)).sum()) <= m)
        yield batch.filter(pa.array(keep, pa.bool_())).select(["a1", "a2", "an", "b1", "b2", "bn"])


_ENDS = pa.schema([("a1", pa.int64()), ("a2", pa.int64()), ("an", pa.int32()), ("b1", pa.int64()), ("b2", pa.int64()), ("bn", pa.int32())])


def _cross(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of members of a key that stand in different components so far and may reach the threshold.

    Rows come by key and by the pair (i, j) of blocks that meet: in a group with i < j members of
    different blocks are compared, in one with i = j those of the block. A bit that differs between
    two bitmaps stands for at least one shingle that only one set holds, and linked sets have at
    most a ninth of nx + ny such shingles: no link is lost by the bitmaps.
    """
    for t in _groups(batches):
        n, small = t.column("n").to_numpy().astype(np.int64), t.column("small").to_numpy(zero_copy_only=False)
        sa, sb, comp, block = (t.column(c).to_numpy() for c in ("sa", "sb", "comp", "block"))
        bits = np.stack([_folded(np.frombuffer(x, _U), MARK_BITS // 64) for x in t.column("mark").to_pylist()])
        within = t.column("i")[0].as_py() == t.column("j")[0].as_py()
        _, label, size = np.unique(comp, return_inverse=True, return_counts=True)
        if len(size) < 2:
            continue
        # Each member outside the largest component meets the members of the others once.
        largest = label == size.argmax()
        outside, place = np.flatnonzero(~largest), np.arange(t.num_rows)
        for x in np.array_split(outside, 1 + len(outside) * t.num_rows // 500_000):  # bounds the memory of a step
            differ = np.zeros((len(x), t.num_rows), np.int16)
            for w in range(bits.shape[1]):
                differ += np.bitwise_count(bits[x, w][:, None] ^ bits[:, w])
            may = (9 * differ.astype(np.int32) <= n[x][:, None] + n) & (label[x][:, None] != label) & ((place < x[:, None]) | largest)
            if not within:
                may &= block[x][:, None] != block
            i, j = np.nonzero(may)
            i = x[i]
            ok = _allowed(n, small, i, j)
            i, j = i[ok], j[ok]
            swap = (sa[i] > sa[j]) | ((sa[i] == sa[j]) & (sb[i] > sb[j]))
            i, j = np.where(swap, j, i), np.where(swap, i, j)
            if len(i):
                yield pa.record_batch([*map(pa.array, (sa[i], sb[i], n[i].astype(np.int32), sa[j], sb[j], n[j].astype(np.int32)))], schema=_ENDS)


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """One table for each run of equal key, i and j: at most two blocks of members."""
    rest: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        t = pa.concat_tables([rest, t]) if rest is not None else t
        names = [t.column(c).to_numpy() for c in ("key", "i", "j")]
        new = np.flatnonzero(np.logical_or.reduce([c[1:] != c[:-1] for c in names])) + 1
        at = 0
        for end in new.tolist():
            yield t.slice(at, end - at)
            at = end
        rest = t.slice(at)
    if rest is not None:
        yield rest


def _blocks(members: DataFrame, split: DataFrame) -> DataFrame:
    """Members of the keys in split (key, c members), once for each pair of blocks that their block meets.

    A key's members are dealt at random to blocks of about BLOCK of them; small keys have one block.
    """
    n = F.ceil(F.col("c") / BLOCK).cast("int")
    dealt = members.join(split.select("key", n.alias("blocks")), "key").withColumn("block", F.pmod(F.xxhash64("sb", "sa"), F.col("blocks")).cast("int"))
    met = dealt.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    return met.withColumn("i", F.least("block", "other")).withColumn("j", F.greatest("block", "other")).drop("other", "blocks")


#: Rows up to which ends of pairs, components and keys are broadcast: some fifty bytes each.
MAX_BROADCAST_ENDS = 200_000


def _wanted_sets(filter_bytes):
    """Sets of texts in the filter, with their bitmaps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filt = np.frombuffer(filter_bytes.value, np.uint8)
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            a, b, sets, marks = [], [], [], []
            for _, s in _sets(batch):
                if not len(s):
                    continue
                sig = _signature(s)
                if sig in seen or not _in_filter(filt, np.array([sig[0]]).view(_U))[0]:
                    continue
                if len(seen) >= SEEN:
                    seen.clear()
                seen.add(sig)
                a.append(sig[0])
                b.append(sig[1])
                sets.append(_signed(s))
                marks.append(_mark(s))
            if a:
                yield pa.record_batch([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(sets, pa.list_(pa.int64())), pa.array(marks, pa.binary())], names=["s1", "s2", "shingles", "mark"])

    return run


def _filter_of(df: DataFrame, column: str):
    """Bit filter of a column's values, made by the tasks and OR-ed in a tree of fixed-size rows."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(FILTER_BITS >> 3, np.uint8)
        any_ = False
        for batch in batches:
            v = batch.column(0).to_numpy(zero_copy_only=False).view(_U)
            at = _mix(v) & _U(FILTER_BITS - 1)
            np.bitwise_or.at(bits, (at >> _U(3)).astype(np.int64), (1 << (at & _U(7)).astype(np.uint8)).astype(np.uint8))
            any_ = any_ or len(v) > 0
        if any_:
            whole = bits.view(np.int64)
            filled = np.flatnonzero(whole)
            for i in range(0, len(filled), 1 << 16):
                yield pa.record_batch([pa.array(filled[i : i + (1 << 16)].astype(np.int32)), pa.array(whole[filled[i : i + (1 << 16)]])], names=["at", "bits"])

    rows = df.select(column).mapInArrow(thrifty(part), "at int, bits bigint").groupBy("at").agg(F.bit_or("bits").alias("bits")).toArrow()
    out = np.zeros(FILTER_BITS >> 6, np.int64)
    out[rows.column("at").to_numpy()] = rows.column("bits").to_numpy()
    return df.sparkSession.sparkContext.broadcast(out.tobytes())


def _components(edges: DataFrame) -> DataFrame:
    """node, comp for all nodes of edges (u, v): the least node reachable. Large-star and small-star rounds."""
    e = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct()
    e = staged(e, "edges")
    name = lambda x: x.agg(F.count(F.lit(1)).alias("c"), *[F.bit_xor(F.xxhash64(F.lit(seed), "u", "v")).alias(f"x{seed}") for seed in (1, 2)]).head()
    held = name(e)
    while True:
        both = e.union(e.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        # Large star: neighbours above a node are linked to the least one around it.
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low2 = large.groupBy("u").agg(F.min("v").alias("m"))
        # Small star: neighbours below a node, and the node, are linked to the least of them.
        small = large.join(low2, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low2.select("u", F.col("m").alias("v"))).filter("u <> v").distinct()
        new = staged(small, "edges")
        now = name(new)
        if now == held:
            return staged(new.select(F.col("u").alias("node"), F.col("v").alias("comp")).union(new.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct()), "comps")
        e, held = new, now


def _checked(df: DataFrame) -> DataFrame:
    """df, to be broadcast if it has at most MAX_BROADCAST_ENDS rows."""
    return F.broadcast(df) if df.limit(MAX_BROADCAST_ENDS + 1).count() <= MAX_BROADCAST_ENDS else df


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs.

    Links are exact up to 64-bit hashes of shingles: 100 * shared >= 80 * union. component_id is the
    least doc_id reachable by links, its own included. Null and empty texts, and texts of white space,
    have no shingle and link with nothing; a text with fewer than five words is one shingle. Repeated
    rows link to each other. Rows with a null id form components without lending an id to them.
    """
    base = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    tagged = staged(base.mapInArrow(thrifty(_task_counts), "kind int, doc_id bigint, n bigint, sa bigint, sb bigint"), "shingles")
    rows = tagged.filter("kind = 0").select("doc_id", "n", "sa", "sb")
    classes = rows.filter("n > 0").groupBy("sa", "sb").agg(F.min("doc_id").alias("rep"))
    counted = tagged.filter("kind = 1").groupBy("doc_id").agg(F.sum("n").alias("df")).filter(F.col("df") >= FREQUENT)
    counted = staged(counted, "frequent")
    threshold, held = FREQUENT, 0
    for r in counted.groupBy(F.floor(F.log2("df")).alias("power")).agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("power")).collect():
        held += r.c
        if held > MAX_FREQUENT:
            threshold = 1 << r.power + 1
            break
    filt = _filter_of(counted.filter(F.col("df") >= threshold).select("doc_id"), "doc_id")
    entries = base.select("text").mapInArrow(thrifty(_entry_batches(filt)), "key bigint, sa bigint, sb bigint, ns int")
    found = staged(
        entries.repartition("key").sortWithinPartitions("key", "ns", "sa", "sb").mapInArrow(thrifty(_candidates), "kind int, key bigint, a1 bigint, a2 bigint, an int, b1 bigint, b2 bigint, bn int, small boolean"),
        "candidates",
    )
    pairs = ["a1", "a2", "an", "b1", "b2", "bn"]

    # One more pass over the texts makes the sets that any pair can name; they are few beside all texts.
    named = found.select("a1").union(found.filter("kind = 0").select("b1"))
    every = staged(base.select("text").mapInArrow(thrifty(_wanted_sets(_filter_of(named, "a1"))), "s1 bigint, s2 bigint, shingles array<bigint>, mark binary"), "sets")

    def with_sets(c: DataFrame, column: str) -> DataFrame:
        """Pairs with a column of their sets as x and y; only sets that a pair names are dealt out."""
        ends = _checked(staged(c.select(F.col("a1").alias("s1"), F.col("a2").alias("s2")).union(c.select("b1", "b2")).distinct(), "ends"))
        sets = every.select("s1", "s2", F.col(column).alias("set")).join(ends, ["s1", "s2"], "left_semi").dropDuplicates(["s1", "s2"])
        x = sets.select(F.col("s1").alias("a1"), F.col("s2").alias("a2"), F.col("set").alias("x"))
        y = sets.select(F.col("s1").alias("b1"), F.col("s2").alias("b2"), F.col("set").alias("y"))
        return c.join(x, ["a1", "a2"]).join(y, ["b1", "b2"])

    def likely(candidates: DataFrame) -> DataFrame:
        """Distinct pairs that their bitmaps leave."""
        c = staged(candidates.select(*pairs).distinct(), "pairs")
        return staged(with_sets(c, "mark").mapInArrow(thrifty(_likely), "a1 bigint, a2 bigint, an int, b1 bigint, b2 bigint, bn int"), "likely")

    def exact(c: DataFrame) -> DataFrame:
        shared = F.size(F.array_intersect("x", "y"))
        return staged(with_sets(c, "shingles").filter(9 * shared >= 4 * (F.size("x") + F.size("y"))).select(*pairs), "links")

    node = lambda p: F.struct(F.col(f"{p}1").alias("s1"), F.col(f"{p}2").alias("s2"))
    edges = lambda x: x.select(node("a").alias("u"), node("b").alias("v"))

    def apart(c: DataFrame, comps: DataFrame) -> DataFrame:
        """Pairs whose ends are in different components so far: no other pair can change the components."""
        of = lambda p: _checked(comps).select(F.col("node.s1").alias(f"{p}1"), F.col("node.s2").alias(f"{p}2"), F.col("comp").alias(f"{p}c"))
        return c.join(of("a"), ["a1", "a2"], "left").join(of("b"), ["b1", "b2"], "left").filter("ac IS NULL OR bc IS NULL OR ac <> bc").select(*pairs)

    possible = likely(found.filter("kind = 0"))
    # First one pair for each set, which links most of a group; then what is still apart.
    ends = ["a1", "a2", "an"], ["b1", "b2", "bn"]
    one = lambda x, y: possible.groupBy(*x).agg(F.min(F.struct(*y)).alias("o")).select(*x, "o.*").select(*pairs)
    links = exact(staged(one(*ends).union(one(*ends[::-1])).distinct(), "first"))
    comps = _components(edges(links))
    more = exact(staged(apart(possible, comps), "apart"))
    if more.limit(1).count():
        links = links.union(more)
        comps = _components(edges(links))
    members = found.filter("kind = 1").select("key", F.col("a1").alias("sa"), F.col("a2").alias("sb"), F.col("an").alias("n"), "small")
    own = F.struct(F.col("sa").alias("s1"), F.col("sb").alias("s2"))
    labelled = members.withColumn("node", own).join(_checked(comps), "node", "left").withColumn("comp", F.xxhash64(F.coalesce("comp", "node")))
    split = _checked(staged(_different(labelled), "split-keys"))
    left = staged(_blocks(labelled.select("key", "sa", "sb", "n", "small", "comp"), split), "split")
    short = every.select("s1", "s2", "mark").mapInArrow(thrifty(_short_marks), "s1 bigint, s2 bigint, mark binary")
    marks = short.select(F.col("s1").alias("sa"), F.col("s2").alias("sb"), "mark").join(left.select("sa", "sb").distinct(), ["sa", "sb"], "left_semi").dropDuplicates(["sa", "sb"])
    cross = staged(left.join(marks, ["sa", "sb"]).repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", "n", "sa", "sb").mapInArrow(thrifty(_cross), "a1 bigint, a2 bigint, an int, b1 bigint, b2 bigint, bn int"), "cross")
    if cross.limit(1).count():
        more = exact(likely(cross))
        if more.limit(1).count():
            comps = _components(edges(links.union(more)))
    # From sets to documents: the least id of a component's sets.
    at = classes.withColumn("node", own).join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    least = at.groupBy("comp").agg(F.min("rep").alias("component_id"))
    of_set = at.join(least, "comp").select("sa", "sb", "component_id")
    return rows.join(of_set, ["sa", "sb"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of docs whose doc_id names their component, all columns kept.

    Rows that repeat a doc_id count as that document; rows with a null id stay.
    """
    comps = jaccard_components(docs).filter("doc_id = component_id").select(F.col("doc_id").alias("kept_id")).distinct()
    row = F.struct(*[docs[c] for c in docs.columns])
    rows = docs.select(row.alias("row"), F.col("doc_id").alias("kept_id"))
    kept = rows.join(comps, "kept_id", "left_semi")
    return kept.unionByName(rows.filter("kept_id is null")).select("row.*")
