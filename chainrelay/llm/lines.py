"""Line dedup as an exact set-similarity join with prefix, positional and length filters.

A line's tokens are the set of its words (runs without ASCII white space). A line goes if an earlier line, by doc_id and line number, has a
token set of Jaccard similarity 0.8 or more; it doesn't matter whether that earlier line stays. Blank lines have no tokens and stay.

Lines with equal token sets are one set with its first place, and a number that grows with that place. Tokens are ordered by rarity (a
sketch of 2^16 counters over all lines, broadcast) and only the prefix that any match must share is emitted, as 32 bytes of key, size, position,
parity bits and number. A key is a token; where a token has more than HOT sets, it is lengthened by each later token of the prefix, as near sets
share that one too, up to LEVELS tokens, and what is still hot is dealt over a grid of cells. Which keys are lengthened has no part in the result.
Large groups of near copies share very many keys that are hot at full length: before the first round each of their sets is tried against one partner
of one such key, and those that go by it look for no other; all sets stay partners of the others.

A set goes as soon as one earlier near set is known, so a round hands on no more than the next few earlier sets of each key that pass the length, positional
and parity filters, those whose parity bits are nearest first: the first round tries the nearest of the FIRST that each key hands on, the second the others
of these and NEXT more of the keys that have more, later rounds ever more. They are verified, the sets that went are dropped, and the next round has the keys of those alone that have more partners to try. So g near copies cost g pairs and not g^2, and no partner of a set that stays is left out.

Null text has no lines. Null doc_ids come after all others. Rows with equal doc_id have equal order: of their lines those of smaller number are
earlier, those of equal number aren't later than each other. A row is known by (doc_id, hash of text), so a line goes from its own text alone. An
empty table gives an empty result; extra columns pass through lines_removed. doc_id must be a number.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainrelay.llm.common import Scratch, may_hold, mix64, residue_filter, restored, set_aside
from chainrelay.llm.substrings import _chunks, hashed_words

COUNTERS = 1 << 16
LAST = (1 << 63) - 1
#: Sets that share a key before it is lengthened, and the tokens of the longest key: near sets of 4 tokens or more share 4.
HOT, LEVELS = 4096, 4
#: Hot keys of LEVELS tokens are dealt over CELLS * (CELLS + 1) / 2 cells, each pair of sets in one of them.
CELLS = 8
#: Keys are counted on one in SAMPLED sets, which is enough to see the hot ones.
SAMPLED = 16
#: Earlier sets that each key hands on in the first round, that it adds in the second, and how many times as many as the one before in each later round.
FIRST, NEXT, STEP = 4, 1024, 64
#: Words of 64 parity bits that pairs of later rounds are tested on before their tokens are fetched.
SKETCH = 16
#: Groups of more sets are compared in blocks of earlier sets, so that a set is done with once it has its partners.
BIG = 2048
#: Pairs whose bits are compared at once, and of groups that are ranked at once.
PAIRS, HELD = 1 << 18, 1 << 21
#: Groups with so many pairs to a row are compared as tables of TILE rows, the others pair by pair.
WIDE, TILE = 32, 64
#: Groups of TILE rows or more in which less than one set in FEW looks for partners are compared from these sets alone, and with how many
#: earlier sets those of a group of near copies are compared before the first round.
FEW, EARLIER = 4, 4096
#: Bytes of the row of a key. Rows are packed by bucket, of up to PACKED rows at once; a bucket has about HELD_ROWS rows, which one task holds.
ROW, PACKED, HELD_ROWS = 32, 1 << 19, 1 << 18
#: Numbers of a packed set: id, id2, first place (d, line), tokens, two words of parity bits, and twice the length of its list plus whether it has several places.
SET = 8
#: Sets that a task holds before it packs them, the ranges of first places for each task, and about how many places are looked at for the bounds of each.
SETS_HELD, RANGES, LOOKED = 1 << 17, 2, 16
#: Words of sets that a task holds before it packs them, and the numbered sets of a row.
WORDS_HELD, NUMBERED_ROWS = 1 << 21, 4096
#: Bits of the filters of keys, sets and documents: 4 MB each.
FILTER_BITS = 1 << 25
TOP = 4095
_U = np.uint64


def _sorted(major: np.ndarray, rank: np.ndarray, h: np.ndarray) -> np.ndarray:
    """The order by (major, rank, h), rank below 2^16: by one packed word each, and by the three where two packed words tie."""
    if len(h) and int(major[-1]) < 1 << 20:
        key = major.astype(np.uint64) << _U(44) | rank.astype(np.uint64) << _U(28) | h >> _U(36)
        order = np.argsort(key)
        key, full = key[order], h[order]
        if not np.any((key[1:] == key[:-1]) & (full[1:] != full[:-1])):
            return order
    return np.lexsort((h, rank, major))


class Sets:
    """Token sets of the lines of some texts: hashes sorted by line, one row for each distinct token of a line."""

    def __init__(self, texts: list[bytes]):
        joined = b"\n".join(texts)
        hashes, starts = hashed_words(joined)
        begins = np.concatenate(([0], np.flatnonzero(np.frombuffer(joined, np.uint8) == 10) + 1))
        words = np.diff(np.append(np.searchsorted(starts, begins), len(starts)))
        line = np.repeat(np.arange(len(begins)), words)
        first_line = np.searchsorted(begins, np.cumsum([0] + [len(t) + 1 for t in texts[:-1]]))  # of each text
        order = _sorted(line, hashes >> _U(48), hashes << _U(16))
        h, line = hashes[order], line[order]
        fresh = np.ones(len(h), bool)
        fresh[1:] = (h[1:] != h[:-1]) | (line[1:] != line[:-1])
        self.h, line = h[fresh], line[fresh]
        self.line, self.starts, self.n = np.unique(line, return_index=True, return_counts=True)  # lines with tokens
        self.text = np.searchsorted(first_line, self.line, side="right") - 1
        self.number = self.line - first_line[self.text]

    def ids(self) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.h):
            return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        return tuple(mix64(np.add.reduceat(mix64(self.h ^ _U(c)), self.starts) + self.n.astype(np.uint64)) for c in (0x1F123BB5159A55E5, 0x7C0FFEE123456789))

    def parity(self) -> list[np.ndarray]:
        """64 parity bits of all tokens, and those of one half of the tokens: together 128 bits."""
        if not len(self.h):
            return [self.h] * 2
        bit = _U(1) << ((self.h >> _U(55)) & _U(63))
        return [np.bitwise_xor.reduceat(bit, self.starts), np.bitwise_xor.reduceat(np.where(self.h >> _U(61) & _U(1) > 0, bit, _U(0)), self.starts)]

    def sketches(self, which: np.ndarray) -> pa.ListArray:
        """64 * SKETCH parity bits of some of the sets."""
        size = self.n[which]
        each = _each(self.starts[which], size)
        place = np.repeat(np.arange(len(which)), size) * (64 * SKETCH) + (self.h[each] >> _U(7) & _U(64 * SKETCH - 1)).astype(np.int64)
        odd = np.bincount(place, minlength=len(which) * 64 * SKETCH).astype(np.uint8) & 1
        return pa.ListArray.from_arrays(pa.array(np.arange(len(which) + 1, dtype=np.int32) * SKETCH), pa.array(np.packbits(odd).view(np.int64)))


def _each(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places of all members of lists, list by list."""
    return np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())


def _prefix(n: np.ndarray) -> np.ndarray:
    """Of the tokens by rarity so many must hold one of any near set's: 4/5 of the tokens are shared at least."""
    return n - (4 * n + 4) // 5 + 1


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[Sets, np.ndarray]]:
    for batch in batches:
        for texts, ids in _chunks(batch.column("text"), batch.column("d")):
            yield Sets(texts), np.array(ids, np.int64)


def _row_key(doc_id: Column, text: Column) -> tuple[Column, Column]:
    """d (doc_id, nulls as the largest long) and t (hash of the text): rows where both are equal lose the same lines."""
    return F.coalesce(doc_id.cast("long"), F.lit(LAST)).alias("d"), F.xxhash64(text).alias("t")


def _keys(n: np.ndarray, sizes: np.ndarray, tokens: np.ndarray, number: np.ndarray, hot: list, level: int | None = None) -> tuple[np.ndarray, ...]:
    """(row, at, key) of every key of some sets; with a level only the keys of so many tokens, whether they are hot or not.

    n: tokens, sizes and tokens: rarest tokens, number: of each set. hot: a filter of hot keys, or None, for each length of key.
    """
    start, keep = np.cumsum(sizes) - sizes, _prefix(n)
    row = np.repeat(np.arange(len(n)), keep)
    at = np.arange(len(row)) - np.repeat(np.cumsum(keep) - keep, keep)
    key = mix64(tokens[start[row] + at].astype(np.int64).view(np.uint64))
    out = []
    for length in range(1, LEVELS + 1):
        if level == length:
            return row, at, key
        on = may_hold(hot[length - 1], key.view(np.int64)) if length <= len(hot) and hot[length - 1] is not None else np.zeros(len(key), bool)
        if level is None:
            out.append((row[~on], at[~on], key[~on]))
        row, at, key = row[on], at[on], key[on]
        if length == LEVELS:
            break
        more = np.minimum(keep[row] + length, sizes[row]) - at - 1
        at = np.repeat(at, more) + 1 + np.arange(more.sum()) - np.repeat(np.cumsum(more) - more, more)
        row, key = np.repeat(row, more), np.repeat(key, more)
        key = mix64(key * _U(3) + tokens[start[row] + at].astype(np.int64).view(np.uint64))
    if len(row):  # hot at full length
        own = (mix64(number.view(np.uint64)) % _U(CELLS)).astype(np.int64)[row]
        for cell in range(CELLS):
            out.append((row, at, mix64(key + (np.minimum(own, cell) * CELLS + np.maximum(own, cell) + 1).astype(np.uint64))))
    return tuple(map(np.concatenate, zip(*out, strict=True))) if out else (row, at, key)


def _counted_keys(hot, level: int, sampled: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for sets, number in _opened(batches):
            on = np.flatnonzero((sets.rows[:, 4] > 3) & (number % sampled == 0))
            if len(on):
                some = sets.taken(on)
                yield pa.RecordBatch.from_arrays([pa.array(_keys(some.rows[:, 4], some.sizes, some.tokens, number[on], hot.value, level)[2].view(np.int64))], names=["key"])

    return run


def _least_full(n: np.ndarray, sizes: np.ndarray, tokens: np.ndarray, number: np.ndarray, hot: list) -> tuple[np.ndarray, ...]:
    """(row, at, key) of one key of each set that has keys which are hot at full length: the least of these, which near copies mostly share."""
    row, at, key = _keys(n, sizes, tokens, number, hot, LEVELS)
    on = may_hold(hot[LEVELS - 1], key.view(np.int64))
    row, at, key = row[on], at[on], key[on]
    order = np.lexsort((key, row))
    one = order[np.unique(row[order], return_index=True)[1]]
    return row[one], at[one], key[one]


def _spread(hot, wanted, buckets: int, keys=_keys):
    """(bucket, rows): the keys of sets, only those that wanted lets through, packed by bucket of the key, as rows of four numbers:

    40 bits of the key, 12 of the size and 12 of the position; two words of parity bits; the set's number.
    """

    def packed(held: list[np.ndarray]) -> pa.RecordBatch:
        rows = np.concatenate(held)
        bucket = (rows[:, 0] >> 24 & (1 << 40) - 1) % buckets
        order = np.argsort(bucket)
        bucket = bucket[order]
        head = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1])))
        offsets = np.append(head, len(rows)).astype(np.int32) * ROW
        blobs = pa.Array.from_buffers(pa.binary(), len(head), [None, pa.py_buffer(offsets), pa.py_buffer(rows[order])])
        return pa.RecordBatch.from_arrays([pa.array(bucket[head].astype(np.int32)), blobs], names=["bucket", "rows"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count = [], 0
        for sets, numbers in _opened(batches):
            long = np.flatnonzero(sets.rows[:, 4] > 3)  # with 3 tokens or fewer only an equal set is near
            for i in range(0, len(long), 1000):
                part, number = sets.taken(long[i : i + 1000]), numbers[long[i : i + 1000]]
                n, b0, b1 = part.rows[:, 4], part.rows[:, 5], part.rows[:, 6]
                row, at, key = keys(n, part.sizes, part.tokens, number, hot.value)
                key >>= _U(24)
                if wanted is not None:
                    on = may_hold(wanted.value, key.view(np.int64))
                    row, at, key = row[on], at[on], key[on]
                k = key << _U(24) | (np.minimum(n, TOP)[row] << 12 | np.minimum(at, TOP)).astype(np.uint64)
                held.append(np.stack((k.view(np.int64), b0[row], b1[row], number[row]), axis=1))
                count += len(k)
                if count >= PACKED:
                    yield packed(held)
                    held, count = [], 0
        if count:
            yield packed(held)

    return run


#: A set's number has its partition in the high bits and its row in the low ones: both are needed in the slot of a filter.
SLOT = "(b & 8589934591) + shiftright(b, 33) * 1000003"


def _slot(number: np.ndarray) -> np.ndarray:
    return (number & ((1 << 33) - 1)) + (number >> 33) * 1_000_003


class _Rows:
    """Rows of keys, sorted by k, as columns; the tests of two rows of one key."""

    def __init__(self, k: np.ndarray, b0: np.ndarray, b1: np.ndarray, number: np.ndarray):
        self.k, self.b0, self.b1, self.number = k, b0.view(np.uint64), b1.view(np.uint64), number  # bits of signed numbers would be counted without the sign
        self.n, self.at = (k >> 12) & TOP, k & TOP
        self.open = self.n == TOP if self.n.max() == TOP else None
        self.most = np.where(self.n == TOP, 255, np.minimum((self.n + 5 * self.n // 4) // 9, 255)).astype(np.uint8)  # bits apart, whatever the partner's size

    def alike(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of all pairs of some rows with others those that may be near by the first parity bits: as a table, so that a pair costs a few bytes' work."""
        at, to = np.nonzero(np.bitwise_count(self.b0[i][:, None] ^ self.b0[j]) <= self.most[i][:, None])
        return i[at], j[to]

    def near(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The pairs that may be near by their sizes, positions and parity bits, and how far their bits are apart for their size.

        Sizes from TOP on aren't known, nor are positions there: these tests are left out for them.
        """
        x0, both = self.b0[i] ^ self.b0[j], self.n[i] + self.n[j]
        on = 9 * np.bitwise_count(x0).astype(np.int64) <= both
        if self.open is not None:
            on |= self.open[i] | self.open[j]
        i, j, x0, both = i[on], j[on], x0[on], both[on]
        x1 = self.b1[i] ^ self.b1[j]
        off = np.bitwise_count(x0 ^ x1).astype(np.int64) + np.bitwise_count(x1)
        ni, nj, ai, aj = self.n[i], self.n[j], self.at[i], self.at[j]
        on = (9 * off <= both) & (9 * (np.minimum(ai, aj) + np.minimum(ni - ai, nj - aj)) >= 4 * both)
        if self.open is not None:
            on |= self.open[i] | self.open[j]
        on &= (5 * ni >= 4 * nj) & (5 * nj >= 4 * ni) & (self.number[i] != self.number[j])
        return i[on], j[on], (off[on] << 20) // both[on]


def _small(rows: _Rows, alone: np.ndarray, probe, low: int, high: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(row, number of an earlier set, how far off, whether there are more) of rank low to high, the nearest bits first, in groups of at most BIG rows; not for rows that are `alone`."""
    kn = rows.k >> 12
    top = np.minimum(5 * rows.n // 4, TOP)
    count = np.searchsorted(kn, (kn & ~np.int64(TOP)) | top, side="right") - np.arange(len(kn)) - 1
    count[alone] = 0
    group = np.flatnonzero(np.concatenate(([True], (kn >> 12)[1:] != (kn >> 12)[:-1], [True])))
    done = np.concatenate(([0], np.cumsum(count)))
    wide = np.diff(done[group]) >= WIDE * np.diff(group)
    thin = np.where(np.repeat(wide, np.diff(group)), 0, count)  # pairs that are listed one by one
    listed = np.concatenate(([0], np.cumsum(thin)))
    at = 0
    while at < len(group) - 1:  # whole groups of together at most HELD pairs, or one
        to = max(at + 1, int(np.searchsorted(done[group], done[group[at]] + HELD, side="right")) - 1)
        s, e = int(group[at]), int(group[to])
        tables, at, found = (at + np.flatnonzero(wide[at:to])).tolist(), to, []

        def add(i: np.ndarray, j: np.ndarray, found: list = found) -> None:
            i, j, off = rows.near(i, j)
            swap = rows.number[i] > rows.number[j]
            later, earlier = np.where(swap, i, j), np.where(swap, j, i)
            on = slice(None) if probe is None else probe[later]
            found.append((later[on], off[on], rows.number[earlier[on]]))

        while listed[e] > listed[s]:  # some rows' pairs
            f = min(e, max(s + 1, int(np.searchsorted(listed, listed[s] + PAIRS, side="right")) - 1))
            c = thin[s:f]
            i = np.repeat(np.arange(s, f), c)
            add(i, i + 1 + np.arange(len(i)) - np.repeat(listed[s:f] - listed[s], c))
            s = f
        some = []
        for g in tables:
            for s in range(int(group[g]), int(group[g + 1]), TILE):
                f = min(int(group[g + 1]), s + TILE)
                i, j = rows.alike(np.arange(s, f), np.arange(s + 1, f + count[f - 1]))
                some.append((i, j))
        if some:
            i, j = map(np.concatenate, zip(*some, strict=True))
            on = (i < j) & (j <= i + count[i])
            add(i[on], j[on])
        if sum(len(x[0]) for x in found):
            later, off, earlier = map(np.concatenate, zip(*found, strict=True))
            order = np.lexsort((earlier, off, later))
            later, off, earlier = later[order], off[order], earlier[order]
            head = np.flatnonzero(np.concatenate(([True], later[1:] != later[:-1])))
            sizes = np.diff(np.concatenate((head, [len(later)])))
            rank = np.arange(len(later)) - np.repeat(head, sizes)
            on = (rank >= low) & (rank < high)
            yield later[on], earlier[on], off[on], (np.repeat(sizes, sizes) > high)[on]


def _big(rows: _Rows, probe, low: int, high: int, most: int | None = None) -> Iterator[tuple[np.ndarray, ...]]:
    """As _small, for one large group, by place: earlier sets in blocks, or the first `most` of them; a set that has its partners isn't compared any more."""
    order = np.argsort(rows.number, kind="stable")
    todo = np.arange(len(order)) if probe is None else np.flatnonzero(probe[order])
    seen = np.zeros(len(order), np.int64)
    begin, width = 0, 64
    while begin < min(len(order), most or len(order)) and len(todo):
        block = np.arange(begin, min(len(order), begin + width))
        begin, width = begin + width, min(2 * width, 4096)
        todo = todo[todo > block[0]]
        step = max(1, PAIRS // len(block))
        for s in range(0, len(todo), step):
            some = todo[s : s + step]
            i, j = rows.alike(order[some], order[block])
            on = rows.number[j] < rows.number[i]
            at, to, off = rows.near(i[on], j[on])
            if not len(at):
                continue
            who, first, n = np.unique(at, return_index=True, return_counts=True)  # a row's pairs stand together, by place
            by = np.argsort(first)
            who, first, n = who[by], first[by], n[by]
            place = np.repeat(seen[who], n) + np.arange(len(at)) - np.repeat(first, n)
            seen[who] += n
            kept = (place >= low) & (place < high)
            # a set with all its partners isn't followed to its end, so it may have more
            yield at[kept], rows.number[to[kept]], off[kept], (seen[at] >= high)[kept]
        todo = todo[seen[order[todo]] < high]


def _met(probes, low: int, high: int, went=None, most: int | None = None):
    """(b, a, off, key, more) for each set b of a key and its earlier sets a that pass the filters, of rank low to high; off: how far their bits are apart; more: there may be others.

    went: the sets that went before the first round (see _numbers), which look for no partner; most: with how many earlier sets those of a large group are compared.
    The rows of a bucket come together and are sorted here; groups of up to BIG rows are held several at a time, a larger one (HOT bounds it, but for keys that are hot at full length) alone.
    """
    names = ["b", "a", "off", "key", "more"]

    def found(*columns: np.ndarray) -> Iterator[pa.RecordBatch]:
        rows = _Rows(*columns)
        key = rows.k >> 24
        head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        size = np.diff(np.concatenate((head, [len(key)])))
        probe = None if probes is None else may_hold(probes.value, _slot(rows.number))
        if went is not None:
            bits, firsts = went.value
            stay = ~may_hold(bits, firsts[rows.number >> 33] + (rows.number & ((1 << 33) - 1)))
            probe = stay if probe is None else probe & stay
        asked = size if probe is None else np.add.reduceat(probe, head, dtype=np.int64)
        large = size > BIG
        if went is not None:  # the same groups in all rounds, as ranks are by place in large ones and by bits in the others
            large |= (size >= TILE) & (FEW * np.add.reduceat(stay, head, dtype=np.int64) < size)

        def out(rows: _Rows, pairs) -> Iterator[pa.RecordBatch]:
            for at, earlier, off, more in pairs:
                yield pa.RecordBatch.from_arrays([pa.array(rows.number[at]), pa.array(earlier), pa.array(off), pa.array(rows.k[at] >> 24), pa.array(more)], names=names)

        yield from out(rows, _small(rows, np.repeat(large | (asked == 0), size), probe, low, high))
        large &= asked > 0
        for s, n in zip(head[large].tolist(), size[large].tolist(), strict=True):
            one = _Rows(*[c[s : s + n] for c in columns])
            yield from out(one, _big(one, None if probe is None else probe[s : s + n], low, high, most))

    def sorted_rows(held: list[np.ndarray]) -> list[np.ndarray]:
        rows = np.concatenate(held).reshape(-1, ROW // 8)
        order = np.argsort(rows[:, 0])
        return [rows[order, c] for c in range(ROW // 8)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count, last = [], 0, None
        for batch in batches:
            bucket, column = batch.column("bucket").to_numpy(), batch.column("rows")
            offsets, values = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1] // 8, np.frombuffer(column.buffers()[2], np.int64)
            for i in range(len(bucket)):
                if count >= 50_000 and bucket[i] != last:
                    yield from found(*sorted_rows(held))
                    held, count = [], 0
                held.append(values[offsets[i] : offsets[i + 1]])
                count, last = count + len(held[-1]) // (ROW // 8), bucket[i]
        if count:
            yield from found(*sorted_rows(held))

    return run


class _Packed:
    """Sets as rows of SET numbers with their lists of tokens, or of their rarest ones, as 32 bits."""

    def __init__(self, rows: np.ndarray, tokens: np.ndarray):
        self.rows, self.tokens, self.sizes = rows, tokens, rows[:, 7] >> 1

    @staticmethod
    def joined(parts: list[tuple[np.ndarray, np.ndarray]]) -> _Packed:
        rows, tokens = zip(*parts, strict=True)
        return _Packed(np.concatenate(rows), np.concatenate(tokens))

    def taken(self, order: np.ndarray) -> _Packed:
        return _Packed(self.rows[order], self.tokens[_each((np.cumsum(self.sizes) - self.sizes)[order], self.sizes[order])])

    def once(self) -> _Packed:
        """Each set at its first place."""
        order = np.lexsort((self.rows[:, 3], self.rows[:, 2], self.rows[:, 1], self.rows[:, 0]))
        ids = self.rows[order, :2]
        head = np.flatnonzero(np.concatenate(([True], (ids[1:] != ids[:-1]).any(axis=1))))
        many = np.diff(np.append(head, len(ids))) > 1
        many |= np.bitwise_or.reduceat(self.rows[order, 7] & 1, head) > 0
        out = self.taken(order[head])
        out.rows[:, 7] = out.sizes << 1 | many
        return out

    def rarest(self, rank: np.ndarray) -> _Packed:
        """With the rarest tokens alone, the rarest first: those of the prefix and LEVELS - 1 more. rank: of each counter."""
        keep, taken, end = np.minimum(self.sizes, _prefix(self.rows[:, 4]) + LEVELS - 1), [], np.cumsum(self.sizes)
        for i in range(0, len(keep), 1 << 16):  # so that set, rank and token fit a word
            sizes = self.sizes[i : i + (1 << 16)]
            first = end[i] - sizes[0]
            token = self.tokens[first : first + sizes.sum()].view(np.uint32).astype(np.uint64)
            word = np.repeat(np.arange(len(sizes), dtype=np.uint64), sizes) << _U(48) | rank[(token & _U(COUNTERS - 1)).astype(np.int64)].astype(np.uint64) << _U(32) | token
            word.sort()
            taken.append((word[_each(np.cumsum(sizes) - sizes, keep[i : i + (1 << 16)])] & _U(0xFFFFFFFF)).astype(np.uint32).view(np.int32))
        rows = self.rows.copy()
        rows[:, 7] = keep << 1 | rows[:, 7] & 1
        return _Packed(rows, np.concatenate(taken) if taken else self.tokens)

    def dealt(self, bucket: np.ndarray) -> pa.RecordBatch:
        """A row of bytes for each bucket."""
        order = np.argsort(bucket, kind="stable")
        bucket, one = bucket[order], self.taken(order)
        head = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1])))
        ends = np.append(head, len(bucket))
        offsets = [ends * (8 * SET), np.concatenate(([0], np.cumsum(one.sizes)))[ends] * 4]
        blobs = [pa.Array.from_buffers(pa.binary(), len(head), [None, pa.py_buffer(o.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(x))]) for o, x in zip(offsets, (one.rows, one.tokens), strict=True)]
        return pa.RecordBatch.from_arrays([pa.array(bucket[head].astype(np.int32)), *blobs], names=["bucket", "rows", "tokens"])


PACKED_SETS = "bucket int, rows binary, tokens binary"


def _by_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, _Packed]]:
    """The sets of each bucket, of rows that are sorted by it."""
    held, last = [], None
    for batch in batches:
        for bucket, rows, tokens in zip(*(batch.column(c) for c in ("bucket", "rows", "tokens")), strict=True):
            if held and bucket.as_py() != last:
                yield last, _Packed.joined(held)
                held = []
            last = bucket.as_py()
            held.append((np.frombuffer(rows.as_buffer(), np.int64).reshape(-1, SET), np.frombuffer(tokens.as_buffer(), np.int32)))
    if held:
        yield last, _Packed.joined(held)


#: What one pass over the texts gives: rows of sets by bucket of the id, rows of places of lines with tokens and of documents, and rows of how many sets have a token of each counter, by part.
DESCRIBED = f"{PACKED_SETS}, places binary, docs binary, counts binary"
#: Numbers of a packed place (d, t, line, id, id2) and of a document (d, t, whether it has a doc_id, lines with tokens), and parts of the counters.
PLACE, DOC, PARTS = 5, 4, 16


def _blob(x: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.binary(), 1, [None, pa.py_buffer(np.array([0, x.nbytes], np.int32)), pa.py_buffer(np.ascontiguousarray(x))])


def _described(buckets: int):
    """DESCRIBED of some texts: they are taken apart once, and the rarest tokens are told later, when all have been counted."""
    names = [c.split()[0] for c in DESCRIBED.split(", ")]

    def row(**columns: pa.Array) -> pa.RecordBatch:
        n = len(next(iter(columns.values())))
        return pa.RecordBatch.from_arrays([columns[c] if c in columns else pa.nulls(n, pa.int32() if c == "bucket" else pa.binary()) for c in names], names=names)

    def packed(held: list) -> pa.RecordBatch:
        sets = _Packed.joined(held).once()
        dealt = sets.dealt((sets.rows[:, 0].view(np.uint64) % _U(buckets)).astype(np.int64))
        return row(**{c: dealt.column(c) for c in dealt.schema.names})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, places, docs, count, words, total = [], [], [], 0, 0, np.zeros(COUNTERS, np.int64)

        def flushed() -> Iterator[pa.RecordBatch]:
            if count:
                yield packed(held)
            if held:
                yield row(places=_blob(np.concatenate(places)), docs=_blob(np.concatenate(docs)))

        for batch in batches:
            for texts, d, t, known in _chunks(*(batch.column(c) for c in ("text", "d", "t", "known"))):
                sets = Sets(texts)
                d, t = np.array(d, np.int64), np.array(t, np.int64)
                docs.append(np.stack((d, t, np.array(known), np.bincount(sets.text, minlength=len(d))), axis=1).astype(np.int64, copy=False))
                a, b = (x.view(np.int64) for x in sets.ids())
                d, t, tokens = d[sets.text], t[sets.text], (sets.h >> _U(32)).astype(np.uint32)
                total += np.bincount(tokens & (COUNTERS - 1), minlength=COUNTERS)
                rows = [a, b, d, sets.number, sets.n, *(w.view(np.int64) for w in sets.parity()), sets.n << 1]
                held.append((np.stack(rows, axis=1).astype(np.int64, copy=False), tokens.view(np.int32)))
                places.append(np.stack((d, t, sets.number, a, b), axis=1).astype(np.int64, copy=False))
                count, words = count + len(d), words + len(tokens)
                if count >= SETS_HELD or words >= WORDS_HELD:
                    yield from flushed()
                    held, places, docs, count, words = [], [], [], 0, 0
        yield from flushed()
        if total.any():
            parts = np.split(total, PARTS)
            yield row(bucket=pa.array(range(PARTS), pa.int32()), counts=pa.array([x.tobytes() for x in parts], pa.binary()))

    return run


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of counters, by part."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for part, counts in zip(batch.column("bucket").to_pylist(), batch.column("counts"), strict=True):
            total[part] = total.get(part, 0) + np.frombuffer(counts.as_buffer(), np.int64)
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([x.tobytes() for x in total.values()], pa.binary())], names=["part", "counts"])


def _rarest(rank):
    """Packed sets with their rarest tokens alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for bucket, rows, tokens in zip(*(batch.column(c) for c in ("bucket", "rows", "tokens")), strict=True):
                sets = _Packed(np.frombuffer(rows.as_buffer(), np.int64).reshape(-1, SET), np.frombuffer(tokens.as_buffer(), np.int32)).rarest(rank.value)
                yield pa.RecordBatch.from_arrays([pa.array([bucket.as_py()], pa.int32()), _blob(sets.rows), _blob(sets.tokens)], names=["bucket", "rows", "tokens"])

    return run


def _places(batches: Iterator[pa.RecordBatch]) -> Iterator[np.ndarray]:
    """Places of lines, unpacked: rows of PLACE numbers."""
    for batch in batches:
        for places in batch.column("places"):
            yield np.frombuffer(places.as_buffer(), np.int64).reshape(-1, PLACE)


def _ranged(bounds: np.ndarray):
    """Each set of a bucket once, packed by the range of its first place: the number of bounds (d, line), sorted, up to it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, sets in _by_bucket(batches):
            sets = sets.once()
            d, line = (np.concatenate((bounds[:, i], sets.rows[:, 2 + i])) for i in (0, 1))
            order = np.lexsort((np.arange(len(d)) >= len(bounds), line, d))
            upto = np.empty(len(d), np.int64)
            upto[order] = np.cumsum(order < len(bounds))
            yield sets.dealt(upto[len(bounds) :])

    return run


#: Packed sets with the number of the first one, the others follow, and how many tokens the prefixes of those of more than 3 have.
NUMBERED = "base long, rows binary, tokens binary, keys long"


def _numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The sets, packed, with numbers that grow with the first places: the range in the high bits, the row in the low ones."""
    for bucket, sets in _by_bucket(batches):
        sets = sets.taken(np.lexsort((sets.rows[:, 0], sets.rows[:, 3], sets.rows[:, 2])))
        ends = np.concatenate(([0], np.cumsum(sets.sizes)))
        for i in range(0, len(sets.rows), NUMBERED_ROWS):
            rows = sets.rows[i : i + NUMBERED_ROWS]
            n = rows[:, 4]
            tokens = sets.tokens[ends[i] : ends[i + len(rows)]]
            yield pa.RecordBatch.from_arrays([pa.array([(bucket << 33) + i]), _blob(rows), _blob(tokens), pa.array([int(_prefix(n[n > 3]).sum())])], names=["base", "rows", "tokens", "keys"])


def _opened(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[_Packed, np.ndarray]]:
    """Packed sets and their numbers."""
    for batch in batches:
        for base, rows, tokens in zip(*(batch.column(c) for c in ("base", "rows", "tokens")), strict=True):
            sets = _Packed(np.frombuffer(rows.as_buffer(), np.int64).reshape(-1, SET), np.frombuffer(tokens.as_buffer(), np.int32))
            yield sets, base.as_py() + np.arange(len(sets.rows))


def _opened_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """As _opened, without the tokens."""
    for batch in batches:
        for base, rows in zip(batch.column("base"), batch.column("rows"), strict=True):
            out = np.frombuffer(rows.as_buffer(), np.int64).reshape(-1, SET)
            yield out, base.as_py() + np.arange(len(out))


def _looked_at(step: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _places(batches):
            rows = rows[mix64((rows[:, 0] * 1_000_003 + rows[:, 2] ^ rows[:, 3]).view(np.uint64)) % _U(step) == 0]
            yield pa.RecordBatch.from_arrays([pa.array(rows[:, 0]), pa.array(rows[:, 2])], names=["d", "line"])

    return run


def _bounds(places: DataFrame, ranges: int) -> np.ndarray:
    """Bounds (d, line) of ranges with about as many places each, from some of the places. Where they lie has no part in the result."""
    count = (places.agg(F.sum(F.length("places"))).first()[0] or 0) // (8 * PLACE)
    step = max(1, count // (LOOKED * ranges))
    some = sorted({(r.d, r.line) for r in places.mapInArrow(_looked_at(step), "d long, line long").collect()})
    return np.array([some[i * len(some) // ranges] for i in range(1, ranges)] if some else [], np.int64).reshape(-1, 2)


def _among(sets: DataFrame, numbers: DataFrame, *columns: str) -> DataFrame:
    """ord and the columns of sets that may be among the numbers (b), and of those of several places if `many` is asked for: joins with few sets needn't move all."""
    filled = sets.sparkSession.sparkContext.broadcast(residue_filter(numbers.select(F.expr(SLOT).alias("slot")), FILTER_BITS))
    kinds = {"id": "long", "id2": "long", "first": "struct<d: long, line: int>", "many": "boolean"}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, number in _opened_rows(batches):
            on = may_hold(filled.value, _slot(number))
            if "many" in columns:
                on = on | (rows[:, 7] & 1 > 0)
            ids, ids2, d, line, *_, size = np.ascontiguousarray(rows[on].T)
            known = {"id": pa.array(ids), "id2": pa.array(ids2), "first": pa.StructArray.from_arrays([pa.array(d), pa.array(line.astype(np.int32))], names=["d", "line"]), "many": pa.array(size & 1 > 0)}
            yield pa.RecordBatch.from_pydict({"ord": pa.array(number[on])} | {c: known[c] for c in columns})

    return sets.select("base", "rows").mapInArrow(run, ", ".join(["ord long", *(f"{c} {kinds[c]}" for c in columns)]))


def _held(held):
    """The places of lines whose set held lets through."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _places(batches):
            d, t, line, a, b = np.ascontiguousarray(rows[may_hold(held.value, rows[:, 3])].T)
            yield pa.RecordBatch.from_arrays([*map(pa.array, (d, t, line.astype(np.int32), a, b))], names=["d", "t", "line", "id", "id2"])

    return run


def _tokens(held, first_docs, sketched: bool):
    """Tokens, and if asked for parity bits, of the sets that held lets through, of texts whose d first_docs lets through: a set's first place is enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for sets, _ in _texts(b.filter(pa.array(may_hold(first_docs.value, b.column("d").to_numpy()))) for b in batches):
            a, _ = sets.ids()
            at = np.flatnonzero(may_hold(held.value, a.view(np.int64)))
            at = at[np.unique(a[at], return_index=True)[1]]
            size = sets.n[at]
            each = _each(sets.starts[at], size)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(size))).astype(np.int32)), pa.array(sets.h[each].view(np.int64)))
            columns = {"id": pa.array(a[at].view(np.int64)), "tokens": lists} | ({"sketch": sets.sketches(at)} if sketched else {})
            yield pa.RecordBatch.from_pydict(columns)

    return run


def _with_ends(pairs: DataFrame, known: DataFrame, *columns: str) -> DataFrame:
    """Pairs (b, a) with the given columns of both sets as structs x (of a) and y (of b)."""
    for end, name in (("a", "x"), ("b", "y")):
        pairs = pairs.join(known.select(F.col("ord").alias(end), F.struct(*columns).alias(name)), end)
    return pairs


def _near(texts: DataFrame, pairs: DataFrame, sets: DataFrame, tables: Scratch, sketched: bool) -> DataFrame:
    """Of pairs (b, a) of numbers, the b's of which some a is at an earlier place and has a Jaccard similarity of 0.8 or more.

    sketched: whether most pairs are expected to fall, so that a test of parity bits comes before tokens move.
    """
    ends = tables.kept("ends", pairs.select(F.explode(F.array("a", "b")).alias("b")).distinct())
    used = tables.kept("used", _among(sets, ends, "id", "first").join(ends.withColumnRenamed("b", "ord"), "ord"))
    send = lambda values: sets.sparkSession.sparkContext.broadcast(residue_filter(values, FILTER_BITS))
    held = [send(used.select("id")), send(used.select("first.d").distinct())]
    found = texts.mapInArrow(_tokens(*held, sketched), "id long, tokens array<long>" + ", sketch array<long>" * sketched)
    tokens = found.groupBy("id").agg(*[F.first(c).alias(c) for c in found.columns[1:]])
    known = tables.kept("tokens", used.join(tokens, "id").select("ord", "first", F.size("tokens").alias("n"), *found.columns[1:]))
    for filled in held:  # every executor holds a copy on disk for Python
        filled.destroy()
    if sketched:
        apart = F.expr("aggregate(zip_with(x.sketch, y.sketch, (p, q) -> bit_count(p ^ q)), 0, (s, w) -> s + w)")  # a symmetric difference has this many tokens at least
        pairs = tables.kept("alike", _with_ends(pairs, known, "n", "sketch").where(9 * apart <= F.expr("x.n + y.n")).select("b", "a"))
    both = _with_ends(pairs, known, "first", "tokens")
    shared = F.size(F.array_intersect("x.tokens", "y.tokens"))
    return both.where(F.expr("x.first < y.first")).where(9 * shared >= 4 * (F.size("x.tokens") + F.size("y.tokens"))).select("b").distinct()  # shared / (x + y - shared) >= 4 / 5


def _hot_keys(sets: DataFrame, hot: int, sampled: int) -> list:
    """For each length of key a filter of those that more than `hot` sets share, judged by one in `sampled` sets; none where there are none."""
    spark, out = sets.sparkSession, []
    for level in range(1, LEVELS + 1):
        counts = sets.mapInArrow(_counted_keys(spark.sparkContext.broadcast(out), level, sampled), "key long").groupBy("key").agg(F.count("*").alias("sets"))
        bits = residue_filter(counts.where(F.col("sets") * sampled > hot).select("key"), FILTER_BITS)
        if not bits.any():
            break
        out.append(bits)
    return out


def _numbers(sets: DataFrame, numbers: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Which sets are among the numbers (b), exactly: a bit for each set, and the place of the first set of each range among these bits."""
    counts = sets.groupBy(F.shiftright("base", 33).alias("range")).agg(F.sum(F.length("rows")).alias("n")).collect()
    firsts = np.zeros(max((r.range for r in counts), default=0) + 2, np.int64)
    for r in counts:
        firsts[r.range + 1] = r.n // (8 * SET)
    firsts = np.cumsum(firsts)
    at = sets.sparkSession.createDataFrame([(i, x) for i, x in enumerate(firsts.tolist())], "range long, first long")
    slots = numbers.join(F.broadcast(at), F.shiftright("b", 33) == F.col("range")).select((F.col("first") + F.expr("b & 8589934591")).alias("slot"))
    return residue_filter(slots, 1 << max(16, int(firsts[-1]).bit_length())), firsts


def removed_sets(docs: DataFrame, hot: int = HOT, sampled: int = SAMPLED) -> tuple[DataFrame, DataFrame]:
    """(sets, described): sets has id, id2, first place (d, line), whether an earlier set is near and whether it has several places, of those where either holds; described has the places of all lines with tokens and all documents, packed."""
    spark = docs.sparkSession
    send = lambda values, bits=FILTER_BITS: spark.sparkContext.broadcast(residue_filter(values, bits))
    tables = Scratch(spark)
    texts = docs.select(*_row_key(F.col("doc_id"), F.col("text")), F.coalesce("text", F.lit("")).alias("text"), F.col("doc_id").isNotNull().alias("known"))
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    described = tables.kept("described", texts.mapInArrow(_described(4 * tasks), DESCRIBED))
    texts = texts.select("d", "text")
    rarity = np.zeros((PARTS, COUNTERS // PARTS), np.int64)
    for part, counts in described.where("counts IS NOT NULL").select("bucket", "counts").repartition(PARTS, "bucket").mapInArrow(_counted, "part int, counts binary").collect():
        rarity[part] = np.frombuffer(counts, np.int64)
    rank = np.empty(COUNTERS, np.uint16)
    rank[np.argsort(rarity.ravel(), kind="stable")] = np.arange(COUNTERS)
    held = spark.sparkContext.broadcast(rank)
    # stated, as work for each byte is large: merging small partitions would leave few tasks
    dealt = lambda rows: rows.repartition(tasks, "bucket").sortWithinPartitions("bucket")
    rarest = described.where("rows IS NOT NULL").select("bucket", "rows", "tokens").mapInArrow(_rarest(held), PACKED_SETS)
    places = tables.kept("places", described.where("places IS NOT NULL").select("places", "docs"))
    ranged = dealt(dealt(rarest).mapInArrow(_ranged(_bounds(places, RANGES * tasks)), PACKED_SETS))
    sets = tables.kept("sets", ranged.mapInArrow(_numbered, NUMBERED))  # numbers are fixed by being written
    tables.drop("described")
    packed = sets.select("base", "rows", "tokens")
    hot_keys = spark.sparkContext.broadcast(_hot_keys(packed, hot, sampled))
    gone = wanted = probes = left = None
    keys = sets.agg(F.sum("keys")).first()[0] or 0
    buckets = max(8 * tasks, keys // HELD_ROWS)
    low, high, went = 0, FIRST, None
    if len(hot_keys.value) == LEVELS:  # large groups of near copies: most go by one key each, so that their many keys are followed by few
        rows = packed.mapInArrow(_spread(hot_keys, None, buckets, _least_full), "bucket int, rows binary")
        met = tables.kept("met", dealt(rows).mapInArrow(_met(None, 0, 1, most=EARLIER), "b long, a long, off long, key long, more boolean"))
        gone = tables.kept("near", _near(texts, met.select("b", "a"), sets, tables, False))
        went = spark.sparkContext.broadcast(_numbers(sets, gone))
    while True:
        rows = packed.mapInArrow(_spread(hot_keys, wanted, buckets), "bucket int, rows binary")
        met = tables.kept("met", dealt(rows).mapInArrow(_met(probes, low, high, went), "b long, a long, off long, key long, more boolean"))
        if probes is None:  # the nearest of all keys; the others wait in left
            best = tables.kept("best", met.groupBy("b").agg(F.min_by("a", "off").alias("a"), (F.max("more") | (F.min("a") < F.max("a"))).alias("several")))
            pairs = best.select("b", "a")
        else:
            pairs = met.select("b", "a")
            pairs = tables.kept("pairs", (pairs if left is None else pairs.union(left)).distinct())
        near = tables.kept(f"near{low}-{high}", _near(texts, pairs, sets, tables, probes is not None))
        gone = near if gone is None else gone.union(near)
        more = tables.kept("more", met.where("more").select("b", "key").distinct().join(near, "b", "left_anti"))
        left = None
        if probes is None:
            undone = best.where("several").select("b").join(near, "b", "left_anti")
            left = tables.kept("left", met.join(undone, "b", "left_semi").select("b", "a").distinct().join(pairs, ["b", "a"], "left_anti"))
        if more.isEmpty() and (left is None or left.isEmpty()):
            break
        low, high = (high, high + NEXT) if probes is None else (high, high + STEP * (high - low))
        wanted, probes = send(more.select("key").distinct()), send(more.select(F.expr(SLOT).alias("slot")).distinct())
    for name in ("met", "best", "left", "pairs", "alike", "ends", "used", "tokens", "more"):
        tables.drop(name)
    marked = _among(sets, gone, "id", "id2", "first", "many").join(gone.select(F.col("b").alias("ord")).distinct().withColumn("near", F.lit(True)), "ord", "left")
    out = tables.kept("marked", marked.where("near OR many").select("id", "id2", "first", F.coalesce("near", F.lit(False)).alias("near")))
    tables.drop("sets")
    return out, places


def _gone(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(d, t, lines) as of removed_lines, and what removed_sets has of all documents."""
    sets, described = removed_sets(docs)
    held = docs.sparkSession.sparkContext.broadcast(residue_filter(sets.select("id")))
    gone = described.select("places").mapInArrow(_held(held), "d long, t long, line int, id long, id2 long").join(sets, ["id", "id2"]).where("near OR struct(d, line) > first").select("d", "t", "line")
    return gone.groupBy("d", "t").agg(F.array_sort(F.collect_set("line")).alias("lines")), described


def removed_lines(docs: DataFrame) -> DataFrame:
    """d, t (see _row_key), lines: the sorted numbers of the lines that go; documents that lose none are left out."""
    return _gone(docs)[0]


def _documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """d, t, whether there is a doc_id, and how many lines have tokens, of every document."""
    for batch in batches:
        for docs in batch.column("docs"):
            d, t, known, n = np.ascontiguousarray(np.frombuffer(docs.as_buffer(), np.int64).reshape(-1, DOC).T)
            yield pa.RecordBatch.from_arrays([pa.array(d), pa.array(t), pa.array(known > 0), pa.array(n)], names=["d", "t", "known", "n_lines"])


def _without(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = []
        for text, gone in zip(batch.column("text").to_pylist(), batch.column("_lines").to_pylist(), strict=True):
            if gone:
                gone = set(gone)
                text = "\n".join(x for i, x in enumerate(text.split("\n")) if i not in gone)
            texts.append(text)
        names = [n for n in batch.schema.names if n != "_lines"]
        yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if n == "text" else batch.column(n) for n in names], names=names)


def lines_removed(docs: DataFrame) -> DataFrame:
    """docs with their text without the lines that go; all rows and columns stay."""
    gone = removed_lines(docs).withColumnRenamed("lines", "_lines")
    own, names = set_aside(docs, "doc_id", "text")
    both = own.select("*", *_row_key(own["doc_id"], own["text"])).join(gone, ["d", "t"], "left").drop("d", "t")
    return restored(both.mapInArrow(_without, own.schema), docs, names)


def op3_lines(spark, sf_dir: str) -> DataFrame:
    """doc_id, n_lines (with tokens), n_removed, removed (comma-joined line numbers from 0) of every document."""
    from chainrelay.llm.common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    gone, described = _gone(docs)
    own = described.select("docs").mapInArrow(_documents, "d long, t long, known boolean, n_lines long")
    both = own.withColumn("doc_id", F.when(F.col("known"), F.col("d")).cast(docs.schema["doc_id"].dataType)).join(gone, ["d", "t"], "left")
    return both.select("doc_id", "n_lines", F.coalesce(F.size("lines").cast("long"), F.lit(0).cast("long")).alias("n_removed"), F.coalesce(F.array_join("lines", ","), F.lit("")).alias("removed"))
