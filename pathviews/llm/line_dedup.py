"""Fuzzy line deduplication: MinHash of normalised lines, bands, edit similarity, one line per group.

A line is normalised (lower case, digits as 0, white space as one blank). Lines of ``PAIR_WORDS`` words or more get MinHash
values of their neighbouring word pairs, lines of up to ``PLAIN_WORDS`` words values of their words (lines in between get
both, so that lines of either kind meet). Two lines meet under a key where one band of values is equal in both. Meeting
lines with enough values in common are verified by edit similarity of the normalised texts, in the first band they share
alone, and linked; of each connected group of lines the first occurrence in (document, line) order is kept. Equal normalised lines are one
line with a count from the start, so a line that every document has is one row.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from os.path import commonprefix

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.llm.common import byte_passes, components, documents, extended, free_name, mixed, prefix_sums, remembered, signed, span_hashes, tiled, written

SIMILARITY = 0.8
#: Lines of fewer words are left alone; a line without a word (rules, bullets) is none.
LEAST_WORDS = 1
#: Lines up to so many words meet by bands of word values; lines from so many words on by bands of word pair values.
PLAIN_WORDS, PAIR_WORDS = 12, 10
#: (bands, values a band, values that agree in pairs to be verified) of words and of word pairs.
PLAIN_BANDS, PAIR_BANDS = (8, 3, 7), (10, 2, 6)
#: Words, and pairs of words, of so many bytes together are values only of lines that have no longer ones: they are the
#: commonest, and lines that share nothing else would meet by them.
LATE_WORD, LATE_PAIR = 3, 8
#: A key's low bits tell its band: those of words come first.
BAND_MASK = 31
_SALT = np.random.default_rng(20_250_611).integers(0, 2**32, 24, dtype=np.uint32)

_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[ord("A") : ord("Z") + 1] += 32
_FOLD[ord("0") : ord("9") + 1] = ord("0")
#: Bytes that make a word: letters, digits, and all beyond ASCII. Words without any are rules and bullets, no features.
_LETTER = np.zeros(256, bool)
_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_BLANK = np.zeros(256, bool)
_BLANK[[9, 11, 12, 13, 32]] = True


def normalised(raw: bytes) -> bytes:
    return b" ".join(_FOLD[np.frombuffer(raw, np.uint8)].tobytes().split())


#: A line's columns of values, of 16 bits, four in a long: of words (short lines only), of word pairs (long lines only).
PLAIN_VALUES = [f"u{i}" for i in range(PLAIN_BANDS[0] * PLAIN_BANDS[1] // 4)]
PAIR_VALUES = [f"s{i}" for i in range(PAIR_BANDS[0] * PAIR_BANDS[1] // 4)]
VALUES = [*PLAIN_VALUES, *PAIR_VALUES]


def minhashes(features: np.ndarray, late: np.ndarray, starts: np.ndarray, many: int) -> np.ndarray:
    """``many`` MinHash values of 16 bits for each run of 32-bit features; runs begin at ``starts``, ``late`` ones come last.

    A value is the low half of the least of the features, each mixed with the value's salt: a salt alone, joined by
    exclusive or, would let salts with equal leading bits choose the same feature.
    """
    out = np.empty((len(starts), many), np.uint16)
    step = 1 << 10
    for i in range(0, len(starts), step):
        j = min(i + step, len(starts))
        here = slice(starts[i], starts[j] if j < len(starts) else len(features))
        part, last = features[here], late[here].astype(np.uint32) << np.uint32(31)
        at = starts[i:j] - starts[i]
        for k, salt in enumerate(_SALT[:many]):
            mix = (part ^ salt) * np.uint32(0x9E3779B1)
            mix ^= mix >> np.uint32(15)
            mix *= np.uint32(0x85EBCA77)
            mix ^= mix >> np.uint32(13)
            out[i:j, k] = np.minimum.reduceat(mix >> np.uint32(1) | last, at).astype(np.uint16)
    return out


def runs_of(chosen: np.ndarray, starts: np.ndarray, many: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(positions, starts) of the chosen runs alone."""
    sizes = many[chosen]
    begin = np.concatenate(([0], np.cumsum(sizes)[:-1])) if len(sizes) else sizes
    return np.arange(sizes.sum()) + np.repeat(starts[chosen] - begin, sizes), begin


def line_values(words: np.ndarray, sizes: np.ndarray, starts: np.ndarray, many: np.ndarray) -> list[pa.Array]:
    """The ``VALUES`` of each line, as columns; ``words`` are word hashes, ``sizes`` their bytes, lines begin at ``starts``."""
    columns: list[pa.Array] = []
    for names, chosen, paired in ((PLAIN_VALUES, many <= PLAIN_WORDS, False), (PAIR_VALUES, many >= PAIR_WORDS, True)):
        values = np.zeros((len(starts), 4 * len(names)), np.uint16)
        own = np.flatnonzero(chosen)
        if len(own):
            at, begin = runs_of(own, starts + paired, many - paired)
            features = mixed(words[at] * np.uint64(3) + words[at - 1]) if paired else words[at]
            late = sizes[at] + sizes[at - 1] <= LATE_PAIR if paired else sizes[at] <= LATE_WORD
            values[own] = minhashes((features >> np.uint64(32)).astype(np.uint32), late, begin, values.shape[1])
        columns += [pa.array(c, mask=~chosen) for c in values.view(np.int64).T]
    return columns


def lines(docs: DataFrame, key: list[str], text: str = "text", least_words: int = LEAST_WORDS) -> DataFrame:
    """One row per line with enough words: the key columns, line number, ``line`` (a hash of the normalised line), its ``VALUES``."""
    schema = extended(docs.select(*key), "number int, line long, " + ", ".join(f"{v} long" for v in VALUES))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = schema.fieldNames()
        remembered("lines")
        for batch in batches:
            for row, end, data, bounds in byte_passes(batch.column(text)):
                if not len(data):
                    continue
                folded = _FOLD[data]
                edge = np.zeros(len(data) + 1, bool)  # a line begins here
                edge[bounds[:-1]] = True
                breaks = np.flatnonzero(data == 10)
                edge[breaks + 1] = True
                gap = _BLANK[data]
                gap[breaks] = True
                solid = np.concatenate(([False], ~gap, [False]))
                begin = solid[1:-1] & (~solid[:-2] | edge[:-1])
                at = np.flatnonzero(begin)
                if not len(at):
                    continue
                # a word ends at a gap, or where the next document begins
                stops = np.flatnonzero(np.append(gap, True) | edge)
                until = stops[np.searchsorted(stops, at, "right")]
                spoken = _LETTER[data[at]]
                for i in np.flatnonzero(~spoken):  # few words begin with a mark
                    spoken[i] = _LETTER[data[at[i] : until[i]]].any()
                at, until = at[spoken], until[spoken]
                if not len(at):
                    continue
                words = span_hashes(prefix_sums(folded), at, until)
                line_of = np.cumsum(edge)[at]
                first = np.concatenate(([True], line_of[1:] != line_of[:-1]))
                starts = np.flatnonzero(first)
                many = np.diff(np.append(starts, len(at)))
                values = line_values(words, until - at, starts, many)
                # a line's hash: its word hashes in order
                order = np.arange(len(words)) - np.repeat(starts, many)
                own = mixed(np.add.reduceat(mixed(words + order.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), starts))
                keep = many >= least_words
                place = at[starts][keep]
                doc = np.searchsorted(bounds, place, "right") - 1
                number = np.searchsorted(breaks, place) - np.searchsorted(breaks, bounds[doc])
                taken = pa.array(doc + row)
                columns = [batch.column(c).take(taken) for c in key]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(number.astype(np.int32)), signed(own[keep]), *(v.filter(pa.array(keep)) for v in values)], names=names)

    return docs.select(*key, text).mapInArrow(work, schema)


def block_keys() -> str:
    """SQL for the keys of a line's bands."""

    def keys(values: list[str], bands: int, width: int, first: int) -> str:
        value = lambda i: f"((shiftrightunsigned({values[i // 4]}, {16 * (i % 4)}) & 65535L) << {16 * (i % width)})"
        joint = (" | ".join(value(b * width + i) for i in range(width)) for b in range(bands))
        each = (f"xxhash64({first + b}, {j}) & {~BAND_MASK}L | {first + b}L" for b, j in enumerate(joint))
        return f"if({values[0]} is null, cast(array() as array<bigint>), array({', '.join(each)}))"

    return f"concat({keys(PLAIN_VALUES, *PLAIN_BANDS[:2], 0)}, {keys(PAIR_VALUES, *PAIR_BANDS[:2], PLAIN_BANDS[0])})"


def values_met() -> list[F.Column]:
    """The values that the key ``block`` was made of, as columns v0, v1 ..."""
    plain = (F.col("block").bitwiseAND(BAND_MASK)) < PLAIN_BANDS[0]
    pairs = [F.col(c) for c in PAIR_VALUES] + [F.lit(0).cast("long")] * (len(PLAIN_VALUES) - len(PAIR_VALUES))
    return [F.when(plain, F.col(u)).otherwise(s).alias(v) for u, s, v in zip(PLAIN_VALUES, pairs, MET, strict=True)]


#: The values' columns where lines meet.
MET = [f"v{i}" for i in range(len(PLAIN_VALUES))]
ROWS = ", ".join(["block long", "line long", *(f"{v} long" for v in MET)])


#: Lines in one tile of a key's bucket; a larger bucket is compared tile against tile.
TILE_ROWS = 8192


def within(a: str, b: str, most: int) -> bool:
    """Whether the edit distance is at most ``most``: what both ends share is cut, and the rest goes bit-parallel."""
    if abs(len(a) - len(b)) > most:
        return False
    start = len(commonprefix((a, b)))
    a, b = a[start:], b[start:]
    end = len(commonprefix((a[::-1], b[::-1])))
    a, b = a[: len(a) - end], b[: len(b) - end]
    if len(a) < len(b):
        a, b = b, a
    if len(a) <= most or not b:
        return len(a) <= most
    # the columns of the distance table as vertical differences of +1 and -1, one bit a row
    match: dict[str, int] = {}
    for i, x in enumerate(a):
        match[x] = match.get(x, 0) | 1 << i
    full, top = (1 << len(a)) - 1, 1 << (len(a) - 1)
    up, down, distance = full, 0, len(a)
    for left, y in enumerate(b):
        eq = match.get(y, 0)
        cross = (((eq & up) + up) ^ up) | eq | down
        plus, minus = down | ~(cross | up) & full, up & cross
        if plus & top:
            distance += 1
        elif minus & top:
            distance -= 1
        if distance - (len(b) - 1 - left) > most:
            return False
        plus = (plus << 1 | 1) & full
        up, down = (minus << 1) & full | ~((eq | down) | plus) & full, plus & (eq | down)
    return distance <= most


#: Words looked ahead on both sides for where two lines agree again.
AHEAD = 5


def replaced(x: list[str], y: list[str], most: int) -> int:
    """Characters that replacing, inserting and deleting whole words takes from one line's words to the other's, along an
    alignment found by looking a few words ahead: no less than the edit distance. Gives up beyond ``most``."""
    i = j = cost = 0
    n, m = len(x), len(y)
    while i < n and j < m:
        p, q = x[i], y[j]
        if p == q:
            i += 1
            j += 1
            continue
        # the nearest words that agree again: first the next ones, then those that skip fewest words
        k = l = 1
        if i + 1 < n and j + 1 < m and x[i + 1] != y[j + 1]:
            for k, l in _SKIPS:
                if i + k < n and j + l < m and x[i + k] == y[j + l]:
                    break
            else:
                k = l = 1
        if k == l == 1:
            cost += max(len(p), len(q))
        else:
            cost += max(sum(map(len, x[i : i + k])) + k, sum(map(len, y[j : j + l])) + l)
        if cost > most:
            return cost
        i += k
        j += l
    return cost + sum(map(len, x[i:])) + n - i + sum(map(len, y[j:])) + m - j


_SKIPS = sorted(((k, l) for k in range(AHEAD) for l in range(AHEAD) if k + l and (k, l) != (1, 1)), key=lambda s: (max(s), sum(s)))


def alike(a: str, b: str, similarity: float = SIMILARITY, x: list[str] | None = None, y: list[str] | None = None) -> bool:
    """Whether the edit similarity of two lines reaches ``similarity``; ``x`` and ``y`` are their words, if they are known."""
    most = int(max(len(a), len(b)) * (1 - similarity) + 1e-9)
    if abs(len(a) - len(b)) > most:
        return False
    return replaced(a.split(" ") if x is None else x, b.split(" ") if y is None else y, most) <= most or within(a, b, most)


def buckets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Whole buckets (equal ``block``) from batches in the order of blocks; many whole small ones may come at once."""
    held: list[pd.DataFrame] = []
    for batch in batches:
        if not len(batch):
            continue
        blocks = batch.block.to_numpy()
        last = int(np.searchsorted(blocks, blocks[-1]))
        if last:
            yield pd.concat([*held, batch.iloc[:last]], ignore_index=True)
            held = [batch.iloc[last:]]
        elif held and held[-1].block.iloc[-1] != blocks[-1]:
            yield pd.concat(held, ignore_index=True)
            held = [batch]
        else:
            held.append(batch)
    if held:
        yield pd.concat(held, ignore_index=True)


def _near_offsets(frame: pd.DataFrame, open_pairs: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of rows of one bucket with enough values in common, by growing offset; each pair in the first band it shares.
    ``open_pairs`` tells which of some pairs are still of use; no others are looked at."""
    block = frame.block.to_numpy()
    values = np.ascontiguousarray(frame[MET].to_numpy(np.int64)).view(np.uint16)
    band = block & BAND_MASK
    kinds = ((band < PLAIN_BANDS[0], PLAIN_BANDS, 0), (band >= PLAIN_BANDS[0], PAIR_BANDS, PLAIN_BANDS[0]))
    k, i = 1, np.arange(len(block) - 1)
    while True:
        # rows are in the order of blocks: a row without a partner at one offset has none at a larger one
        i = i[i < len(block) - k]
        i = i[block[i + k] == block[i]]
        if not len(i):
            return
        useful = i[open_pairs(i, i + k)]
        for own, (bands, width, least), first in kinds:
            some = useful[own[useful]]
            for part in (some[n : n + PAIR_ROWS] for n in range(0, len(some), PAIR_ROWS)):
                same = values[part, : bands * width] == values[part + k, : bands * width]
                enough = same.sum(axis=1) >= least
                part, same = part[enough], same[enough]
                part = part[same.reshape(-1, bands, width).all(axis=2).argmax(axis=1) == band[part] - first]
                if len(part):
                    yield part, part + k
        k += 1


#: Pairs whose values are compared at a time.
PAIR_ROWS = 1 << 16


def near_members(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Of each bucket the lines that have enough values in common with another one."""
    for frame in buckets(batches):
        marks = np.zeros(len(frame), bool)
        for i, j in _near_offsets(frame, lambda i, j, marks=marks: ~(marks[i] & marks[j])):
            marks[i] = marks[j] = True
        yield frame.loc[marks, ["block", "line", *MET]]


#: Characters of the longest line whose edit distances are worked out for many pairs at once.
VECTOR_CHARS = 1024
#: Pairs, and entries of their tables of matches (for 64 different characters), that are worked on at a time.
VECTOR_PAIRS, VECTOR_ENTRIES = 1024, 1 << 19
#: Columns after which pairs that are decided leave.
VECTOR_COLUMNS = 16


class Texts:
    """Lines as one array of character codes, with the edit distances of many pairs worked out side by side."""

    def __init__(self, body: list[str]):
        points = np.frombuffer("".join(body).encode("utf-32-le", "surrogatepass"), np.uint32)
        seen = np.zeros(int(points.max(initial=0)) + 1, bool)
        seen[points] = True
        self.codes = (np.cumsum(seen) - 1).astype(np.int32)[points]
        self.sizes = np.fromiter(map(len, body), np.int64, len(body))
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.many = int(seen.sum())

    def within(self, i: np.ndarray, j: np.ndarray, most: np.ndarray) -> np.ndarray:
        """For each pair of lines whether their edit distance is at most ``most``."""
        swap = self.sizes[i] < self.sizes[j]
        i, j = np.where(swap, j, i), np.where(swap, i, j)
        out = self.sizes[i] - self.sizes[j] <= most
        rest = np.flatnonzero(out)
        rest = rest[np.argsort(self.sizes[i[rest]], kind="stable")]
        for n in range(0, len(rest), VECTOR_PAIRS):
            own = rest[n : n + VECTOR_PAIRS]
            head, tail = self._ends(i[own], j[own])
            rows, columns = (self.sizes[x[own]] - head - tail for x in (i, j))
            # what is left of the longer line may be replaced as a whole
            hard = np.flatnonzero(rows > most[own])
            hard = hard[np.argsort(rows[hard], kind="stable")]
            while len(hard):
                at_once = max(64, VECTOR_ENTRIES // (64 * (int(rows[hard[0]] + 63) // 64)))
                at_once = min(at_once, int(np.searchsorted(rows[hard], 2 * rows[hard[0]] + 128)))
                part, hard = hard[:at_once], hard[at_once:]
                words = int(rows[part[-1]] + 63) // 64
                place = own[part]
                out[place] = self._parallel(self.starts[i[place]] + head[part], rows[part], self.starts[j[place]] + head[part], columns[part], most[place], words)
        return out

    def _grid(self, starts: np.ndarray, sizes: np.ndarray, step: int = 1) -> np.ndarray:
        """Codes of one stretch a row, forward or back from its start; beyond its size they mean nothing."""
        at = starts[:, None] + step * np.arange(int(sizes.max(initial=0)))
        return self.codes[np.clip(at, 0, max(len(self.codes) - 1, 0))]

    def _ends(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Characters that both of a pair's lines begin with, and that both end with; ``j`` are the shorter lines."""
        shared, left = [], self.sizes[j]
        for step in (1, -1):
            begin = [self.starts[x] if step == 1 else self.starts[x] + self.sizes[x] - 1 for x in (i, j)]
            apart = self._grid(begin[0], left, step) != self._grid(begin[1], left, step)
            apart = np.concatenate((apart, np.ones((len(i), 1), bool)), axis=1)
            shared.append(np.minimum(apart.argmax(axis=1), left))
            left = left - shared[-1]
        return shared[0], shared[1]

    def _parallel(self, a: np.ndarray, rows: np.ndarray, b: np.ndarray, columns: np.ndarray, most: np.ndarray, words: int) -> np.ndarray:
        """The columns of the distance tables as vertical differences of +1 and -1, one bit a row, in ``words`` longs a pair.

        A pair's last row is the top bit of its last long. The bits below its first row stay without differences and
        pass on the difference of +1 that enters at the bottom.
        """
        one, top, pairs = np.uint64(1), np.uint64(63), len(a)
        lanes, first = np.arange(pairs), 64 * words - rows
        left, right = self._grid(a, rows).T, self._grid(b, columns).T
        # only characters of these pairs have a row in the table
        seen = np.zeros(self.many, bool)
        seen[left] = seen[right] = True
        places = (np.cumsum(seen) - 1) * pairs
        match = np.zeros((words, int(seen.sum()) * pairs), np.uint64)
        r, lane = np.nonzero(np.arange(len(left))[:, None] < rows)
        bit = first[lane] + r
        np.add.at(match.ravel(), (bit >> 6) * match.shape[1] + places[left[r, lane]] + lane, one << (bit & 63).astype(np.uint64))
        below = np.clip(first - 64 * np.arange(words)[:, None], 0, 64)
        up = np.where(below < 64, ~np.uint64(0) << np.minimum(below, 63).astype(np.uint64), np.uint64(0))
        down = np.zeros_like(up)
        right = places[right]
        distance, out = rows.copy(), np.zeros(pairs, bool)
        free: list[np.ndarray] = []
        for c in range(len(right)):
            if not free or free[0].shape != up.shape:
                free = [np.empty_like(up) for _ in range(6)]
                smaller = np.empty(up.shape, bool)
            eq, total, cross, plus, minus, carried = free
            match.take(right[c, lanes] + lanes, axis=1, out=eq, mode="clip")
            np.bitwise_and(eq, up, out=cross)
            np.add(cross, up, out=total)
            np.less(total, cross, out=smaller)
            over = smaller[:-1]
            while over.any():  # few carries go further than the next long
                np.copyto(carried[1:], over)
                total[1:] += carried[1:]
                over = over & (total[1:] == 0)
                over = np.concatenate((np.zeros((1, len(lanes)), bool), over[:-1]))
            eq |= down
            total ^= up
            total |= eq
            np.bitwise_or(total, up, out=plus)
            np.invert(plus, out=plus)
            plus |= down
            np.bitwise_and(up, total, out=minus)
            change = (plus[-1] >> top).view(np.int64) - (minus[-1] >> top).view(np.int64)
            change *= columns > c  # a pair past its last column stays as it is
            distance += change
            for x, low in ((plus, one), (minus, np.uint64(0))):
                np.right_shift(x, top, out=carried)
                x += x
                x[0] |= low
                x[1:] |= carried[:-1]
            np.bitwise_or(eq, plus, out=up)
            np.invert(up, out=up)
            up |= minus
            np.bitwise_and(plus, eq, out=down)
            if c % VECTOR_COLUMNS == VECTOR_COLUMNS - 1 or c + 1 == len(right):
                ahead = np.maximum(columns - 1 - c, 0)
                stay = (ahead > 0) & (distance - ahead <= most)
                out[lanes[(ahead == 0) & (distance <= most)]] = True
                if not stay.any():
                    break
                if not stay.all():
                    lanes, columns, distance, most = lanes[stay], columns[stay], distance[stay], most[stay]
                    up, down = np.ascontiguousarray(up[:, stay]), np.ascontiguousarray(down[:, stay])
        return out


#: Pairs that are gathered, over offsets, before they are verified side by side, and characters of whole buckets.
VERIFIED_PAIRS, VERIFIED_CHARS = 8192, 1 << 23


def gathered(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Frames of whole buckets, put together up to about ``VERIFIED_CHARS`` of text."""
    held, chars = [], 0
    for frame in frames:
        own = int(frame.body.str.len().sum())
        if held and chars + own > VERIFIED_CHARS:
            yield pd.concat(held, ignore_index=True)
            held, chars = [], 0
        held.append(frame)
        chars += own
    if held:
        yield pd.concat(held, ignore_index=True)


def linked_members(similarity: float):
    """Of each bucket links that span the groups of verified pairs; pairs already joined are not verified again."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in gathered(buckets(batches)):
            line, body = frame.line.to_numpy(), frame.body.tolist()
            texts = Texts([x if len(x) <= VECTOR_CHARS else "" for x in body])
            sizes = np.fromiter(map(len, body), np.int64, len(body))
            words = [x.split(" ") for x in body]
            root, found, held = np.arange(len(body)), [], []

            def find(i: int, root: np.ndarray = root) -> int:
                while root[i] != i:
                    root[i] = root[root[i]]
                    i = root[i]
                return i

            def apart(i: np.ndarray, j: np.ndarray, root: np.ndarray = root) -> np.ndarray:
                return root[i] != root[j]

            def verify(root: np.ndarray = root, find=find, held: list = held, found: list = found, sizes: np.ndarray = sizes, texts: Texts = texts, body: list = body, words: list = words) -> None:
                i, j = (np.concatenate(x) for x in zip(*held, strict=True))
                held.clear()
                longest = np.maximum(sizes[i], sizes[j])
                most = (longest * (1 - similarity) + 1e-9).astype(np.int64)
                fit = np.flatnonzero((np.abs(sizes[i] - sizes[j]) <= most) & (root[i] != root[j]))
                i, j, most, longest = i[fit], j[fit], most[fit], longest[fit]
                hard = []
                for n, (p, q, k) in enumerate(zip(i.tolist(), j.tolist(), most.tolist(), strict=True)):
                    x, y = find(p), find(q)
                    if x != y:
                        if replaced(words[p], words[q], k) <= k:
                            root[y] = x
                            found.append((p, q))
                        else:
                            hard.append(n)
                # others may have been joined meanwhile
                hard = np.array([n for n in hard if find(i[n]) != find(j[n])], np.int64)
                i, j, most, short = i[hard], j[hard], most[hard], longest[hard] <= VECTOR_CHARS
                good = np.zeros(len(i), bool)
                good[short] = texts.within(i[short], j[short], most[short])
                for n in np.flatnonzero(good | ~short):
                    x, y = find(i[n]), find(j[n])
                    if x != y and (short[n] or within(body[i[n]], body[j[n]], int(most[n]))):
                        root[y] = x
                        found.append((i[n], j[n]))
                while True:  # every row points to its root again
                    above = root[root]
                    if (above == root).all():
                        return
                    root[:] = above

            offset = 1
            for i, j in _near_offsets(frame, apart):
                # the first offsets are verified at once, as they join most of a group
                if held and (offset & (offset - 1) == 0 and j[0] - i[0] > offset or sum(len(x) for x, _ in held) >= VERIFIED_PAIRS):
                    verify()
                    some = root[i] != root[j]
                    i, j = i[some], j[some]
                if len(i):
                    offset = int(j[0] - i[0])
                    held.append((i, j))
            if held:
                verify()
            ends = np.array(found, np.int64).reshape(-1, 2)
            yield pd.DataFrame({"a": line[ends[:, 0]], "b": line[ends[:, 1]]})

    return work


def line_groups(kinds: DataFrame, docs: DataFrame, key: list[str], similarity: float = SIMILARITY) -> DataFrame:
    """(line, root) for the distinct lines (line, values, and a place: key columns and number) linked to another one.

    Every pair that meets under a key is looked at, in buckets or tiles of bounded size, each in one task, which return
    links that span the groups rather than all pairs.
    """
    keyed = kinds.select("line", F.explode(F.expr(block_keys())).alias("block"))
    # most keys have one line; what is left after the window is small
    met = written(keyed.withColumn("n", F.count("*").over(W.partitionBy("block"))).where("n > 1"))
    met = tiled(met, "block", "line", TILE_ROWS, BAND_MASK).join(kinds.select("line", *VALUES), "line").select("block", "line", *values_met())
    near = written(met.repartition("block").sortWithinPartitions("block").mapInPandas(near_members, ROWS))
    # only lines that may have a partner bring their text
    wanted = near.select("line").distinct()
    places = kinds.join(wanted, "line").groupBy(*key).agg(F.collect_list(F.struct("line", "number")).alias("lines"))
    texts = docs.select(*key, "text").join(places, key).select(F.split("text", "\n").alias("all"), F.explode("lines").alias("l"))
    texts = texts.select("l.line", F.trim(F.regexp_replace(F.translate(F.lower(F.get("all", F.col("l.number"))), "123456789", "000000000"), r"[ \t\x0B\f\r]+", " ")).alias("body"))
    full = near.join(written(texts.dropDuplicates(["line"])), "line").select("block", "line", *MET, "body")
    links = full.repartition("block").sortWithinPartitions("block").mapInPandas(linked_members(similarity), "a long, b long")
    linked = components(links, "a", "b")
    return linked.select(F.col("node").alias("line"), F.col("component").alias("root"))


def surplus_lines(docs: DataFrame, key: list[str], similarity: float = SIMILARITY) -> DataFrame:
    """(key columns, number) of the lines to remove: every occurrence in a group but its first."""
    occurrences = written(lines(docs, key))
    # equal lines are one kind from here on, with their number and first place
    kinds = occurrences.groupBy("line").agg(*[F.min(v).alias(v) for v in VALUES], F.count("*").alias("n"), F.min(F.struct(*key, "number")).alias("at"))
    kinds = written(kinds.select("line", *VALUES, "n", "at.*"))
    groups = line_groups(kinds, docs, key, similarity)
    # only lines that occur again, or are linked, matter from here on
    rooted = kinds.join(groups, "line", "left").where("n > 1 or root is not null")
    rooted = written(rooted.select("line", F.coalesce("root", "line").alias("root"), F.struct(*key, "number").alias("first")))
    kept = rooted.groupBy("root").agg(F.min("first").alias("kept"))
    marks = rooted.select("line", "root").join(kept, "root").select("line", F.col("kept").alias("kept"))
    here = F.struct(*key, "number")
    return occurrences.select(*key, "number", "line").join(marks, "line").where(here != F.col("kept")).select(*key, "number")


def _keyed(docs: DataFrame, id_col: str) -> DataFrame:
    """Repeated ids are told apart by their text; a null id counts as the smallest."""
    return docs.select(F.coalesce(id_col, F.lit(-(2**63))).alias("key_id"), F.xxhash64("text").alias("key_text"), "text")


def removed_name(columns: list[str]) -> str:
    """The column in which ``drop_fuzzy_lines`` lists removed lines, for a table of these columns."""
    return free_name("removed_lines", columns)


def drop_fuzzy_lines(docs: DataFrame, id_col: str = "doc_id", similarity: float = SIMILARITY) -> DataFrame:
    """``docs`` with ``text`` rid of surplus lines, and ``removed_lines``, the numbers of the lines that went.

    Null texts stay null and empty ones empty; lines without a word stay. Ties between occurrences fall to the
    smallest id, then text hash, then line number; a repeated row (same id and text) keeps or loses the same lines in
    each copy. A document all of whose lines go has an empty text. Other columns pass through, clashing names included:
    where ``docs`` has a column ``removed_lines``, the new one has underscores in front (``removed_name``).
    """
    keyed = _keyed(docs, id_col)
    surplus = surplus_lines(keyed, ["key_id", "key_text"], similarity)
    marks = removed_name(docs.columns)
    own_id, own_text = free_name("key_id", docs.columns), free_name("key_text", docs.columns)
    per = surplus.groupBy(F.col("key_id").alias(own_id), F.col("key_text").alias(own_text)).agg(F.sort_array(F.collect_set("number")).alias(marks))
    rows = docs.withColumns({own_id: F.coalesce(id_col, F.lit(-(2**63))), own_text: F.xxhash64("text")})
    joined = rows.join(per, [own_id, own_text], "left").withColumn(marks, F.coalesce(marks, F.array().cast("array<int>")))
    shorter = F.expr(f"array_join(filter(split(text, '\\n'), (x, i) -> not array_contains(`{marks}`, i)), '\\n')")
    text = F.when(F.size(marks) > 0, shorter).otherwise(F.col("text"))
    return joined.select(*[text.alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns], marks)


def op2_fuzzy_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per document: doc_id, n_lines, n_removed, the removed line numbers and a hash of the text that stays."""
    result = drop_fuzzy_lines(documents(spark, sf_dir, "doc_id", "text"))
    n = F.size(F.split(F.coalesce("text", F.lit("")), "\n"))
    gone = F.size("removed_lines")
    whole = F.when(F.col("text") == "", gone).otherwise(n + gone)
    return result.select("doc_id", F.when(gone > 0, whole).otherwise(n).cast("long").alias("n_lines"), gone.cast("long").alias("n_removed"), "removed_lines", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def brute_force(texts: dict[int, str | None], similarity: float = SIMILARITY) -> dict[int, list[int]]:
    """Removed line numbers by the edit similarity of all lines with all lines alone (small fixtures)."""
    occurrences = []
    for doc, text in sorted(texts.items()):
        for number, line in enumerate((text or "").encode().split(b"\n")):
            body = normalised(line)
            words = [w for w in body.split() if _LETTER[np.frombuffer(w, np.uint8)].any()]
            if len(words) >= LEAST_WORDS:
                occurrences.append((doc, number, b" ".join(words), body.decode()))
    root = list(range(len(occurrences)))

    def find(i: int) -> int:
        while root[i] != i:
            i = root[i]
        return i

    first: dict[bytes, int] = {}
    for i, o in enumerate(occurrences):
        root[i] = first.setdefault(o[2], i)
    kinds = sorted(first.values(), key=lambda i: len(occurrences[i][3]))
    sizes = np.array([len(occurrences[i][3]) for i in kinds])
    # each edit changes the numbers of two characters at most, by one each, and those of four pairs of neighbouring ones
    code = [np.frombuffer(occurrences[i][3].encode("utf-32-le"), np.uint32).astype(np.int64) for i in kinds]
    ones = np.array([np.bincount(c % 64, minlength=64) for c in code], np.int32).reshape(len(kinds), 64)
    twos = np.array([np.bincount((c[1:] * 31 + c[:-1]) % 509, minlength=509) for c in code], np.int32).reshape(len(kinds), 509)
    for n, i in enumerate(kinds):
        most = int(sizes[n] * (1 - similarity) + 1e-9)
        may = np.arange(np.searchsorted(sizes, sizes[n] - most), n)
        may = may[abs(ones[may] - ones[n]).sum(axis=1) <= 2 * most]
        for m in may[abs(twos[may] - twos[n]).sum(axis=1) <= 4 * most]:
            x, y = find(i), find(kinds[m])
            if x != y and alike(occurrences[i][3], occurrences[kinds[m]][3], similarity):
                root[max(x, y)] = min(x, y)
    out: dict[int, list[int]] = {d: [] for d in texts}
    for i, (doc, number, *_) in enumerate(occurrences):
        if find(i) != i:
            out[doc].append(number)
    return out


def edit_distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(new[-1] + 1, row[j] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]
