"""External induced sorting: suffixes and their common prefixes through disk-backed bucket queues, in bounded memory.

A level of the recursion finds the leftmost smaller suffixes of its text (those smaller than the next suffix, after one
that is larger), names the substrings between them by sorting runs of tuples (group, packed symbols, place), and recurses
on the names unless all differ. Their order induces that of the larger suffixes and this that of the smaller ones. What
induces is a monotone priority queue: each symbol has a bucket, and a tuple (bucket, place, common prefix) that a suffix
pushes comes out in the order it came in. At the lowest level tuples carry the prefix they share with the tuple before
them: one symbol more than the least of all values that came out between the two that pushed them.

Every array of a level's size is laid out by room(): beyond MEMORY bytes it is a file of the task's own, unnamed, which
goes with the task. All else holds BLOCK entries at a time, so a text far larger than memory takes no more than that.
"""

from __future__ import annotations

import mmap
import tempfile
from collections.abc import Callable, Iterable, Iterator

import numpy as np

#: Bytes of one array that stay in memory, and entries that are worked on at once.
MEMORY, BLOCK = 16 << 20, 1 << 17
#: Buckets up to this size are worked through together, up to so many entries.
SMALL, TOGETHER = 4_096, 65_536


def room(n: int, dtype: type = np.int32) -> np.ndarray:
    """An array of n values; one beyond MEMORY is backed by a file."""
    if n * np.dtype(dtype).itemsize <= MEMORY:
        return np.empty(n, dtype)
    with tempfile.TemporaryFile() as file:
        file.truncate(n * np.dtype(dtype).itemsize)
        return np.frombuffer(mmap.mmap(file.fileno(), 0), dtype)


def blocks(n: int, back: bool = False) -> Iterator[tuple[int, int]]:
    cuts = [(at, min(at + BLOCK, n)) for at in range(0, n, BLOCK)]
    return iter(cuts[::-1] if back else cuts)


class Spool:
    """Columns of tuples that grow at their end, kept in a file beyond MEMORY."""

    def __init__(self, dtype: np.dtype):
        self.dtype, self.n = np.dtype(dtype), 0
        self.file = tempfile.SpooledTemporaryFile(max_size=MEMORY)

    def add(self, rows: np.ndarray) -> None:
        self.file.seek(self.n * self.dtype.itemsize)
        self.file.write(np.ascontiguousarray(rows, self.dtype).tobytes())
        self.n += len(rows)

    def read(self, at: int, stop: int) -> np.ndarray:
        self.file.seek(at * self.dtype.itemsize)
        return np.frombuffer(self.file.read((min(stop, self.n) - at) * self.dtype.itemsize), self.dtype)


TUPLE = np.dtype([("group", np.int64), ("word", np.uint64), ("at", np.int64)])


def in_order(rows: np.ndarray) -> np.ndarray:
    if len(rows) and (rows["group"] == rows["group"][0]).all():
        return rows[np.argsort(rows["word"])]
    return rows[np.lexsort((rows["word"], rows["group"]))]


def sorted_tuples(parts: Iterable[np.ndarray]) -> Iterator[np.ndarray]:
    """Tuples by group and word: sorted runs of MEMORY bytes, merged a block at a time."""
    spool, cuts, held, size = Spool(TUPLE), [0], [], 0

    def flush() -> None:
        spool.add(in_order(np.concatenate(held)))
        cuts.append(spool.n)

    for rows in parts:
        if held and (size + len(rows)) * TUPLE.itemsize > MEMORY:
            flush()
            held, size = [], 0
        held.append(rows)
        size += len(rows)
    if spool.n == 0:
        rows = in_order(np.concatenate(held)) if held else np.empty(0, TUPLE)
        for lo, hi in blocks(len(rows)):
            yield rows[lo:hi]
        return
    flush()
    done, ends = cuts[:-1], cuts[1:]
    step = max(64, BLOCK // len(ends))

    def more(i: int) -> np.ndarray:
        rows = spool.read(done[i], min(done[i] + step, ends[i]))
        done[i] += len(rows)
        return rows

    held = [more(i) for i in range(len(ends))]
    while any(map(len, held)):
        bounds = [(int(h["group"][-1]), int(h["word"][-1])) for h, at, end in zip(held, done, ends, strict=True) if at < end]
        out = held
        if bounds:
            group, word = min(bounds)
            upto = [int(((h["group"] < group) | ((h["group"] == group) & (h["word"] <= np.uint64(word)))).sum()) for h in held]
            out = [h[:n] for h, n in zip(held, upto, strict=True)]
            held = [h[n:] if n < len(h) else more(i) for i, (h, n) in enumerate(zip(held, upto, strict=True))]
        else:
            held = []
        yield in_order(np.concatenate(out))


def leftmost(text: np.ndarray, sigma: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places of the leftmost smaller suffixes, ascending, and of each symbol the larger and the smaller suffixes."""
    n = len(text)
    larger, smaller = room(sigma, np.int64), room(sigma, np.int64)
    larger[:], smaller[:] = 0, 0
    spool, follows, symbol = Spool(np.int64), True, -1
    for lo, hi in blocks(n, back=True):
        own = np.append(text[lo:hi].astype(np.int64), symbol)
        step = np.sign(np.diff(own))
        here = np.arange(hi - lo)
        nearest = np.minimum.accumulate(np.where(step != 0, here, hi - lo)[::-1])[::-1]
        is_smaller = np.where(nearest == hi - lo, follows, step[np.minimum(nearest, hi - lo - 1)] > 0)
        if hi == n:
            is_smaller[-1] = True
        np.add.at(larger, own[:-1][~is_smaller], 1)
        np.add.at(smaller, own[:-1][is_smaller], 1)
        after = np.append(is_smaller[1:], follows)
        at = np.flatnonzero(~is_smaller & after) + lo + 1
        spool.add(at[at < n][::-1])
        follows, symbol = bool(is_smaller[0]), int(own[0])
    out = room(spool.n, np.int64)
    for lo, hi in blocks(spool.n):
        out[spool.n - hi : spool.n - lo] = spool.read(lo, hi)[::-1]
    return out, larger, smaller


def named(text: np.ndarray, left: np.ndarray, sigma: int) -> tuple[np.ndarray, bool]:
    """Of the substrings from each leftmost place to the next, both included, names in their order; whether all differ.

    Packed symbols are compared a word at a time; only groups that are equal and go on are sorted again. A substring that
    ends is filled up with a symbol above all others: the one that goes on has a larger suffix there, which is less.
    """
    n, m = len(text), len(left)
    bits = int(sigma).bit_length()
    fill, per = (1 << bits) - 1, 63 // bits
    names = room(m, np.int64)
    differ = True

    def word(at: np.ndarray, skip: int) -> tuple[np.ndarray, np.ndarray]:
        first = left[at]
        end = np.where(at + 1 < m, left[np.minimum(at + 1, m - 1)], n - 1)
        out = np.zeros(len(at), np.uint64)
        for k in range(skip, skip + per):
            place = first + k
            symbol = np.where(place <= end, text[np.minimum(place, n - 1)], fill)
            out = out << np.uint64(bits) | symbol.astype(np.uint64)
        return out, first + skip + per > end + 1

    def tuples(groups: Iterable[tuple[np.ndarray, np.ndarray]], skip: int) -> Iterator[np.ndarray]:
        for group, at in groups:
            rows = np.empty(len(at), TUPLE)
            rows["group"], rows["word"], rows["at"] = group, word(at, skip)[0], at
            yield rows

    def whole(spool: Spool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for lo, hi in blocks(spool.n):
            rows = spool.read(lo, hi)
            yield rows["group"], rows["at"]

    live: Iterable[tuple[np.ndarray, np.ndarray]] = ((np.zeros(hi - lo, np.int64), np.arange(lo, hi)) for lo, hi in blocks(m))
    skip = 0
    while True:
        again = Spool(TUPLE)
        index, last, group_start, key_start = 0, None, 0, 0
        for rows in sorted_tuples(tuples(live, skip)):
            group, value, at = rows["group"], rows["word"], rows["at"]
            place = np.arange(index, index + len(rows))
            new_group = np.concatenate([[last is None or group[0] != last[0]], group[1:] != group[:-1]])
            new_key = new_group | np.concatenate([[last is None or value[0] != last[1]], value[1:] != value[:-1]])
            of_group = np.maximum.accumulate(np.where(new_group, place, group_start))
            of_key = np.maximum.accumulate(np.where(new_key, place, key_start))
            name = group + of_key - of_group
            names[at] = name
            ended = word(at, skip)[1]
            single = new_key & np.append(new_key[1:], False)
            if not new_key.all():
                differ &= not (ended & ~new_key).any()
            keep = ~ended & ~single
            out = np.empty(int(keep.sum()), TUPLE)
            out["group"], out["word"], out["at"] = name[keep], 0, at[keep]
            again.add(out)
            index += len(rows)
            last, group_start, key_start = (group[-1], value[-1]), int(of_group[-1]), int(of_key[-1])
        if not again.n:
            return names, differ
        live = whole(again)
        skip += per


def range_least(values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """The least of values[lo..hi], both included, for many ranges."""
    table = [values]
    width = int((hi - lo).max(initial=0)) + 1
    while 2 << len(table) - 1 <= width:
        half = 1 << len(table) - 1
        table.append(np.minimum(table[-1][:-half], table[-1][half:]))
    level = np.frexp((hi - lo + 1).astype(np.float64))[1] - 1
    out = np.empty(len(lo), values.dtype)
    for k, own in enumerate(table):
        which = np.flatnonzero(level == k)
        out[which] = np.minimum(own[lo[which]], own[hi[which] - (1 << k) + 1])
    return out


class Sweep:
    """One pass over the buckets of a text, by ascending symbol (larger suffixes) or descending (smaller ones).

    In a bucket, what was pushed comes out before the seeds, which are the suffixes of the other type. With values, every
    tuple has the prefix that it shares with the tuple before it, up to cap; none reaches past a symbol below floor.
    """

    def __init__(self, text: np.ndarray, count: np.ndarray, up: bool, cap: int = 0, floor: int = 0):
        self.text, self.up, self.cap, self.floor = text, up, cap, floor
        self.sigma = len(count)
        self.start = room(self.sigma + 1, np.int64)
        self.start[0] = 0
        np.cumsum(count if up else count[::-1], out=self.start[1:])
        self.head = room(self.sigma, np.int64)
        self.head[:] = self.start[:-1]
        self.queue = room(int(self.start[-1]), np.int32 if len(text) < 2**31 else np.int64)
        self.value = room(len(self.queue), np.int16) if cap else None
        self.least = np.full(self.sigma, -1, np.int16) if cap else None

    def symbols(self, at: np.ndarray) -> np.ndarray:
        own = self.text[at]
        return own if self.up else self.sigma - 1 - own

    def before(self, at: np.ndarray, own: np.ndarray | int, strict: bool) -> tuple[np.ndarray, np.ndarray]:
        """Which of the suffixes push the one before them, and its bucket."""
        symbol = self.symbols(np.maximum(at - 1, 0))
        return np.flatnonzero((at > 0) & ((symbol > own) if strict else (symbol >= own))), symbol

    def append(self, at: np.ndarray, to: np.ndarray, values: np.ndarray | None = None) -> None:
        """Places at the end of their buckets; to ascends."""
        lead = np.flatnonzero(np.concatenate([[True], to[1:] != to[:-1]]))
        size = np.diff(np.append(lead, len(to)))
        seat = np.arange(len(to)) + np.repeat(self.head[to[lead]] - lead, size)
        self.queue[seat] = at
        if values is not None:
            self.value[seat] = values
        self.head[to[lead]] += size

    def push(self, at: np.ndarray, own: int, strict: bool, shared: np.ndarray | None) -> None:
        """Pushes what stands before the suffixes of one bucket, in their order; shared: their common prefixes."""
        ok, symbol = self.before(at, own, strict)
        if len(ok):
            to = symbol[ok]
            order = np.argsort(to, kind="stable")
            ok, to = ok[order], to[order].astype(np.int64)
            values = None
            if shared is not None:
                lead = np.concatenate([[True], to[1:] != to[:-1]])
                lo = np.where(lead, 0, np.concatenate([[0], ok[:-1] + 1]))
                values = range_least(shared, lo, ok)
                values[lead] = np.minimum(values[lead], self.least[to[lead]])
                values = np.minimum(values + 1, self.cap)
                values[(to if self.up else self.sigma - 1 - to) < self.floor] = 0
            self.append(at[ok] - 1, to, values)
        if shared is not None and len(shared):
            np.minimum(self.least, shared.min(), out=self.least)
            if len(ok):
                last = np.flatnonzero(np.concatenate([to[1:] != to[:-1], [True]]))
                rest = np.minimum.accumulate(np.append(shared, np.int16(self.cap))[::-1])[::-1]
                self.least[to[last]] = rest[ok[last] + 1]

    def run(self, seeds: np.ndarray, seed_start: np.ndarray, seed_values: np.ndarray | None = None, meet: Callable | None = None, seen: Callable | None = None) -> Sweep:
        """seeds: places in the order of the pass, those of bucket c from seed_start[c]; their values likewise.
        meet(a, b): the prefix of two suffixes. seen(places, values) is told of all that comes out of the queue."""
        c = 0
        while c < self.sigma:
            if self.cap or self.start[c + 1] - self.start[c] + seed_start[c + 1] - seed_start[c] > SMALL:
                self.one(c, seeds, seed_start, seed_values, meet, seen)
                c += 1
                continue
            ahead = min(self.sigma, c + TOGETHER)
            size = np.diff(self.start[c : ahead + 1]) + np.diff(seed_start[c : ahead + 1])
            stop = min(int(np.searchsorted(np.cumsum(size), TOGETHER, "right")), len(size))
            large = np.flatnonzero(size[:stop] > SMALL)
            stop = c + max(1, int(large[0]) if len(large) else stop)
            self.together(c, stop, seeds, seed_start)
            c = stop
        return self

    def one(self, c: int, seeds: np.ndarray, seed_start: np.ndarray, seed_values: np.ndarray | None, meet: Callable | None, seen: Callable | None) -> None:
        done, last = int(self.start[c]), -1
        while done < self.head[c]:
            upto = min(int(self.head[c]), done + BLOCK)
            at = np.array(self.queue[done:upto], np.int64)
            shared = None
            if self.cap:
                shared = np.array(self.value[done:upto])
                if done == self.start[c]:
                    shared[0] = 0
                seen(last, at, shared)
            self.push(at, c, False, shared)
            done, last = upto, int(at[-1])
        for lo in range(int(seed_start[c]), int(seed_start[c + 1]), BLOCK):
            hi = min(lo + BLOCK, int(seed_start[c + 1]))
            at = np.array(seeds[lo:hi], np.int64)
            shared = None
            if self.cap:
                shared = np.array(seed_values[lo:hi])
                if lo == seed_start[c]:
                    shared[0] = meet(last, int(at[0])) if last >= 0 else 0
            self.push(at, c, True, shared)

    def together(self, c: int, stop: int, seeds: np.ndarray, seed_start: np.ndarray) -> None:
        """The same for a range of small buckets at once, without values.

        First rounds gather what the range pushes into itself. An entry pushed from the range stands in its bucket as the
        one that pushed it stands in the range; such chains are ordered by doubling the number of links compared.
        """
        fill = self.head[c:stop] - self.start[c:stop]
        own = np.repeat(self.start[c:stop] - np.concatenate([[0], np.cumsum(fill)[:-1]]), fill) + np.arange(fill.sum())
        planted = np.array(seeds[seed_start[c] : seed_start[stop]], np.int64)
        roots = np.concatenate([self.queue[own].astype(np.int64), planted])
        if not len(roots):
            return
        parts, links, outside, base = [roots], [np.arange(len(roots))], [], 0
        sources = roots
        is_seed = np.zeros(len(roots), bool)
        is_seed[len(own) :] = True
        while len(sources):
            symbol, symbol_before = self.symbols(sources), self.symbols(np.maximum(sources - 1, 0))
            can = (sources > 0) & ((symbol_before > symbol) | (~is_seed & (symbol_before == symbol)))
            outside.append(can & (symbol_before >= stop))
            ok = np.flatnonzero(can & (symbol_before < stop))
            links.append(ok + base)
            base += len(sources)
            sources = sources[ok] - 1
            is_seed = np.zeros(len(sources), bool)
            parts.append(sources)
        at, link, leaves = np.concatenate(parts), np.concatenate(links), np.concatenate(outside)
        n = len(at)
        kind = np.ones(n, np.int64)  # in a bucket: pushed before the range, pushed from the range, seed
        kind[: len(own)], kind[len(own) : len(roots)] = 0, 2
        symbol = self.symbols(at).astype(np.int64)
        came = np.where(kind == 1, 0, np.arange(n))
        rank = np.empty(n, np.int64)
        key = ((symbol - c) * 3 + kind) * (n + 1) + came
        order = np.argsort(key)
        ordered = key[order]
        lead = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
        size = np.diff(np.append(lead, n))
        rank[order] = np.repeat(lead, size)
        tied = order[np.repeat(size > 1, size)]
        while len(tied):
            key = rank[tied] * (n + 1) + rank[link[tied]]
            by = np.argsort(key)
            tied, key = tied[by], key[by]
            old = rank[tied]
            group = np.flatnonzero(np.concatenate([[True], old[1:] != old[:-1]]))
            lead = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            size = np.diff(np.append(lead, len(tied)))
            first = np.repeat(group, np.diff(np.append(group, len(tied))))
            rank[tied] = old + np.repeat(lead, size) - first
            link = link[link]
            tied = tied[np.repeat(size > 1, size)]
        order[rank] = np.arange(n)
        at, kind, symbol, leaves = at[order], kind[order], symbol[order], leaves[order]
        inside = kind == 1
        if inside.any():
            self.append(at[inside], symbol[inside])
        what = at[leaves] - 1  # what leaves the range goes out in the range's final order
        if len(what):
            to = self.symbols(what).astype(np.int64)
            by = np.argsort(to, kind="stable")
            self.append(what[by], to[by])


def reverse(values: np.ndarray) -> np.ndarray:
    return values[::-1]


def starts(count: np.ndarray) -> np.ndarray:
    out = room(len(count) + 1, np.int64)
    out[0] = 0
    np.cumsum(count, out=out[1:])
    return out


def counted(text: np.ndarray, places: np.ndarray, sigma: int) -> np.ndarray:
    out = room(sigma, np.int64)
    out[:] = 0
    for lo, hi in blocks(len(places)):
        np.add.at(out, text[places[lo:hi]], 1)
    return out


def leftmost_in_order(text: np.ndarray, left: np.ndarray, sigma: int) -> tuple[np.ndarray, np.ndarray]:
    """Indexes of the leftmost smaller suffixes in the order of these, and the names of their substrings."""
    names, differ = named(text, left, sigma)
    m = len(left)
    if differ:
        order = room(m, np.int64)
        for lo, hi in blocks(m):
            order[names[lo:hi]] = np.arange(lo, hi)
        return order, names
    return suffix_array(names, m), names


def suffix_array(text: np.ndarray, sigma: int) -> np.ndarray:
    """text: symbols below sigma, of which the last one is 0 and stands nowhere else."""
    n = len(text)
    out = room(n, np.int64)
    if n == 1:
        out[0] = 0
        return out
    left, larger, smaller = leftmost(text, sigma)
    order, _ = leftmost_in_order(text, left, sigma)
    seeds = room(len(left), np.int64)
    for lo, hi in blocks(len(left)):
        seeds[lo:hi] = left[order[lo:hi]]
    first = Sweep(text, larger, up=True).run(seeds, starts(counted(text, left, sigma)))
    smaller[0] -= 1  # the last suffix, which nothing pushes
    rest = Sweep(text, smaller, up=False).run(reverse(first.queue), starts(reverse(larger)))
    # buckets in order: larger suffixes, then smaller ones
    larger_before, smaller_before = starts(larger), starts(smaller)
    out[0] = n - 1
    for lo, hi in blocks(len(first.queue)):
        at = first.queue[lo:hi]
        out[1 + np.arange(lo, hi) + smaller_before[text[at]]] = at
    ascending = reverse(rest.queue)
    for lo, hi in blocks(len(ascending)):
        at = ascending[lo:hi]
        out[1 + np.arange(lo, hi) + larger_before[text[at].astype(np.int64) + 1]] = at
    return out


def shared_by(text: np.ndarray, floor: int, a: int, b: int, cap: int) -> int:
    """Symbols that two suffixes share, up to cap and to a symbol below floor."""
    n = min(cap, len(text) - max(a, b))
    x, y = text[a : a + n], text[b : b + n]
    over = np.flatnonzero((x != y) | (x < floor))
    return int(over[0]) if len(over) else n


def seed_prefixes(text: np.ndarray, left: np.ndarray, order: np.ndarray, names: np.ndarray, floor: int) -> np.ndarray:
    """Of the leftmost smaller suffixes in order, the symbols shared with the one before, up to a symbol below floor.

    Values follow the text: behind a pair of substrings of one name, the next pair shares as much less as they are long
    if it stands side by side in the order too. Only elsewhere symbols are compared.
    """
    m, n = len(left), len(text)
    before = room(m, np.int64)
    before[order[0]] = -1
    for lo, hi in blocks(m - 1):
        before[order[lo + 1 : hi + 1]] = order[lo:hi]
    got = room(m, np.int32)
    lead_value, lead_place = 0, 0
    for lo, hi in blocks(m):
        at = np.arange(lo, hi)
        other = np.array(before[lo:hi])
        past, other_past = np.maximum(at - 1, 0), np.maximum(other - 1, 0)
        chained = (at > 0) & (other > 0) & (before[past] == other - 1) & (names[past] == names[other_past]) & (text[left[past]] >= floor)
        length = np.zeros(hi - lo, np.int64)
        fresh = np.flatnonzero(~chained & (other >= 0))
        live, step = fresh, 0
        a, b = left[lo:hi], left[np.maximum(other, 0)]
        reach = np.arange(16)
        while len(live):
            x = text[np.minimum(a[live, None] + step + reach, n - 1)]
            y = text[np.minimum(b[live, None] + step + reach, n - 1)]
            over = (x != y) | (x < floor)
            hit = over.any(1)
            length[live[hit]] = step + over[hit].argmax(1)
            live = live[~hit]
            step += 16
        lead = np.maximum.accumulate(np.where(chained, -1, np.arange(hi - lo)))
        value = np.where(lead >= 0, length[np.maximum(lead, 0)], lead_value)
        place = np.where(lead >= 0, a[np.maximum(lead, 0)], lead_place)
        got[lo:hi] = np.maximum(value - (a - place), 0)
        if lead[-1] >= 0:
            lead_value, lead_place = int(length[lead[-1]]), int(a[lead[-1]])
    return got


def repeated(text: np.ndarray, sigma: int, floor: int, width: int) -> np.ndarray:
    """Of each place, whether the width symbols from it, none of them below floor, stand at another place too.

    text: as for suffix_array(). A suffix shares width symbols with any other only if it does with a neighbour, and the
    sweeps see all neighbours: those of one type in a bucket, and the two between its types.
    """
    n = len(text)
    flag = room(n, np.uint8)
    flag[:] = 0
    if n <= width:
        return flag
    left, larger, smaller = leftmost(text, sigma)
    order, names = leftmost_in_order(text, left, sigma)
    seeds, values = room(len(left), np.int64), room(len(left), np.int16)
    prefixes = seed_prefixes(text, left, order, names, floor)
    for lo, hi in blocks(len(left)):
        seeds[lo:hi] = left[order[lo:hi]]
        values[lo:hi] = np.minimum(prefixes[order[lo:hi]], width)
    del prefixes, order, names

    def seen(last: int, at: np.ndarray, shared: np.ndarray) -> None:
        hit = shared >= width
        flag[at[hit]] = 1
        flag[np.append(last, at[:-1])[hit]] = 1

    def meet(a: int, b: int) -> int:
        found = shared_by(text, floor, a, b, width)
        if found >= width:
            flag[[a, b]] = 1
        return found

    first = Sweep(text, larger, True, width, floor).run(seeds, starts(counted(text, left, sigma)), values, meet, seen)
    del seeds, values
    # downwards, each larger suffix shares with the one before what that one shared with it
    shared = room(len(first.value) + 1, np.int16)
    shared[0] = 0
    for lo, hi in blocks(len(first.value)):
        shared[len(first.value) - hi + 1 : len(first.value) - lo + 1] = first.value[lo:hi][::-1]
    smaller[0] -= 1
    Sweep(text, smaller, False, width, floor).run(reverse(first.queue), starts(reverse(larger)), shared, meet, seen)
    return flag
